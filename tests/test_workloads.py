"""Every workload against its SQL on the smallest tables."""

import pytest
from conftest import DATA, canonical

from temporal_engine import workloads


@pytest.mark.parametrize("name", list(workloads.QUERIES))
def test_query(spark, duck, name):
    got = workloads.QUERIES[name](spark, f"{DATA}/sf0.001").toPandas()
    if name in workloads.ORACLES:
        want = duck.execute(workloads.ORACLES[name]).df()
        assert sorted(got.columns) == sorted(want.columns)
        assert canonical(got) == canonical(want)


def test_entry():
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())


def test_one_shuffle_key_for_training_data(spark):
    import re

    plan = workloads._train(spark, f"{DATA}/sf0.001", partitions=7)._jdf.queryExecution().executedPlan().toString()
    keys = set(re.findall(r"hashpartitioning\((\w+)#", plan))
    assert keys <= {"user_id", "w_user"}, plan
