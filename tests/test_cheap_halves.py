"""What halves are spared: sorts that look into rows, frames over all rows of a value, a decimal number for each row."""

import math
import re

import pytest
from conftest import DATA
from pyspark.sql import functions as F

from temporal_engine import workloads
from temporal_engine.functions import half_up


def plan(spark, name):
    return workloads.QUERIES[name](spark, f"{DATA}/sf0.001")._jdf.queryExecution().optimizedPlan().toString()


def test_half_up_is_round(spark):
    xs = [None, 0.0, -0.0, 0.5, 1.5, 2.5, -0.5, -1.5, -2.5, 0.49999999999999994, -0.49999999999999994, 12345.5, 1.1 * 100, 2.675 * 100, 4503599627370495.5, -4503599627370495.5, 2.0**53 + 2, math.nextafter(2.5, 3), math.nextafter(-2.5, 0)]
    got = spark.createDataFrame([(x,) for x in xs], "x double").select(half_up(F.col("x")).alias("a"), F.round("x").cast("long").alias("b")).collect()
    assert [r.a for r in got] == [r.b for r in got] and [r.a for r in got][3:9] == [1, 2, 3, -1, -2, -3]


@pytest.mark.parametrize("name", ["snapshot_min", "snapshot_max"])
def test_instants_come_along_time_and_values_without_decimals(spark, name):
    p = plan(spark, name)
    assert re.search(r"Sort \[t#\d+L? ASC NULLS FIRST\], false", p) and "round(" not in p
    assert "isnotnull(unix_micros" not in p  # the time was worked out once for a filter and once more for the rows


@pytest.mark.parametrize("name", ["snapshot_distinct_users", "snapshot_distinct"])
def test_rows_of_a_value_see_only_their_neighbours(spark, name):
    p = plan(spark, name)
    own = next(x for x in p.splitlines() if "Window [" in x and "lag(" in x)
    # sorted by the value first, which tells rows apart; no frame reaches over all rows of a value
    assert re.search(r"\], \[__c0#\d+L?, __cell#", own) and "unboundedfollowing" not in own
    assert re.search(r"Sort \[t#\d+L? ASC NULLS FIRST\], false", p)
