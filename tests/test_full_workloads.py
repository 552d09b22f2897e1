"""The unthinned forms of three workloads; tests/test_workloads.py holds each against its SQL."""

from conftest import DATA
from pyspark.sql import functions as F

from temporal_engine import workloads
from temporal_engine.sources import load

SF = f"{DATA}/sf0.001"
QUARTER = 900_000_000


def test_sets_of_users_exceed_seven(spark):
    assert workloads.QUERIES["snapshot_distinct_users"](spark, SF).agg(F.max("x")).first()[0] > 7


def test_hops_of_a_quarter_hour(spark):
    starts = [r.le for r in workloads.QUERIES["window_hop_quarter"](spark, SF).select("le").distinct().collect()]
    assert all(t % QUARTER == 0 for t in starts) and any(t % (24 * QUARTER) for t in starts)


def test_orders_of_every_nation_can_match(spark):
    got = workloads.QUERIES["tjoin_theta_nation"](spark, SF).join(load(spark, SF, "orders"), "o_orderkey")
    assert got.where("o_custkey % 50 > 24").count() > 0
