"""The optimizer's plans follow the log that they are asked for."""

from conftest import DATA

from temporal_engine import workloads
from temporal_engine.sources import load


def test_statistics_are_of_the_log(spark):
    got = {}
    for sf in ("sf0.001", "sf0.01"):
        rows = workloads.QUERIES["optimizer_plans"](spark, f"{DATA}/{sf}").collect()
        events = load(spark, f"{DATA}/{sf}", "events")
        n, users = events.count(), events.select("user_id").distinct().count()
        for r in rows:
            assert r.cost > 0 and (r.events == n and abs(r.users - users) <= 0.1 * users if r.log == "many" else r.users == min(3, users) and r.events < n)
        got[sf] = {(r.plan, r.log, r.spans): r.cost for r in rows}
    assert len(got["sf0.01"]) == 28 and all(got["sf0.01"][k] > got["sf0.001"][k] for k in got["sf0.01"] if k[1] == "many")
