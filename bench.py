"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one line of JSON.

With --more: the published comparisons on a log ten times as large: the pipeline by hand against temporal queries, rates of the
sub-queries, one key against two, one task against spans of time, and the cost of learning by scheme.
"""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))
os.environ["PYTHONPATH"] = f"{Path(__file__).resolve().parent}:{os.environ.get('PYTHONPATH', '')}"

from pyspark.sql import SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

from temporal_engine import workloads  # noqa: E402
from temporal_engine.baselines import handwritten  # noqa: E402
from temporal_engine.operators import TStream, spans  # noqa: E402
from temporal_engine.sources import unified_log  # noqa: E402
from temporal_engine.targeting import DENSE, bots, features, measures, models, pipeline, training  # noqa: E402

HEADLINE = ["running_click_count", "running_ctr", "rcc_self_join", "rcc_deque", "window_hop_count", "tjoin_intervals", "tanti", "bot_elim", "training_data", "training_data_two_key", "kw_scores", "example_sets", "f_ex", "lift_curve", "global_count_single", "global_count_spans", "global_count_carry"]


def timed(df) -> float:
    start = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - start


def shuffled(spark: SparkSession) -> float:
    """MB written to shuffles so far."""
    jsc, none = spark.sparkContext._jsc.sc(), spark.sparkContext._gateway.new_array(spark._jvm.double, 0)
    stages = jsc.statusStore().stageList(None, False, False, none, None)
    return sum(stages.apply(i).shuffleWriteBytes() for i in range(stages.size())) / 1e6


def enlarged(log, copies: int):
    """The log so many times over, each copy with users and events of its own."""
    many = log.withColumn("copy", F.explode(F.sequence(F.lit(0), F.lit(copies - 1))))
    return many.select((F.col("event_id") + F.col("copy") * 1_000_000_000).alias("event_id"), "time", "stream_id", F.concat_ws("_", "user_id", "copy").alias("user_id"), "kw_ad_id")


def more(spark: SparkSession, sf: str, copies: int = 10) -> dict:
    """The published comparisons on an enlarged log: seconds, events a second and core, MB shuffled."""
    log = enlarged(unified_log(spark, sf), copies).persist()
    rows, cores = log.count(), spark.sparkContext.defaultParallelism
    out: dict = {"log_rows": rows, "cores": cores}

    def run(name: str, df, events: int | None = None) -> float:
        before = shuffled(spark)
        seconds = timed(df)
        out[name] = {"s": round(seconds, 2), "shuffle_mb": round(shuffled(spark) - before, 1)} | ({"events_s_core": round(events / seconds / cores)} if events else {})
        return seconds

    # end to end: by hand and as temporal queries
    hand = run("end_to_end_by_hand", handwritten.custom_pipeline(log, DENSE, at=workloads.MID), rows)
    temporal = run("end_to_end_temporal", pipeline.run(log, DENSE, at=workloads.MID).predicted, rows)
    out["temporal_over_by_hand"] = round(temporal / hand, 3)
    # rates of the sub-queries
    listed = bots.bot_list(log, DENSE.t1, DENSE.t2, DENSE.bot_hop, DENSE.bot_window)
    run("bot_elimination", bots.eliminate(log, listed), rows)
    run("activities", training.activities(log, DENSE.d).df, rows)
    run("profiles", training.profiles(log, DENSE.tau).df, rows)
    acts = training.activities(log, DENSE.d).df.select("event_id", "user_id", "ad_id", "time", "y").persist()
    acts.count()
    for plan in ("direct", "one_key", "two_key"):
        run(f"gen_train_{plan}", training.training_data(log, DENSE.tau, DENSE.d, plan=plan), rows)
    out["two_key_over_one_key"] = round(out["gen_train_two_key"]["s"] / out["gen_train_one_key"]["s"], 2)
    train = training.training_data(log, DENSE.tau, DENSE.d).persist()
    train.count()
    run("keyword_scores", features.scores(train, features.total_count(acts)), rows)
    # one task against spans of time and carried totals
    s = TStream.points(log.select("time"), "time").select().window(30 * workloads.MIN)
    single = run("count_single_task", spans.global_count(s, "single").df, rows)
    best = min(run(f"count_spans_{m}_min", spans.by_time(s, m * workloads.MIN, 0, lambda t: t.count()).df, rows) for m in (1, 5, 15, 30, 60, 180, 720))
    carry = run("count_carry", spans.global_count(s, "carry", workloads.DAY).df, rows)
    out["single_over_best_span"], out["single_over_carry"] = round(single / best, 2), round(single / carry, 2)
    # learning by scheme
    for scheme, theta in (("f_ex", 0), ("ke", 1.28), ("ke", 2.56)):
        reduced, _ = pipeline.reduce_by(scheme, train, train, acts, DENSE, theta, 20, None)
        full = acts.join(reduced.select("event_id", "keyword", "weight"), "event_id", "left").persist()
        full.count()
        name = f"{scheme}_{theta}"
        out[f"entries_{name}"] = round(measures.avg_entries(reduced, acts).first().avg_entries, 3)
        run(f"lr_{name}", models.fit_lr(full))
        full.unpersist()
    out["entries_all"] = round(measures.avg_entries(train, acts).first().avg_entries, 3)
    return out


def main() -> None:
    sf, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "4")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", str(2 * int(cpus) if cpus.isdigit() else 8))
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", "6g")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    timed(spark.range(1000).groupBy(F.col("id") % 7).count())
    seconds = {}
    for name in HEADLINE:
        seconds[name] = round(timed(workloads.QUERIES[name](spark, sf)), 3)
    result = {"metric": "headline_queries", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": float(Path(sf).name.removeprefix("sf") or 0) if Path(sf).name.startswith("sf") else Path(sf).name}
    if "--more" in sys.argv:
        result["more"] = more(spark, sf, int(os.environ.get("BENCH_COPIES", "10")))
    print(json.dumps(result))
    spark.stop()


if __name__ == "__main__":
    main()
