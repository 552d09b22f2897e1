"""Models for each ad: balanced examples, logistic regression in three engines, rebuilding, calibration, scoring."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import hop_end, seeded_share, sigmoid

BIAS = "__bias__"


def balance(train: DataFrame, ratio: float = 1.0, seed: int = 1, ad: str = "ad_id") -> DataFrame:
    """All clicks and so many non-clicks of each ad, chosen by a hash of the example, that there are about ratio for a click."""
    counts = train.select(ad, "event_id", "y").distinct().groupBy(ad).agg(F.sum("y").alias("__c"), F.count(F.lit(1)).alias("__n"))
    keep = F.least(F.lit(1.0), ratio * F.col("__c") / F.greatest(F.col("__n") - F.col("__c"), F.lit(1)))
    return train.join(counts, ad).where((F.col("y") == 1) | (seeded_share(seed, "event_id") < keep)).drop("__c", "__n")


def newton(rows: np.ndarray, cols: np.ndarray, values: np.ndarray, y: np.ndarray, width: int, l2: float, max_iter: int = 50, tol: float = 1e-9) -> np.ndarray:
    """Logistic regression by Newton steps on sparse rows; the last weight is the intercept, which is not shrunk.

    The step is solved by conjugate gradients on products with the sparse rows, so no width x width matrix is made.
    """
    n = len(y)
    w = np.zeros(width + 1)
    ridge = np.append(np.full(width, l2), 1e-9)

    def times(v: np.ndarray) -> np.ndarray:
        return np.bincount(rows, values * v[cols], n) + v[-1]

    def back(r: np.ndarray) -> np.ndarray:
        return np.append(np.bincount(cols, values * r[rows], width), r.sum())

    for _ in range(max_iter):
        p = 1 / (1 + np.exp(-np.clip(times(w), -35, 35)))
        grad = back(y - p) - ridge * w
        s = p * (1 - p)
        x, r = np.zeros(width + 1), grad.copy()
        d, rr = r.copy(), r @ r
        for _ in range(4 * (width + 1)):
            if rr <= 1e-24 * max(1.0, grad @ grad):
                break
            hd = back(s * times(d)) + ridge * d
            a = rr / (d @ hd)
            x, r = x + a * d, r - a * hd
            rr, old = r @ r, rr
            d = r + rr / old * d
        w = w + x
        if np.abs(x).max() < tol:
            break
    return w


def _fit_group(pdf: pd.DataFrame, l2: float, max_iter: int) -> pd.DataFrame:
    examples = pdf.drop_duplicates("event_id")
    row = pd.Series(np.arange(len(examples)), index=examples.event_id.to_numpy())
    entries = pdf[pdf.keyword.notna()]
    words, cols = np.unique(entries.keyword.to_numpy(str), return_inverse=True)
    w = newton(row[entries.event_id].to_numpy(), cols, entries.weight.to_numpy(float), examples.y.to_numpy(float), len(words), l2, max_iter)
    return pd.DataFrame({"keyword": [*words, BIAS], "weight": w})


def fit_lr(train: DataFrame, l2: float = 1.0, max_iter: int = 50, engine: str = "grouped", by: tuple[str, ...] = ("ad_id",), rate: float = 0.5, most: int = 20_000_000) -> DataFrame:
    """(by, keyword, weight) with the intercept as a keyword of its own.

    grouped: one task fits an ad, on its reduced and balanced examples; an ad with more than ``most`` entries is refused, as it
    would not fit a task.  sql: all ads together by accelerated gradient steps as joins and sums, for ads whose examples fit no
    task; the weights of each step are written to the checkpoint folder.  mllib: the library's solver.
    """
    keys = list(by)
    if engine == "grouped":
        kinds = ", ".join(f"`{k}` {train.schema[k].dataType.simpleString()}" for k in keys)

        def run(pdf: pd.DataFrame) -> pd.DataFrame:
            if len(pdf) > most:
                raise ValueError(f"{len(pdf)} entries of one model: use engine='sql'")
            out = _fit_group(pdf, l2, max_iter)
            for i, k in enumerate(keys):
                out.insert(i, k, pdf[k].iloc[0])
            return out

        return train.select(*keys, "event_id", "y", "keyword", "weight").groupBy(*keys).applyInPandas(run, f"{kinds}, keyword string, weight double")
    if engine == "mllib":
        return _fit_mllib(train, l2, max_iter, keys)
    return _fit_sql(train, keys, l2, max_iter, rate)


def shared_folder(spark) -> str:
    """The folder that the session names for checkpoints; only a local session may do without."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        import tempfile

        folder = tempfile.mkdtemp(prefix="temporal-")
        spark.sparkContext.setCheckpointDir(folder)
    return folder.rstrip("/")


def _fit_sql(train: DataFrame, keys: list[str], l2: float, max_iter: int, rate: float) -> DataFrame:
    """Gradient steps with a pace for each keyword, whose joins on examples are made once; ends when no weight moves any more."""
    import uuid

    spark = train.sparkSession
    root = f"{shared_folder(spark)}/lr-{uuid.uuid4().hex}"

    def kept(df: DataFrame, name: str) -> DataFrame:
        df.write.mode("overwrite").parquet(f"{root}/{name}")
        return spark.read.schema(df.schema).parquet(f"{root}/{name}")

    entries = train.where("keyword is not null").select(*keys, "event_id", "keyword", "weight", "y")
    bias = train.select(*keys, "event_id", "y").distinct().withColumns({"keyword": F.lit(BIAS), "weight": F.lit(1.0)})
    x = kept(entries.unionByName(bias).repartition(*keys, "event_id"), "entries")
    shrink = F.when(F.col("keyword") == BIAS, 0.0).otherwise(l2)
    # the diagonal of the curvature's bound, times the entries of an example, keeps a step from going too far
    wide = x.withColumn("k", F.sum(F.abs("weight")).over(Window.partitionBy(*keys, "event_id")))
    pace = kept(wide.groupBy(*keys, "keyword").agg((F.sum(F.abs("weight") * F.col("k")) / 4 + F.first(shrink)).alias("h")), "pace")
    w = kept(pace.select(*keys, "keyword", F.lit(0.0).alias("w"), F.lit(0.0).alias("v"), F.lit(1.0).alias("moved")), "w0")
    for step in range(1, max_iter + 1):
        p = x.join(w, [*keys, "keyword"]).groupBy(*keys, "event_id").agg(sigmoid(F.sum(F.col("weight") * F.col("v"))).alias("p"))
        grad = x.join(p, [*keys, "event_id"]).groupBy(*keys, "keyword").agg(F.sum(F.col("weight") * (F.col("y") - F.col("p"))).alias("g"))
        both = w.join(grad, [*keys, "keyword"]).join(pace, [*keys, "keyword"])
        # accelerated steps: the next gradient is taken ahead of the weight by a part of its last move
        new = F.col("v") + 2 * rate * (F.col("g") - shrink * F.col("v")) / F.col("h")
        ahead = new + (step - 1) / (step + 2) * (new - F.col("w"))
        w = kept(both.select(*keys, "keyword", new.alias("w"), ahead.alias("v"), F.abs(new - F.col("w")).alias("moved")), f"w{step}")
        if (w.agg(F.max("moved")).first()[0] or 0.0) < 1e-7:
            break
    return w.select(*keys, "keyword", F.col("w").alias("weight"))


def _fit_mllib(train: DataFrame, l2: float, max_iter: int, keys: list[str]) -> DataFrame:
    from itertools import groupby

    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.linalg import SparseVector, VectorUDT
    from pyspark.sql.types import IntegerType, StructField, StructType

    spark, out = train.sparkSession, []
    # a run for each model: slow for many, but for all of them; examples are read once and one model's are held at a time
    examples = train.groupBy(*keys, "event_id", "y").agg(F.collect_list(F.struct("keyword", "weight")).alias("e")).orderBy(*keys)
    for group, own in groupby(examples.toLocalIterator(), key=lambda r: tuple(r[k] for k in keys)):
        rows = list(own)
        words = sorted({e.keyword for r in rows for e in r.e if e.keyword is not None})
        if not words:  # the library takes no rows without a feature; the intercept alone has a closed form
            hits = sum(int(r.y) for r in rows)
            out.append((*group, BIAS, float(np.log(hits / (len(rows) - hits))) if 0 < hits < len(rows) else float("inf" if hits else "-inf")))
            continue
        at = {k: i for i, k in enumerate(words)}
        data = [(int(r.y), SparseVector(len(words), sorted((at[e.keyword], float(e.weight)) for e in r.e if e.keyword is not None))) for r in rows]
        df = spark.createDataFrame(data, StructType([StructField("label", IntegerType()), StructField("features", VectorUDT())]))
        m = LogisticRegression(regParam=l2 / max(len(data), 1), maxIter=max_iter, tol=1e-9, standardization=False).fit(df)
        out += [(*group, k, float(v)) for k, v in zip(words, m.coefficients, strict=True)] + [(*group, BIAS, float(m.intercept))]
    kinds = ", ".join(f"`{k}` {train.schema[k].dataType.simpleString()}" for k in keys)
    return spark.createDataFrame(out, f"{kinds}, keyword string, weight double")


def fit_lr_hopping(train: DataFrame, hop: int, window: int, origin: int = 0, **kw) -> DataFrame:
    """Models rebuilt at each hop from the examples of the last window; each lives until the next one."""
    first, last = hop_end(F.col("time"), hop, origin), hop_end(F.col("time") + F.lit(window), hop, origin) - F.lit(hop)
    dealt = train.withColumn("report", F.explode(F.sequence(first, last, F.lit(hop))))
    out = fit_lr(dealt, by=("ad_id", "report"), **kw)
    return out.select("ad_id", "keyword", "weight", F.col("report").alias("le"), (F.col("report") + F.lit(hop)).alias("re"))


def fit_lr_online(train: DataFrame, rate: float = 0.1, l2: float = 0.0) -> DataFrame:
    """One pass of gradient steps along time for each ad: the incremental form."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        w: dict[str, float] = {BIAS: 0.0}
        for _, example in pdf.sort_values(["time", "event_id"], kind="stable").groupby(["time", "event_id"], sort=True):
            x = {k: v for k, v in zip(example.keyword, example.weight, strict=True) if isinstance(k, str)} | {BIAS: 1.0}
            p = 1 / (1 + np.exp(-np.clip(sum(w.get(k, 0.0) * v for k, v in x.items()), -35, 35)))
            for k, v in x.items():
                old = w.get(k, 0.0)
                w[k] = old + rate * ((example.y.iloc[0] - p) * v - (0.0 if k == BIAS else l2 * old))
        return pd.DataFrame({"ad_id": pdf.ad_id.iloc[0], "keyword": list(w), "weight": list(w.values())})

    return train.groupBy("ad_id").applyInPandas(run, "ad_id string, keyword string, weight double")


def predict(examples: DataFrame, model: DataFrame, at: str = "time") -> DataFrame:
    """(event_id, ad_id, y, prediction); a model with lifetimes is taken as of each example's time."""
    m = model.withColumnsRenamed({"ad_id": "m_ad", "keyword": "m_kw", "weight": "m_w"})
    own = F.col("ad_id") == F.col("m_ad")
    if "le" in model.columns:
        own = own & (F.col("le") <= F.col(at)) & (F.col(at) < F.col("re"))
    bias = examples.select("event_id", "ad_id", "y", at).distinct().join(m.where(F.col("m_kw") == BIAS), own).select("event_id", "ad_id", "y", F.col("m_w").alias("b"))
    dots = examples.where("keyword is not null").join(m, own & (F.col("keyword") == F.col("m_kw"))).groupBy("event_id", "ad_id").agg(F.sum(F.col("weight") * F.col("m_w")).alias("s"))
    return bias.join(dots, ["event_id", "ad_id"], "left").select("event_id", "ad_id", "y", sigmoid(F.col("b") + F.coalesce("s", F.lit(0.0))).alias("prediction"))


def _nearest(k: int):
    def run(key: tuple, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        right = right.sort_values(["v_prediction", "v_event"], kind="stable")
        v, y = right.v_prediction.to_numpy(float), right.v_y.to_numpy(float)
        out = left.drop(columns="cell")
        if not len(v) or not len(left):
            out["ctr"] = np.nan
            return out
        n, q = min(k, len(v)), left.prediction.to_numpy(float)
        lo, hi = np.zeros(len(q), np.int64), np.full(len(q), len(v) - n)
        while (lo < hi).any():  # the window starts where its far left end stops being the farther one
            mid = (lo + hi) // 2
            move = (lo < hi) & (q - v[mid] > v[np.minimum(mid + n, len(v) - 1)] - q)
            hi = np.where((lo < hi) & ~move, mid, hi)
            lo = np.where(move, mid + 1, lo)
        total = np.concatenate([[0], np.cumsum(y)])
        out["ctr"] = (total[lo + n] - total[lo]) / n
        return out

    return run


def calibrate(predicted: DataFrame, validation: DataFrame, k: int = 50, cells: int = 64) -> DataFrame:
    """predicted with ctr: the share of clicks among the k validation examples of the ad with the nearest predictions.

    In one dimension the k nearest are neighbours in the order of predictions, so a sorted array and prefix sums answer.  An ad
    is cut at quantiles of its validation predictions into cells of about equal size; a cell gets its own validation examples
    and k more on either side, so no task holds a whole ad.
    """
    v = validation.select(F.col("ad_id").alias("v_ad"), F.col("event_id").alias("v_event"), F.col("y").alias("v_y"), F.col("prediction").alias("v_prediction"))
    steps = F.array(*[F.lit(i / cells) for i in range(1, cells)])
    quantiles = F.array_distinct(F.percentile_approx("v_prediction", steps, 10_000)) if cells > 1 else F.first(F.array().cast("array<double>"))
    cuts = v.groupBy("v_ad").agg(quantiles.alias("cuts"))
    cell = lambda x: F.size(F.filter("cuts", lambda c: c < F.col(x)))
    own = v.join(cuts, "v_ad").withColumn("cell", cell("v_prediction")).drop("cuts")
    counts = own.groupBy("v_ad", "cell").agg(F.count(F.lit(1)).alias("size"))
    every = cuts.select("v_ad", F.explode(F.sequence(F.lit(0), F.size("cuts"))).alias("cell")).join(counts, ["v_ad", "cell"], "left")
    upto = F.sum(F.coalesce("size", F.lit(0))).over(Window.partitionBy("v_ad").orderBy("cell"))
    every = every.select("v_ad", "cell", (upto - F.coalesce("size", F.lit(0))).alias("start"), upto.alias("end"))
    ranked = own.join(every.select("v_ad", "cell", "start"), ["v_ad", "cell"]).withColumn("rank", F.col("start") + F.row_number().over(Window.partitionBy("v_ad", "cell").orderBy("v_prediction", "v_event")))
    near = ranked.drop("cell", "start").join(every, "v_ad").where((F.col("rank") > F.col("start") - k) & (F.col("rank") <= F.col("end") + k)).select("v_ad", "cell", "v_event", "v_y", "v_prediction")
    asked = predicted.join(cuts, F.col("ad_id") == F.col("v_ad"), "left").withColumn("cell", F.coalesce(cell("prediction"), F.lit(0))).select(*predicted.columns, "cell")
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in predicted.schema)
    return asked.groupBy("ad_id", "cell").cogroup(near.groupBy("v_ad", "cell")).applyInPandas(_nearest(k), f"{kinds}, ctr double")


def score(profiles: DataFrame, model: DataFrame, validation: DataFrame | None = None, top: int = 3, k: int = 50) -> DataFrame:
    """profiles(profile_id, time, keyword, weight) -> the top ads of each profile by (calibrated) rate.

    Ads that a profile's keywords have weights for are met by a join.  Of the others only the intercept counts, so they have one
    order for all profiles: its first top ones that the keywords do not meet are among as many places as top and the met ads.
    """
    timed = "le" in model.columns
    m = model.withColumnsRenamed({"keyword": "m_kw", "weight": "m_w"})
    each = profiles.select(F.col("profile_id").alias("event_id"), "time", "keyword", "weight")
    if timed:
        # periods in which no model changes; a row each, so few of them go through one task
        ends = m.select("le").union(m.select("re")).distinct()
        periods = ends.select(F.col("le").alias("period"), F.lead("le").over(Window.orderBy("le")).alias("until")).where("until is not null")
        m = m.join(periods, (F.col("le") <= F.col("period")) & (F.col("period") < F.col("re")))
        each = each.join(periods, (F.col("period") <= F.col("time")) & (F.col("time") < F.col("until"))).drop("until")
    else:
        m, each = (df.withColumn("period", F.lit(0).cast("long")) for df in (m, each))
    m = m.select("ad_id", "m_kw", "m_w", "period")
    by = ["event_id", "period"]
    rated = lambda df: calibrate(df, validation, k) if validation is not None else df.withColumn("ctr", F.col("prediction"))
    none = F.lit(None).cast("int").alias("y")
    bias = m.where(F.col("m_kw") == BIAS).select("ad_id", "period", F.col("m_w").alias("b"))
    alone = rated(bias.select(F.col("period").alias("event_id"), "ad_id", none, sigmoid(F.col("b")).alias("prediction")))
    order = Window.partitionBy("event_id").orderBy(F.desc("ctr"), F.desc("prediction"), "ad_id")
    places = alone.select(F.col("event_id").alias("period"), "ad_id", F.row_number().over(order).alias("place"))
    weights = m.select("ad_id", "m_kw", "m_w", F.col("period").alias("m_period"))
    dots = each.join(weights, (F.col("keyword") == F.col("m_kw")) & (F.col("period") == F.col("m_period"))).select(*by, "ad_id", (F.col("weight") * F.col("m_w")).alias("d"))
    dots = dots.groupBy(*by, "ad_id").agg(F.sum("d").alias("s"))
    met = dots.groupBy(*by).agg(F.count(F.lit(1)).alias("met"))
    asked = each.select(*by).distinct().join(met, by, "left").select(*by, F.explode(F.sequence(F.lit(1), F.lit(top) + F.coalesce("met", F.lit(0)).cast("int"))).alias("place"))
    candidates = asked.join(places, ["period", "place"]).select(*by, "ad_id").union(dots.select(*by, "ad_id")).distinct()
    p = candidates.join(bias, ["ad_id", "period"]).join(dots, [*by, "ad_id"], "left")
    p = rated(p.select("event_id", "ad_id", none, sigmoid(F.col("b") + F.coalesce("s", F.lit(0.0))).alias("prediction")))
    w = Window.partitionBy("event_id").orderBy(F.desc("ctr"), F.desc("prediction"), "ad_id")
    return p.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= top).select(F.col("event_id").alias("profile_id"), "ad_id", "prediction", "ctr", "rank")


def choose_ad(scored: DataFrame, values: DataFrame) -> DataFrame:
    """The ad of the largest expected benefit (rate times value) for each profile."""
    both = scored.join(values, "ad_id").withColumn("benefit", F.col("ctr") * F.col("value"))
    return both.groupBy("profile_id").agg(F.max_by("ad_id", F.struct("benefit", "ad_id")).alias("ad_id"), F.max("benefit").alias("benefit"))


def fit_poisson(counts: DataFrame, features: list[str], label: str = "clicks"):
    """The click model of counts that earlier work uses: a Poisson regression."""
    from pyspark.ml.feature import VectorAssembler
    from pyspark.ml.regression import GeneralizedLinearRegression

    return GeneralizedLinearRegression(family="poisson", link="log", labelCol=label, featuresCol="__x", regParam=1e-3).fit(VectorAssembler(inputCols=features, outputCol="__x").transform(counts))


def user_clusters(profiles: DataFrame, words: list[str], k: int = 5, seed: int = 1) -> DataFrame:
    """The other earlier scheme: users clustered by their keyword counts."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.feature import VectorAssembler

    wide = profiles.groupBy("user_id").pivot("keyword", words).agg(F.sum("n")).na.fill(0)
    x = VectorAssembler(inputCols=words, outputCol="__x").transform(wide)
    return KMeans(k=k, seed=seed, featuresCol="__x", predictionCol="cluster").fit(x).transform(x).select("user_id", "cluster")
