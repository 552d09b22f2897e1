"""Operator 7: near-duplicate embeddings by PCA-ordered tiled comparison.

Equal vectors of a label are one class with a count.  Classes of a label are cut into tiles along the leading principal
component, by a histogram of it, so that tiles are alike in size however the rows are dealt; a tile holds its vectors and the
range of each leading component.  Tiles of a label meet by slabs of the first component as wide as two near vectors can be
apart, and are compared unless their ranges alone keep every pair apart.  A task compares a tile with a run of partners.  In a
comparison, products of the leading components are summed first; what the other
components can add is at most the product of the suffix norms, so pairs that cannot reach the threshold stop there, and the
rest go on by further components.  Pairs that remain are decided by the cosine of the original vectors in double precision.

A comparison returns, for each class in it, how many vectors it links and the smallest class it is joined to within the two
tiles: rows in proportion to the tiles, not to the links.  Components are then joined over all comparisons.

Defined cases: a vector that is null, zero, empty or holds a null or non-finite component, or has a null label or id, links
with nothing (component: its own id, kept); vectors of different length never link; repeated rows count as vectors of their
own under one id; an empty table gives an empty result.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .components import connected
from .shared import Scratch, load

TILE, LEAD, STEP, RUN, CELLS = 1024, 8, 16, 32, 2048


def unit(x: np.ndarray) -> np.ndarray:
    """Rows of length 1; scaled first, so that squares neither overflow nor vanish."""
    x = x / np.abs(x).max(axis=1, keepdims=True)
    return x / np.sqrt((x * x).sum(axis=1, keepdims=True))


def _matrix(column: pa.Array) -> np.ndarray:
    flat = np.asarray(column.flatten(), np.float64)
    return flat.reshape(len(column), -1) if len(column) else flat.reshape(0, 1)


def _moments(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    from pyspark import TaskContext

    total: dict[int, np.ndarray] = {}
    for batch in batches:
        size = np.diff(np.asarray(batch.column(0).offsets))
        for d in np.unique(size):
            u = unit(_matrix(batch.column(0).filter(pa.array(size == d))))
            total[int(d)] = total.get(int(d), 0) + u.T @ u
    part = TaskContext.get().partitionId()
    if total:
        yield pa.RecordBatch.from_arrays([pa.array([part % 64] * len(total), pa.int32()), pa.array(list(total), pa.int32()), pa.array([m.tobytes() for m in total.values()], pa.binary())], ["g", "dim", "m"])


def _add(rows: pd.DataFrame) -> pd.DataFrame:
    total = sum(np.frombuffer(m) for m in rows.m)
    return pd.DataFrame({"g": [0], "dim": [rows.dim.iloc[0]], "m": [total.tobytes()]})


def principal_axes(classes: DataFrame) -> dict[int, np.ndarray]:
    """For each vector length, the axes by falling second moment, from all classes.  Sums meet in two steps; one matrix a length comes back."""
    schema = "g int, dim int, m binary"
    m = classes.select("embedding").mapInArrow(_moments, schema)
    for keys in (["g", "dim"], ["dim"]):
        m = m.groupBy(*keys).applyInPandas(_add, schema)
    return {int(r.dim): np.linalg.eigh(np.frombuffer(r.m).reshape(r.dim, r.dim))[1][:, ::-1] for r in m.toLocalIterator()}


def _boxes(axes: dict[int, np.ndarray]):
    """Members of each tile -> its vectors in one value, with the range of each leading component."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            columns = [[] for _ in range(6)]
            for r in range(batch.num_rows):
                dim, members = batch.column(1)[r].as_py(), batch.column(2)[r].values
                x = np.asarray(members.field("embedding").flatten(), np.float64).reshape(-1, dim)
                y = unit(x) @ axes[dim][:, :LEAD]
                y = np.pad(y, ((0, 0), (0, LEAD - y.shape[1])))
                ids, many = (np.asarray(members.field(k)) for k in ("rep", "many"))
                for c, v in zip(columns, (y.min(0).tolist(), y.max(0).tolist(), ids.tobytes(), many.tobytes(), x.tobytes(), dim), strict=True):
                    c.append(v)
            kinds = [pa.list_(pa.float64())] * 2 + [pa.binary()] * 3 + [pa.int32()]
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, t) for c, t in zip(columns, kinds, strict=True))], ["label", "lo", "hi", "ids", "many", "vectors", "dim"])

    return run


class _Side:
    """A tile's vectors with what comparisons need of them."""

    def __init__(self, ids: bytes, many: bytes, vectors: bytes, dim: int, axes: dict[int, np.ndarray]):
        self.ids, self.many = np.frombuffer(ids, np.int64), np.frombuffer(many, np.int64)
        self.x = np.frombuffer(vectors, np.float64).reshape(-1, dim)
        self.u = unit(self.x)
        self.p = self.u @ axes[dim]


def links_between(a: _Side, b: _Side, threshold: float, same: bool) -> np.ndarray:
    """Which vectors of a and b have a cosine of at least the threshold (of a tile with itself: the half above the diagonal)."""
    x, y, ux, uy, px, py = a.x, b.x, a.u, b.u, a.p, b.p
    d, slack = px.shape[1], 1e-9
    rest = lambda p, k: np.sqrt(np.maximum((p[:, k:] ** 2).sum(1), 0))
    k = min(STEP, d)
    part = px[:, :k] @ py[:, :k].T
    open_ = part + rest(px, k)[:, None] * rest(py, k)[None, :] >= threshold - slack
    if same:
        open_ &= np.triu(np.ones(open_.shape, bool), 1)
    out = np.zeros(open_.shape, bool)
    if np.count_nonzero(open_) > 0.02 * open_.size:  # many remain: whole products are cheaper
        full = px @ py.T
        out = open_ & (full >= threshold + slack)
        i, j = np.nonzero(open_ & (np.abs(full - threshold) < slack))
    else:
        i, j = np.nonzero(open_)
        value = part[i, j]
        while k < d and len(i):
            n = min(k + STEP, d)
            value = value + np.einsum("ij,ij->i", px[i, k:n], py[j, k:n])
            k = n
            good = value + rest(px, k)[i] * rest(py, k)[j] >= threshold - slack
            i, j, value = i[good], j[good], value[good]
    if len(i):
        exact = np.einsum("ij,ij->i", x[i], y[j]) / (np.sqrt(np.einsum("ij,ij->i", x[i], x[i])) * np.sqrt(np.einsum("ij,ij->i", y[j], y[j])))
        exact = np.where(np.isfinite(exact), exact, np.einsum("ij,ij->i", ux[i], uy[j]))
        out[i, j] = exact >= threshold
    return out


def _linked(a: _Side, b: _Side, hit: np.ndarray, same: bool) -> pa.RecordBatch:
    """Of each linked class: how many vectors it links here, and the smallest class it is joined to within the two tiles."""
    if same:
        hit = hit | hit.T
        ids, many = a.ids, (hit * a.many[None, :]).sum(1)
        linked, ways = hit.any(1), [(hit, np.arange(len(a.ids)), np.arange(len(a.ids)))]
    else:
        ids = np.concatenate([a.ids, b.ids])
        many = np.concatenate([(hit * b.many[None, :]).sum(1), (hit * a.many[:, None]).sum(0)])
        linked = np.concatenate([hit.any(1), hit.any(0)])
        left, right = np.arange(len(a.ids)), len(a.ids) + np.arange(len(b.ids))
        ways = [(hit, left, right), (hit.T, right, left)]
    root = ids.copy()
    while True:
        was = root.copy()
        for h, to, of in ways:
            some = h.any(1)
            low = np.where(h[some], root[of][None, :], np.iinfo(np.int64).max).min(1)
            root[to[some]] = np.minimum(root[to[some]], low)
        if (root == was).all():
            break
    return pa.RecordBatch.from_arrays([pa.array(ids[linked]), pa.array(many[linked]), pa.array(root[linked])], ["rep", "links", "root"])


def _compare(axes: dict[int, np.ndarray], threshold: float):
    """Rows of a run, sorted: first the tile itself, then its partners."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = None
        for batch in batches:
            for r in range(batch.num_rows):
                ta, _, tb, dim, ids, many, vectors = (c[r].as_py() for c in batch.columns)
                side = _Side(ids, many, vectors, dim, axes)
                if tb is None:
                    own = side
                    continue
                hit = links_between(own, side, threshold, ta == tb)
                if hit.any():
                    yield _linked(own, side, hit, ta == tb)

    return run


def _tiles(classes: DataFrame, axes: dict[int, np.ndarray], scratch: Scratch) -> DataFrame:
    """Cells of the first component, a row of counts for each, are put into tiles in order; a cell with more rows than a tile is split by a hash."""
    lead = F.lit(0.0)
    for d, a in axes.items():
        dot = F.aggregate(F.zip_with("embedding", F.array(*[F.lit(float(x)) for x in a[:, 0]]), lambda p, q: p.cast("double") * q), F.lit(0.0), lambda s, x: s + x)
        size = F.sqrt(F.aggregate("embedding", F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")))
        lead = F.when(F.col("dim") == d, dot / size).otherwise(lead)
    placed = classes.withColumn("cell", F.coalesce(F.floor(F.least(F.greatest(lead, F.lit(-1.0)), F.lit(1.0)) * CELLS), F.lit(0)).cast("int"))
    keys = ["label", "dim", "cell"]
    cells = placed.groupBy(*keys).agg(F.count(F.lit(1)).alias("size"))
    before = F.sum("size").over(Window.partitionBy("label", "dim").orderBy("cell").rowsBetween(Window.unboundedPreceding, Window.currentRow)) - F.col("size")
    cells = cells.select(*keys, F.floor(before / TILE).alias("tile"), F.ceil(F.col("size") / TILE).alias("parts"))
    dealt = placed.join(cells, keys).withColumn("part", F.pmod(F.xxhash64("rep"), F.col("parts")))
    grouped = dealt.groupBy("label", "dim", "tile", "part").agg(F.collect_list(F.struct("rep", "many", "embedding")).alias("members"))
    kind = classes.schema["label"].dataType.simpleString()
    boxes = grouped.select("label", "dim", "members").mapInArrow(_boxes(axes), f"label {kind}, lo array<double>, hi array<double>, ids binary, many binary, vectors binary, dim int")
    return scratch.table(boxes.withColumn("tile", F.monotonically_increasing_id()), "tiles")


def _partners(tiles: DataFrame, threshold: float) -> DataFrame:
    """Pairs of tiles (ta, tb), once each, that may hold linked vectors."""
    reach = 2 - 2 * threshold + 1e-9  # squared distance of two unit vectors
    slab = max(math.sqrt(max(reach, 0.0)), 1e-3)
    first, last = F.floor(F.col("lo")[0] / slab), F.floor(F.col("hi")[0] / slab)
    x = tiles.select("label", "dim", F.explode(F.sequence(first, last)).alias("slab"), first.alias("fa"), F.col("tile").alias("ta"), F.col("lo").alias("loa"), F.col("hi").alias("hia"))
    y = tiles.select("label", "dim", F.explode(F.sequence(first - 1, last + 1)).alias("slab"), (first - 1).alias("fb"), F.col("tile").alias("tb"), F.col("lo").alias("lob"), F.col("hi").alias("hib"))
    gaps = [F.greatest(F.lit(0.0), F.col("loa")[i] - F.col("hib")[i], F.col("lob")[i] - F.col("hia")[i]) for i in range(LEAD)]
    apart = sum((g * g for g in gaps), F.lit(0.0))
    once = F.col("slab") == F.greatest("fa", "fb")
    return x.join(y, ["label", "dim", "slab"]).where((F.col("ta") <= F.col("tb")) & once & (apart <= reach)).select("ta", "tb")


def near_vectors(vectors: DataFrame, threshold: float = 0.98, key: str = "vec_id", vector: str = "embedding", label: str = "label") -> DataFrame:
    """vectors -> (vec_id, n_links, component_id, kept), a row for each row."""
    spark = vectors.sparkSession
    scratch = Scratch(spark, "cosine")
    v = vectors.select(F.col(key).cast("long").alias("vec_id"), F.col(label).alias("label"), F.col(vector).alias("embedding"))
    fine = F.col("vec_id").isNotNull() & F.col("label").isNotNull() & F.col("embedding").isNotNull() & (F.size("embedding") > 0)
    fine = fine & F.forall("embedding", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists("embedding", lambda x: x != 0)
    v = v.withColumn("fine", F.coalesce(fine, F.lit(False)))
    classes = v.where("fine").groupBy("label", "embedding").agg(F.min("vec_id").alias("rep"), F.count(F.lit(1)).alias("many"))
    classes = scratch.table(classes.withColumn("dim", F.size("embedding")), "classes")
    axes = principal_axes(classes)
    if not axes:
        return v.select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.lit(True).alias("kept"))
    tiles = _tiles(classes, axes, scratch)
    pairs = scratch.table(_partners(tiles, threshold), "pairs")
    runs = pairs.groupBy("ta").agg(F.ceil(F.count(F.lit(1)) / RUN).alias("runs"))
    pairs = pairs.join(runs, "ta").select("ta", F.pmod(F.xxhash64("tb"), F.col("runs")).alias("run"), "tb")
    data = ["dim", "ids", "many", "vectors"]
    others = pairs.join(tiles.select(F.col("tile").alias("tb"), *data), "tb").select("ta", "run", "tb", *data)
    own = pairs.select("ta", "run").distinct().join(tiles.select(F.col("tile").alias("ta"), *data), "ta").select("ta", "run", F.lit(None).cast("long").alias("tb"), *data)
    rows = own.union(others).repartition("ta", "run").sortWithinPartitions("ta", "run", F.col("tb").asc_nulls_first())
    found = scratch.table(rows.mapInArrow(_compare(axes, threshold), "rep long, links long, root long"), "found")
    sums = found.groupBy("rep").agg(F.sum("links").alias("links"))
    label_of = connected(found.where("rep <> root").select(F.col("rep").alias("a"), F.col("root").alias("b")), scratch, "components")
    facts = classes.join(sums, "rep", "left").join(label_of, F.col("rep") == F.col("node"), "left")
    facts = facts.select(F.col("label").alias("c_label"), F.col("embedding").alias("c_embedding"), "many", F.coalesce("links", F.lit(0)).alias("links"), F.coalesce("component", "rep").alias("component"))
    out = v.join(facts, F.col("fine") & (F.col("label") == F.col("c_label")) & (F.col("embedding") == F.col("c_embedding")), "left")
    component = F.coalesce("component", "vec_id")
    links = F.coalesce(F.col("links") + F.col("many") - 1, F.lit(0)).cast("long")
    return out.select("vec_id", links.alias("n_links"), component.alias("component_id"), F.coalesce(F.col("vec_id") == component, F.lit(True)).alias("kept"))


def op7_cosine(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_vectors(load(spark, sf_dir, "embeddings"))
