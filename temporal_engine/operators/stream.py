"""A temporal relation: rows with a validity interval [le, re) in microseconds, and the operators on it.

Operators are defined on the relation, never on the order of arrival: nothing here reads a clock or an unseeded number.
``keys`` is the scope of a grouped sub-plan: inside it every operator works within each key.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import micros, to_micros
from . import joins, lifetimes, snapshots

LE, RE = "le", "re"


@dataclass(frozen=True)
class TStream:
    df: DataFrame
    keys: tuple[str, ...] = ()
    #: The common lifetime, where all events have one: sliding aggregates that can't be undone use it.
    width: int | None = field(default=None)

    # -- in and out ---------------------------------------------------------------------------------------------------
    @classmethod
    def points(cls, df: DataFrame, time: str, raw: bool = True) -> TStream:
        """Point events: one microsecond long.  raw: the time column holds microseconds, else a timestamp."""
        t = F.col(time).cast("long") if raw else to_micros(time)
        return cls(df.withColumn(LE, t).withColumn(RE, F.col(LE) + 1), width=1)

    @classmethod
    def intervals(cls, df: DataFrame, start: str, end: str, raw: bool = True) -> TStream:
        """Interval events; rows whose end is not after their start are never valid and are dropped."""
        at = (lambda c: F.col(c).cast("long")) if raw else to_micros
        return cls(df.withColumn(LE, at(start)).withColumn(RE, at(end)).where(f"{LE} < {RE}"))

    @property
    def payload(self) -> list[str]:
        return [c for c in self.df.columns if c not in (LE, RE)]

    def to_rows(self, *columns: str) -> DataFrame:
        return self.df.select(*(columns or self.df.columns))

    def to_edges(self) -> DataFrame:
        """Two rows an event: where it begins (+1) and ends (-1)."""
        return self.df.select(*self.payload, F.inline(F.array(F.struct(F.col(LE).alias("t"), F.lit(1).alias("edge")), F.struct(F.col(RE).alias("t"), F.lit(-1).alias("edge")))))

    def to_points(self) -> TStream:
        return replace(self, df=self.df.withColumn(RE, F.col(LE) + 1), width=1)

    def snapshots_at(self, times: DataFrame, column: str = "t") -> DataFrame:
        """The relation as of each of a list of instants (a small list: it is joined by range)."""
        return times.join(self.df, (F.col(LE) <= F.col(column)) & (F.col(column) < F.col(RE)))

    def _with(self, df: DataFrame, width: int | None = None) -> TStream:
        return replace(self, df=df, width=width)

    # -- stateless ----------------------------------------------------------------------------------------------------
    def where(self, condition: str | Column) -> TStream:
        return self._with(self.df.where(condition), self.width)

    def select(self, *columns: str | Column) -> TStream:
        return self._with(self.df.select(*columns, LE, RE), self.width)

    def with_cols(self, **columns: Column) -> TStream:
        return self._with(self.df.withColumns(columns), self.width)

    # -- lifetimes ----------------------------------------------------------------------------------------------------
    def window(self, w: int | str) -> TStream:
        w = micros(w)
        return self._with(lifetimes.sliding(self.df, w), w)

    def hop(self, h: int | str, w: int | str, origin: int = 0) -> TStream:
        h, w = micros(h), micros(w)
        return self._with(lifetimes.hopping(self.df, h, w, origin), w if w % h == 0 else None)

    def tumble(self, w: int | str, origin: int = 0) -> TStream:
        return self.hop(w, w, origin)

    def extend_back(self, d: int | str) -> TStream:
        return self.shift(-micros(d), 0)

    def shift(self, dl: int, dr: int) -> TStream:
        width = None if self.width is None else self.width + dr - dl
        return self._with(lifetimes.shifted(self.df, dl, dr), width)

    def forever(self) -> TStream:
        return self._with(lifetimes.unbounded(self.df))

    def until_next(self, *keys: str) -> TStream:
        return self._with(lifetimes.until_next(self.df, [*self.keys, *keys]))

    # -- snapshots ----------------------------------------------------------------------------------------------------
    def count(self, name: str = "n", coalesce: bool = False, emit_zero: bool = False) -> TStream:
        out = snapshots.sweep(self.df, list(self.keys), {name: None}, emit_zero=emit_zero)
        return self._with(snapshots.coalesce(out, list(self.keys), [name]) if coalesce else out)

    def agg(self, **parts: tuple[str, str]) -> TStream:
        """name=(function, column): count, sum, avg, var by running differences; min, max, distinct, collect and topN over frames;
        a Python function of a snapshot's values in an ordered pass."""
        kinds = {f for f, _ in parts.values()}
        if any(callable(f) for f in kinds):
            return self._with(snapshots.general(self.df, list(self.keys), parts))
        if kinds <= {"count", "sum", "avg", "var"}:
            return self._with(snapshots.invertible(self.df, list(self.keys), parts))
        if self.width is not None:
            return self._with(snapshots.framed(self.df, list(self.keys), parts, self.width))
        return self._with(snapshots.general(self.df, list(self.keys), parts))

    def coalesce_adjacent(self, *values: str) -> TStream:
        return self._with(snapshots.coalesce(self.df, list(self.keys), list(values) or [c for c in self.payload if c not in self.keys]))

    # -- composition --------------------------------------------------------------------------------------------------
    def group_apply(self, keys: str | list[str], plan: Callable[[TStream], TStream], partitions: int | None = None) -> TStream:
        """The sub-plan within each key: its operators take the keys over, there is no job for each group."""
        own = [keys] if isinstance(keys, str) else list(keys)
        df = self.df.repartition(partitions, *own) if partitions else self.df
        return replace(plan(replace(self, df=df, keys=(*self.keys, *own))), keys=self.keys)

    def union(self, *others: TStream) -> TStream:
        df = self.df
        for o in others:
            df = df.unionByName(o.df, allowMissingColumns=True)
        same = {self.width, *(o.width for o in others)}
        return self._with(df, self.width if len(same) == 1 else None)

    def multicast(self, n: int, cache: bool = False) -> tuple[TStream, ...]:
        """One relation for several readers; cache: kept for them, with its storage the caller's to free."""
        df = self.df.persist() if cache else self.df
        return tuple(self._with(df, self.width) for _ in range(n))

    def tjoin(self, other: TStream, on: list[str], where: str | Column | None = None, mode: str = "intervals", bucket: int | None = None) -> TStream:
        return self._with(joins.temporal_join(self.df, other.df, [*self.keys, *on], where, mode, bucket))

    def as_of(self, other: TStream, on: list[str], columns: list[str]) -> TStream:
        return self._with(joins.as_of(self.df, other.df, [*self.keys, *on], columns), self.width)

    def tanti(self, other: TStream, on: list[str]) -> TStream:
        return self._with(joins.hit(self.df, other.df, [*self.keys, *on], keep=False), self.width)

    def tsemi(self, other: TStream, on: list[str]) -> TStream:
        return self._with(joins.hit(self.df, other.df, [*self.keys, *on], keep=True), self.width)

    def udo(self, fn: Callable, schema: str, hop: int | str, window: int | str, origin: int = 0) -> TStream:
        """fn(pandas rows of a window) -> pandas rows, for each key and report; results live until the next report."""
        return self._with(snapshots.user_operator(self.df, list(self.keys), fn, schema, micros(hop), micros(window), origin))
