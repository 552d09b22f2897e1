"""Column builders of the engine: time, statistics, sparse vectors.  All stay in the JVM."""

from __future__ import annotations

import math
import re

from pyspark.sql import Column
from pyspark.sql import functions as F

UNITS = {"us": 1, "ms": 1_000, "second": 1_000_000, "minute": 60_000_000, "hour": 3_600_000_000, "day": 86_400_000_000, "week": 7 * 86_400_000_000}


def micros(span: int | str) -> int:
    """Microseconds of a whole number (as it is) or of text such as '6 hours' or '15 min'."""
    if isinstance(span, int):
        return span
    total = 0
    for number, unit in re.findall(r"(\d+)\s*([a-z]+)", span.lower()):
        name = next((u for u in UNITS if u == unit or u.startswith(unit.rstrip("s")) and u not in ("us", "ms")), None)
        if name is None:
            raise ValueError(f"no unit of time: {unit}")
        total += int(number) * UNITS[name]
    if not total:
        raise ValueError(f"no span of time: {span}")
    return total


def to_micros(column: str | Column) -> Column:
    """A timestamp, with or without a zone, as microseconds (session zone: UTC)."""
    c = F.col(column) if isinstance(column, str) else column
    return F.unix_micros(c.cast("timestamp"))


def half_up(x: Column) -> Column:
    """A double as a whole number, halves away from zero: what round gives, without a decimal number for each row."""
    near = F.rint(x)  # halves to even; the difference is exact
    return (near + F.when((x > 0) & (x - near == 0.5), 1.0).when((x < 0) & (x - near == -0.5), -1.0).otherwise(0.0)).cast("long")


def _exact_floor(a: Column, n: int) -> Column:
    # the difference is a multiple of n, so integral division is exact where a double would round
    return F.call_function("div", a - F.pmod(a, F.lit(n)), F.lit(n))


def hop_end(t: Column, hop: int, origin: int = 0) -> Column:
    """The first report after t on a grid of hops."""
    return (_exact_floor(t - F.lit(origin), hop) + 1) * F.lit(hop) + F.lit(origin)


def span_ids(le: Column, re: Column, width: int, back: int = 0, ahead: int = 0, origin: int = 0) -> Column:
    """Ids of the spans on whose answers an event has a say: from ahead before it begins to back after its last instant."""
    return F.sequence(_exact_floor(le - F.lit(ahead + origin), width), _exact_floor(re - F.lit(1) + F.lit(back - origin), width))


def z_score(clicks_with: Column, shown_with: Column, clicks: Column, shown: Column) -> Column:
    """Two-proportion z with unpooled variance of a keyword's rate against the rate without it; null where it has no variance."""
    rest_c, rest_i = clicks - clicks_with, shown - shown_with
    p, q = clicks_with / shown_with, rest_c / rest_i
    variance = p * (1 - p) / shown_with + q * (1 - q) / rest_i
    return F.when((shown_with > 0) & (rest_i > 0) & (variance > 0), (p - q) / F.sqrt(variance))


def normal_cdf(z: Column) -> Column:
    """Normal distribution function by a rational approximation of the error function (error below 1.5e-7)."""
    x = F.abs(z) / F.lit(math.sqrt(2))
    t = 1 / (1 + 0.3275911 * x)
    poly = t * (0.254829592 + t * (-0.284496736 + t * (1.421413741 + t * (-1.453152027 + t * 1.061405429))))
    erf = 1 - poly * F.exp(-x * x)
    return F.when(z >= 0, 0.5 * (1 + erf)).otherwise(0.5 * (1 - erf))


def p_value(z: Column) -> Column:
    return 2 * (1 - normal_cdf(F.abs(z)))


#: Two-sided confidence levels and their thresholds.
CONFIDENCE = {0.80: 1.28, 0.95: 1.96, 0.99: 2.56}


def sigmoid(x: Column) -> Column:
    return 1 / (1 + F.exp(-x))


def decay(age: Column, half_life: int, kind: str = "exp", reach: int | None = None) -> Column:
    """Weight of an event by its age: exponential with a half life, or falling in a line to 0 at the reach."""
    if kind == "exp":
        return F.exp(-math.log(2) * age / F.lit(float(half_life)))
    return F.greatest(F.lit(0.0), 1 - age / F.lit(float(reach or half_life)))


def sparse_dot(a: Column, b: Column) -> Column:
    """Dot product of two map<string,double> columns."""
    keys = F.map_keys(F.map_filter(a, lambda k, v: F.map_contains_key(b, k)))
    return F.aggregate(keys, F.lit(0.0), lambda s, k: s + F.element_at(a, k) * F.element_at(b, k))


def seeded_share(seed: int, *columns: str) -> Column:
    """A number in [0, 1) from the columns alone: the same on every run and after every failure."""
    return F.pmod(F.xxhash64(F.lit(seed), *[F.col(c) for c in columns]), F.lit(1_000_000)) / F.lit(1_000_000.0)


def overlaps(l_le: Column, l_re: Column, r_le: Column, r_re: Column) -> Column:
    return (l_le < r_re) & (r_le < l_re)


def confidence_to_z(level: float) -> float:
    """The threshold for a two-sided level of confidence: a listed one, else by halving the distribution function."""
    if level in CONFIDENCE:
        return CONFIDENCE[level]
    lo, hi = 0.0, 40.0
    for _ in range(80):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if math.erf(mid / math.sqrt(2)) < level else (lo, mid)
    return lo
