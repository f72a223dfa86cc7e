"""Domain expressions that stay inside the JVM."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def soft_threshold(c: Column, t: float | Column) -> Column:
    return F.signum(c) * F.greatest(F.abs(c) - F.lit(t), F.lit(0.0))


def nonneg(c: Column) -> Column:
    return F.greatest(c, F.lit(0.0))


def dct_basis(k: Column, t: Column, n: int | Column) -> Column:
    """Value at tick t of the k-th orthonormal cosine of length n."""
    n = F.lit(n) if isinstance(n, int) else n
    scale = F.when(k == 0, F.sqrt(1.0 / n)).otherwise(F.sqrt(2.0 / n))
    return scale * F.cos(F.lit(math.pi) * k * (2 * t + 1) / (2 * n))


def idct_basis(t: Column, k: Column, n: int | Column) -> Column:
    return dct_basis(k, t, n)


def interval_overlap(a: Column, b: Column, c: Column, d: Column) -> Column:
    """Length of the overlap of [a, b) and [c, d)."""
    return F.greatest(F.least(b, d) - F.greatest(a, c), F.lit(0))


def overlaps(a: Column, b: Column, c: Column, d: Column) -> Column:
    return (a < d) & (c < b)


def contains(a: Column, b: Column, c: Column, d: Column) -> Column:
    """[a, b) contains [c, d)."""
    return (a <= c) & (d <= b)


def red(base: Column, proposed: Column) -> Column:
    """Relative error difference; 0 where both errors are 0."""
    return F.coalesce(F.try_divide(base - proposed, F.greatest(base, proposed)), F.lit(0.0))


def red_sign(value: Column, thr: float = 0.015) -> Column:
    return F.when(value > thr, 1).when(value < -thr, -1).otherwise(0)


def regime(rd: Column, shift: Column) -> Column:
    return F.when(shift > rd, "gap").when(shift == rd, "touch").otherwise("overlap")


def is_gap(rd: Column, shift: Column) -> Column:
    return shift > rd


def tick_of(ts: Column, origin: str, days: int = 7) -> Column:
    """Number of whole ticks of ``days`` days between the origin date and ts."""
    return F.floor(F.datediff(ts.cast("date"), F.lit(origin).cast("date")) / days).cast("int")


def hour_of(ts: Column, origin: str) -> Column:
    return F.floor((F.unix_micros(ts.cast("timestamp")) - F.unix_micros(F.lit(origin).cast("timestamp"))) / 3_600_000_000).cast("int")


def prefix_sum(a: Column) -> Column:
    """Running sums of an array with a leading 0."""
    return F.aggregate(a, F.array(F.lit(0.0)), lambda acc, x: F.concat(acc, F.array(F.element_at(acc, -1) + x)))


def roughness(a: Column) -> Column:
    """Sum of squared first differences of an array."""
    n = F.size(a)
    steps = F.zip_with(F.slice(a, F.lit(2), n), F.slice(a, F.lit(1), n - 1), lambda x, y: (x - y) * (x - y))
    return F.when(n > 1, F.aggregate(steps, F.lit(0.0), lambda s, v: s + v)).otherwise(F.lit(0.0))


def report_sums(a: Column, starts: Column, ends: Column) -> Column:
    """Sum of an array over each half-open run."""
    return F.zip_with(starts, ends, lambda s, e: F.aggregate(F.slice(a, s + 1, e - s), F.lit(0.0), lambda t, v: t + v))


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, v: s + v)


def l1(c: Column) -> Column:
    return F.sum(F.abs(c))


def l2(c: Column) -> Column:
    return F.sqrt(F.sum(c * c))


def linf(c: Column) -> Column:
    return F.max(F.abs(c))


def hash_fraction(key: Column) -> Column:
    """A portable uniform in [0, 1) from md5."""
    return F.conv(F.substring(F.md5(key), 1, 8), 16, 10).cast("long") / F.lit(4294967296.0)


def hash_int(key: Column, size: int | Column) -> Column:
    """A portable uniform integer in [0, size) from md5."""
    return (F.conv(F.substring(F.md5(key), 1, 8), 16, 10).cast("long") % (F.lit(size) if isinstance(size, int) else size)).cast("int")


def rounded(c: Column, digits: int = 6) -> Column:
    """Rounded, with negative zero made zero."""
    return F.round(c, digits) + F.lit(0.0)


def six(c: Column) -> Column:
    return rounded(c, 6)
