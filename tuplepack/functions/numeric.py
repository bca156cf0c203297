"""Numbers: min-max scaling, exact integer lattices, error-bounded buckets, tolerance tests.

Everything is a column expression, so it stays inside code generation and has a SQL form.
"""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def fit_range(df: DataFrame, cols: list[str]) -> dict[str, tuple[float, float]]:
    """(min, max) of each column in one aggregation; (0, 0) for a column without values."""
    row = df.agg(*[f(F.col(c).cast("double")).alias(f"{i}_{n}") for i, c in enumerate(cols) for n, f in (("lo", F.min), ("hi", F.max))]).first()
    return {c: (row[f"{i}_lo"] or 0.0, row[f"{i}_hi"] or 0.0) for i, c in enumerate(cols)}


def scale(col, lo: float, hi: float) -> Column:
    """Min-max scaling to [0, 1]; a constant column becomes 0."""
    c = F.col(col) if isinstance(col, str) else col
    return F.lit(0.0) if hi == lo else (c.cast("double") - F.lit(lo)) / F.lit(hi - lo)


def unscale(col, lo: float, hi: float) -> Column:
    c = F.col(col) if isinstance(col, str) else col
    return c * F.lit(hi - lo) + F.lit(lo)


def bucket_count(err: float) -> int:
    """How many buckets of half-width ``err`` of the range cover it: ceil(1 / (2 err)), from the decimal literal."""
    if not err > 0:
        raise ValueError("an error threshold must be positive")
    q = 1 / (2 * Fraction(str(err)))
    return max(1, -(-q.numerator // q.denominator))


def quantize(col, lo: float, hi: float, err: float) -> Column:
    """Bucket number of a value; buckets are half-open and the maximum belongs to the last."""
    c = (F.col(col) if isinstance(col, str) else col).cast("double")
    n = bucket_count(err)
    if hi == lo:
        return F.when(c.isNotNull(), F.lit(0).cast("long"))
    return F.least(F.greatest(F.floor((c - F.lit(lo)) / F.lit((hi - lo) / n)), F.lit(0)), F.lit(n - 1)).cast("long")


def bucket_midpoint(bucket, lo: float, hi: float, err: float) -> Column:
    b = F.col(bucket) if isinstance(bucket, str) else bucket
    return F.lit(lo) + (b + F.lit(0.5)) * F.lit((hi - lo) / bucket_count(err))


def midpoints(lo: float, hi: float, err: float) -> list[float]:
    n = bucket_count(err)
    return [lo + (b + 0.5) * (hi - lo) / n for b in range(n)]


def within_tolerance(pred, value, eps: float, lo: float, hi: float) -> Column:
    """True if a prediction lies within ``eps`` of the range of the value."""
    return F.abs(pred - value) <= F.lit(eps * (hi - lo))


def to_lattice(col, kind: str, digits: int = 0) -> Column:
    """Exact integer image of a value: 'int', 'decimal' (times 10^digits), 'days', 'micros' or 'bits' of a double."""
    c = F.col(col) if isinstance(col, str) else col
    if kind == "int":
        return c.cast("long")
    if kind == "decimal":
        return F.round(c * F.lit(10**digits)).cast("long")
    if kind == "days":
        return F.unix_date(c.cast("date")).cast("long")
    if kind == "micros":
        return F.unix_micros(c.cast("timestamp"))
    raise ValueError(f"no lattice of kind {kind}")


def from_lattice(col, kind: str, spark_type: str, digits: int = 0) -> Column:
    """Inverse of ``to_lattice``; the division restores the very double whose decimal form was scaled."""
    c = F.col(col) if isinstance(col, str) else col
    if kind == "int":
        return c.cast(spark_type)
    if kind == "decimal":
        return (c.cast("double") / F.lit(float(10**digits))).cast(spark_type)
    if kind == "days":
        return F.date_from_unix_date(c.cast("int")).cast(spark_type)
    if kind == "micros":
        return F.timestamp_micros(c).cast(spark_type)
    raise ValueError(f"no lattice of kind {kind}")
