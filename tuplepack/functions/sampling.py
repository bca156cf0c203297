"""Deterministic samples: the same rows whatever the partitioning."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def multiplicative_hash(col, modulus: int = 1 << 32, seed: int = 0) -> Column:
    """A hash of a long that plain SQL can compute too: (id + seed) * 2654435761 mod modulus."""
    c = (F.col(col) if isinstance(col, str) else col).cast("long")
    return F.pmod((c + F.lit(seed)) * F.lit(2654435761), F.lit(modulus))


def hash_sample(df: DataFrame, rows: int, total: int, seed: int, keys: list[str] | None = None) -> DataFrame:
    """About ``rows`` rows with the lowest hashes of ``keys`` (default: all columns): a filter, then an exact cut."""
    cols = keys or [c for c, t in df.dtypes if not t.startswith("map")]
    h = F.pmod(F.xxhash64(F.lit(seed), *[F.col(f"`{c}`") for c in cols]), F.lit(1 << 32))
    if rows >= total:
        return df
    near = min(1.0, 1.2 * rows / total + 64 / total)
    return df.withColumn("__h", h).where(F.col("__h") < int((1 << 32) * near)).orderBy("__h").limit(rows).drop("__h")


def stratified(df: DataFrame, col: str, per_value: int, key: str, seed: int = 0) -> DataFrame:
    """``per_value`` rows of each value of ``col``, lowest hash of ``key`` first."""
    from pyspark.sql import Window

    w = Window.partitionBy(col).orderBy(multiplicative_hash(key, seed=seed), key)
    return df.withColumn("__r", F.row_number().over(w)).where(F.col("__r") <= per_value).drop("__r")
