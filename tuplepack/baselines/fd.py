"""Dependencies between columns: functional dependencies, their elimination, and correlations."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def find(df: DataFrame, cols: list[str]) -> DataFrame:
    """(determinant, dependent) for all ordered pairs of columns where the first fixes the second.

    One pass counts the distinct values of every column and pair (grouping sets by expansion).
    """
    one = [F.count_distinct(F.coalesce(F.col(c).cast("string"), F.lit("\0"))).alias(f"d{i}") for i, c in enumerate(cols)]
    two = [F.count_distinct(F.struct(F.col(cols[i]), F.col(cols[j]))).alias(f"p{i}_{j}") for i, j in combinations(range(len(cols)), 2)]
    row = df.agg(*one, *two)
    rows = []
    for i, j in combinations(range(len(cols)), 2):
        for a, b in ((i, j), (j, i)):
            rows.append(F.struct(F.lit(cols[a]).alias("determinant"), F.lit(cols[b]).alias("dependent"), (F.col(f"p{i}_{j}") == F.col(f"d{a}")).alias("holds")))
    return row.select(F.explode(F.array(*rows)).alias("r")).select("r.*").where("holds").drop("holds")


def drop_determined(df: DataFrame, pairs: list[tuple[str, str]]) -> tuple[DataFrame, dict[str, tuple[str, DataFrame]]]:
    """``df`` without the dependent columns, and for each its determinant and the distinct map between them."""
    gone: dict[str, tuple[str, DataFrame]] = {}
    for a, b in pairs:
        if b not in gone and a not in gone:
            gone[b] = (a, df.select(a, b).distinct())
    return df.drop(*gone), gone


def restore(kept: DataFrame, maps: dict[str, tuple[str, DataFrame]], columns: list[str]) -> DataFrame:
    for b, (a, table) in maps.items():
        kept = kept.join(table.withColumnRenamed(a, "__a"), F.col(a).eqNullSafe(F.col("__a")), "left").drop("__a")
    return kept.select(*columns)


def corr_matrix(df: DataFrame, cols: list[str]) -> DataFrame:
    """(a, b, corr) for all pairs of numeric columns, in one aggregation."""
    pairs = list(combinations(cols, 2))
    row = df.agg(*[F.corr(F.col(a).cast("double"), F.col(b).cast("double")).alias(f"r{i}") for i, (a, b) in enumerate(pairs)])
    return row.select(F.explode(F.array(*[F.struct(F.lit(a).alias("a"), F.lit(b).alias("b"), F.col(f"r{i}").alias("corr")) for i, (a, b) in enumerate(pairs)])).alias("r")).select("r.*")
