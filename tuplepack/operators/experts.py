"""Mapping of tuples to experts: labels, groups with positions, groups without; and which is smaller."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplepack.operators import columnar


def labelled(df: DataFrame) -> DataFrame:
    """All tuples together, each with its expert's label; nothing moves."""
    return df


def grouped(df: DataFrame, keep_index: bool = True, expert: str = "expert", row_id: str = "row_id") -> DataFrame:
    """Tuples by expert, in their order; ranges of row ids spread a large expert over tasks."""
    out = df.repartitionByRange(expert, row_id).sortWithinPartitions(expert, row_id)
    return out if keep_index else out.drop(row_id)


def mapping_bits(df: DataFrame, expert: str = "expert", row_id: str = "row_id", part: str | None = None) -> DataFrame:
    """(label_bits, index_bits): run-length coded labels against delta-coded positions of the groups."""
    bits = lambda c: F.length(F.bin(c)).cast("long")
    runs = columnar.runs(df, row_id, expert, part)
    label = runs.agg(F.coalesce(F.sum(bits("length") + bits(F.greatest(F.col("value").cast("long"), F.lit(1)))), F.lit(0)).cast("long").alias("label_bits"))
    index = columnar.delta(df.select(row_id, expert), row_id, row_id, expert).agg(F.coalesce(F.count("*") * bits(F.max("delta")), F.lit(0)).cast("long").alias("index_bits"))
    return label.crossJoin(index)


def choose(df: DataFrame, keep_order: bool = True, experts: int = 2) -> str:
    """Layout for a sample with row ids and experts: '' for one expert, 'unordered' if order may go, else the smaller."""
    if experts == 1:
        return ""
    if not keep_order:
        return "unordered"
    row = mapping_bits(df).first()
    return "labelled" if row.label_bits <= row.index_bits else "grouped"
