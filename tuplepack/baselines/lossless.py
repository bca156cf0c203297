"""Lossless baselines: delimited text under gzip, Parquet under its codecs, and columnar codecs by measure."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplepack.operators import columnar
from tuplepack.plans import files


def gzip_size(df: DataFrame, path: str) -> int:
    """Bytes of the table as headerless gzipped text."""
    flat = df.select(*[F.to_json(f"`{c}`").alias(c) if t.startswith(("array", "map", "struct")) else F.col(f"`{c}`") for c, t in df.dtypes])
    flat.write.mode("overwrite").option("compression", "gzip").csv(path)
    return sum(files.sizes(df.sparkSession, path).values())


def parquet_size(df: DataFrame, path: str, codec: str = "snappy", version2: bool = False) -> int:
    """Bytes of the table as Parquet."""
    w = df.write.mode("overwrite").option("compression", codec)
    (w.option("parquet.writer.version", "PARQUET_2_0") if version2 else w).parquet(path)
    return sum(files.sizes(df.sparkSession, path).values())


def codec_sizes(df: DataFrame, cols: list[str], order: str, part: str | None = None) -> DataFrame:
    """(col, dictionary_bits, run_bits, delta_bits): estimated size of integer columns under three codecs."""
    out = None
    for c in cols:
        n = F.count("*")
        width = F.length(F.bin(F.count_distinct(c)))
        dictionary = df.agg((n * width).cast("long").alias("dictionary_bits"))
        length_bits = F.length(F.bin("length")).cast("long")
        runs = columnar.runs(df, order, c, part).agg((F.count("*") * F.length(F.bin(F.count_distinct("value"))) + F.sum(length_bits)).cast("long").alias("run_bits"))
        deltas = columnar.delta(df, order, c, part).agg((F.count("*") * F.length(F.bin(F.max("delta") - F.min("delta")))).cast("long").alias("delta_bits"))
        row = dictionary.crossJoin(runs).crossJoin(deltas).select(F.lit(c).alias("col"), "*")
        out = row if out is None else out.unionAll(row)
    return out
