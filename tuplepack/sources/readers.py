"""Raw tables in any format Spark reads, with an explicit schema, and archives as views."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tuplepack.plans import archive

FORMATS = ("parquet", "csv", "json", "orc", "text")


def read_raw(spark: SparkSession, path: str, fmt: str, schema: str | None = None, **options) -> DataFrame:
    """A table to compress. Text formats need a schema, so that no pass is spent on guessing one."""
    if fmt not in FORMATS:
        raise ValueError(f"no reader for {fmt}")
    if fmt in ("csv", "json") and schema is None:
        raise ValueError(f"{fmt} needs a schema")
    r = spark.read.format(fmt).options(**options)
    return (r.schema(schema) if schema else r).load(path)


def file_sizes(spark: SparkSession, path: str, glob: str = "*") -> DataFrame:
    """(path, length) of files, without reading them."""
    return spark.read.format("binaryFile").option("recursiveFileLookup", "true").option("pathGlobFilter", glob).load(path).select("path", F.col("length").cast("long").alias("length"))


def create_view(spark: SparkSession, path: str, name: str, columns: list[str] | None = None) -> DataFrame:
    """An archive as a temporary view; queries on it decode the chosen columns only."""
    df = archive.decompress(spark, path, columns)
    df.createOrReplaceTempView(name)
    return df
