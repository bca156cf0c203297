"""Row ids: the position of a row in its table."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


def attach(df: DataFrame, name: str = "row_id") -> DataFrame:
    """``df`` with an increasing, unique id in input order; needs no extra job and no shuffle."""
    return df.withColumn(name, F.monotonically_increasing_id())


def attach_dense(df: DataFrame, name: str = "row_id") -> DataFrame:
    """``df`` with ids 0 .. N-1 in input order: one counting job, then an offset by partition."""
    tagged = df.withColumn("__part", F.spark_partition_id()).withColumn("__mono", F.monotonically_increasing_id())
    counts = sorted((r["__part"], r["count"]) for r in tagged.groupBy("__part").count().collect())
    offsets, at = {}, 0
    for part, n in counts:
        offsets[part], at = at, at + n
    table = df.sparkSession.createDataFrame(list(offsets.items()) or [(0, 0)], T.StructType([T.StructField("__part", T.IntegerType()), T.StructField("__offset", T.LongType())]))
    low = F.col("__mono").bitwiseAND(F.lit((1 << 33) - 1))
    return tagged.join(F.broadcast(table), "__part").withColumn(name, F.col("__offset") + low).drop("__part", "__mono", "__offset")
