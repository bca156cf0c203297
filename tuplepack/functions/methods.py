"""Generated code of wide projections in methods that the JVM compiles."""

from __future__ import annotations

from contextlib import contextmanager

from pyspark.sql import SparkSession

LIMIT = "spark.sql.codegen.hugeMethodLimit"
#: Bytecode of a method above which the JVM only interprets it.
COMPILED = 8000


@contextmanager
def compiled(spark: SparkSession):
    """Stages run inside whose fused method is too large to be compiled are split by operator, and their expressions by method."""
    before = spark.conf.get(LIMIT, None)
    if before is None or int(before) > COMPILED:
        spark.conf.set(LIMIT, str(COMPILED))
    try:
        yield
    finally:
        if before is None:
            spark.conf.unset(LIMIT)
        else:
            spark.conf.set(LIMIT, before)
