"""Measures: sizes by part, ratios, gains, error bounds, exactness, failures, times."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tuplepack.plans import files


def _text(name: str, dtype: str):
    c = F.col(f"`{name}`")
    if dtype.startswith(("array", "map", "struct")):
        return F.to_json(c)
    return c.cast("string")


def raw_csv_bytes(df: DataFrame) -> DataFrame:
    """(n_rows, bytes): what the table takes as headerless delimited text, by one aggregation and no write."""
    width = sum((F.coalesce(F.octet_length(_text(c, t)), F.lit(0)) + 1 for c, t in df.dtypes), F.lit(0))
    return df.agg(F.count("*").alias("n_rows"), F.coalesce(F.sum(width), F.lit(0)).cast("long").alias("bytes"))


def part_of(column: str) -> str:
    if column in ("row_id", "expert", "n"):
        return "mapping"
    if column.startswith("c_") and column[2:].isdigit():
        return "codes"
    if column.startswith("f_") and column[2:].isdigit():
        return "failures"
    if column == "esc":
        return "metadata"
    return "fallback"


def column_bytes(spark: SparkSession, path: str) -> DataFrame:
    """(column, bytes): bytes of the packed columns of an archive's data, summed over its blocks."""
    data = spark.read.parquet(path)
    blobs = [c for c, t in data.dtypes if t == "binary" and c != "stats" and part_of(c) != "fallback"]
    sums = data.agg(*[F.coalesce(F.sum(F.octet_length(c)), F.lit(0)).cast("long").alias(c) for c in blobs]) if blobs else None
    if sums is None:
        return spark.createDataFrame([], "column string, bytes long")
    return sums.select(F.explode(F.array(*[F.struct(F.lit(c).alias("column"), F.col(c).alias("bytes")) for c in blobs])).alias("r")).select("r.*")


def size_breakdown(spark: SparkSession, path: str) -> dict[str, int]:
    """Bytes of an archive by part; the parts add up to the total of its files.

    What the data files hold beside packed columns (escapes, ranges, footers) counts as fallback if there are
    fallback columns, else as metadata.
    """
    from tuplepack.plans.archive import open_archive

    out = dict.fromkeys(("decoder", "codes", "failures", "mapping", "metadata", "fallback"), 0)
    data = 0
    for name, n in files.sizes(spark, path).items():
        if name.endswith("decoder.bin"):
            out["decoder"] += n
        elif name.endswith("manifest.json.gz"):
            out["metadata"] += n
        else:
            data += n
    packed = {r.column: r.bytes for r in column_bytes(spark, f"{path}/data").collect()}
    share = min(1.0, data / max(1, sum(packed.values())))  # pages may be compressed a little further
    for c, n in packed.items():
        out[part_of(c)] += int(n * share)
    out["fallback" if open_archive(spark, path).plan.fallback else "metadata"] += data - sum(int(n * share) for n in packed.values())
    out["total"] = sum(out.values())
    return out


def ratio(compressed: int, raw: int) -> float:
    """Compressed share of the original size, in percent."""
    return 100.0 * compressed / max(raw, 1)


def gain(ours: float, theirs: float) -> float:
    """How much smaller ours is: 0.25 means a quarter smaller."""
    return 1 - ours / theirs


def times_smaller(ours: float, theirs: float) -> float:
    return theirs / ours


def error_bound_report(original: DataFrame, decoded: DataFrame, key: str, bounds: dict[str, float], ranges: dict[str, tuple[float, float]]) -> DataFrame:
    """(col, max_error, bound, ok): the largest absolute error as a share of the range, against the threshold."""
    both = original.select(key, *bounds).join(decoded.select(F.col(key).alias("__k"), *[F.col(c).alias(f"__{c}") for c in bounds]), F.col(key) == F.col("__k"))
    worst = both.agg(*[F.max(F.abs(F.col(c).cast("double") - F.col(f"__{c}").cast("double"))).alias(c) for c in bounds])
    rows = [F.struct(F.lit(c).alias("col"), (F.col(c) / F.lit((ranges[c][1] - ranges[c][0]) or 1.0)).alias("max_error"), F.lit(float(b)).alias("bound")) for c, b in bounds.items()]
    return worst.select(F.explode(F.array(*rows)).alias("r")).select("r.*").withColumn("ok", F.col("max_error") <= F.col("bound") * (1 + 1e-9))


def roundtrip_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """(missing, extra): rows of ``a`` that ``b`` lacks, and the other way round, with repeats."""
    b = b.select(*a.columns)
    return a.exceptAll(b).agg(F.count("*").alias("missing")).crossJoin(b.exceptAll(a).agg(F.count("*").alias("extra")))


def failure_profile(spark: SparkSession, path: str) -> DataFrame:
    """(col, n, wrong, share): failures of each modelled column of an archive."""
    from tuplepack.plans.archive import failure_counts

    return failure_counts(spark, path).withColumn("share", F.col("wrong") / F.col("n"))


class Stopwatch:
    """Seconds by phase: tuning, compression, decompression."""

    def __init__(self):
        self.seconds: dict[str, float] = {}

    def time(self, phase: str):
        watch = self

        class _Phase:
            def __enter__(self):
                self.t = time.time()

            def __exit__(self, *_):
                watch.seconds[phase] = watch.seconds.get(phase, 0.0) + time.time() - self.t

        return _Phase()
