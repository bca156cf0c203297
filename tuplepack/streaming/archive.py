"""Streams: archive every micro-batch with an already tuned model; windows, sessions and drift beside it."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tuplepack import metrics
from tuplepack.model.fixedpoint import FixedModel
from tuplepack.plans import archive, files
from tuplepack.plans.archive import Options
from tuplepack.plans.plan import TablePlan


def compress_stream(stream: DataFrame, path: str, plan: TablePlan, model: FixedModel, checkpoint: str, opt: Options | None = None, trigger: dict | None = None):
    """A query that writes each micro-batch as the segment ``batch=<id>``; a repeated batch replaces its segment.

    The model stays as it is; values it has never seen become escapes, so every segment is exact (or
    within the thresholds). ``segment.json`` of a segment holds its row count, raw and compressed bytes.
    """

    def write(batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        kept = batch.persist()
        try:
            target = f"{path}/batch={batch_id}"
            archive.compress(kept, target, plan, model, opt)
            raw = metrics.raw_csv_bytes(kept).first()
            size = sum(files.sizes(spark, target).values())
            files.put(spark, f"{target}/segment.json", json.dumps({"batch": batch_id, "rows": raw.n_rows, "raw": raw.bytes, "bytes": size}).encode())
        finally:
            kept.unpersist()

    return stream.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).start()


def segments(spark: SparkSession, path: str) -> list[str]:
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    fs = p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    found = [s.getPath().toString() for s in fs.listStatus(p) if s.getPath().getName().startswith("batch=")]
    return sorted(s for s in found if files.exists(spark, f"{s}/segment.json"))


def read_stream_archive(spark: SparkSession, path: str, columns: list[str] | None = None) -> DataFrame | None:
    """All finished segments of a streamed archive as one table; segments of one model are read together."""
    alike: dict[tuple, list[str]] = {}
    for s in segments(spark, path):
        alike.setdefault((files.get(spark, f"{s}/decoder.bin"), files.get(spark, f"{s}/{archive.MANIFEST}")), []).append(s)
    out = None
    for group in alike.values():
        part = archive.decompress(spark, group[0], columns, data=[f"{s}/data" for s in group])
        out = part if out is None else out.unionByName(part)
    return out


def segment_report(spark: SparkSession, path: str) -> DataFrame:
    rows = [json.loads(files.get(spark, f"{s}/segment.json")) for s in segments(spark, path)]
    return spark.createDataFrame([(r["batch"], r["rows"], r["raw"], r["bytes"]) for r in rows], "batch long, rows long, raw long, bytes long")


def events_stream(spark: SparkSession, path: str, schema: T.StructType, files_per_batch: int = 1) -> DataFrame:
    """A file stream of event tables, its time as a timestamp, so that it can carry a watermark."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(path)


def timed(stream: DataFrame, column: str = "ts", delay: str = "1 hour") -> DataFrame:
    return stream.withColumn(column, F.col(column).cast("timestamp")).withWatermark(column, delay)


def window_counts(events: DataFrame, size: str = "1 day", slide: str | None = None) -> DataFrame:
    """(start, event_type, n, total): tumbling or sliding windows; works on tables and streams."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("start"), "event_type", "n", "total")


def sessions(events: DataFrame, gap: str = "1 hour") -> DataFrame:
    """(user_id, start, end, n): activity of each user without a pause of ``gap``."""
    return events.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def deduplicated(stream: DataFrame, key: str = "event_id") -> DataFrame:
    return stream.dropDuplicatesWithinWatermark([key])


def drift(ratios: list[float], tuned: float, slack: float = 0.2, run: int = 3) -> bool:
    """True if the last ``run`` segments compress worse than the tuned ratio by more than ``slack``."""
    return len(ratios) >= run and all(r > tuned * (1 + slack) for r in ratios[-run:])
