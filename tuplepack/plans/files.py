"""Small files and listings through the session's file systems, so that any store Spark can reach will do."""

from __future__ import annotations

from pyspark.sql import SparkSession


def _fs(spark: SparkSession, path: str):
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    return p, p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), jvm


def put(spark: SparkSession, path: str, content: bytes) -> None:
    """Write a small file; readers see it whole or not at all (written aside, then renamed)."""
    p, fs, jvm = _fs(spark, path)
    aside = jvm.org.apache.hadoop.fs.Path(path + ".part")
    out = fs.create(aside, True)
    try:
        out.write(bytearray(content))
    finally:
        out.close()
    fs.delete(p, False)
    if not fs.rename(aside, p):
        raise OSError(f"cannot write {path}")


def get(spark: SparkSession, path: str) -> bytes:
    p, fs, jvm = _fs(spark, path)
    stream = fs.open(p)
    try:
        return bytes(jvm.org.apache.commons.io.IOUtils.toByteArray(stream))
    finally:
        stream.close()


def exists(spark: SparkSession, path: str) -> bool:
    p, fs, _ = _fs(spark, path)
    return fs.exists(p)


def delete(spark: SparkSession, path: str) -> None:
    p, fs, _ = _fs(spark, path)
    fs.delete(p, True)


def sizes(spark: SparkSession, path: str) -> dict[str, int]:
    """Bytes of every data file below a path (no hidden or checksum files)."""
    p, fs, _ = _fs(spark, path)
    out, it = {}, fs.listFiles(p, True)
    while it.hasNext():
        s = it.next()
        name = s.getPath().getName()
        if not name.startswith(("_", ".")):
            out[s.getPath().toString()] = s.getLen()
    return out
