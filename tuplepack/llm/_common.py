"""Shared helpers: tables, durable intermediate results, vectorised text hashing."""

from __future__ import annotations

import ctypes
import tempfile
import uuid

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession

DOC_COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: the session's checkpoint folder.

    Where none is named, a local folder does for a master on this machine; a cluster has to name one.
    """
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    sc = spark.sparkContext
    if not sc._jsc.sc().getCheckpointDir().isDefined():
        if not sc.master.startswith("local[") and sc.master != "local":
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="tuplepack-"))
    return sc._jsc.sc().getCheckpointDir().get().rstrip("/")


def fresh(name: str, taken: list[str]) -> str:
    """``name``, with underscores behind it until no column of ``taken`` is called so."""
    known = {c.lower() for c in taken}
    while name.lower() in known:
        name += "_"
    return name


#: Folders of this process's settled tables that are still there.
_SETTLED: list[str] = []


def settle(df: DataFrame) -> DataFrame:
    """Write ``df`` as Parquet into the shared folder and read it back: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/tuplepack/{uuid.uuid4().hex}"
    df.write.parquet(path)
    _SETTLED.append(path)
    return spark.read.schema(df.schema).parquet(path)


def drop_settled(df: DataFrame) -> None:
    """Delete the files behind a DataFrame made by ``settle``."""
    for f in df.inputFiles()[:1]:
        if "/tuplepack/" in f:
            name = f.split("/tuplepack/")[1].split("/")[0]
            for path in [p for p in _SETTLED if p.endswith(f"/{name}")]:
                _delete(df.sparkSession, path)


def _delete(spark: SparkSession, path: str) -> None:
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)
    _SETTLED.remove(path)


def settle_only(make) -> DataFrame:
    """``settle(make())``, and all tables that were settled on the way are deleted."""
    before = set(_SETTLED)
    out = settle(make())
    last = _SETTLED[-1]
    for path in [p for p in _SETTLED if p not in before and p != last]:
        _delete(out.sparkSession, path)
    return out


def task_count(df: DataFrame) -> int:
    """A partition count for a keyed exchange that grows with the session's setting."""
    return int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))


#: XXH64 multipliers (fixed values of the published hash).
P1, P2, P3, P4, P5 = (
    np.uint64(0x9E3779B185EBCA87),
    np.uint64(0xC2B2AE3D27D4EB4F),
    np.uint64(0x165667B19E3779F9),
    np.uint64(0x85EBCA77C2B2AE63),
    np.uint64(0x27D4EB2F165667C5),
)


def _rotl(x, r):
    return (x << np.uint64(r)) | (x >> np.uint64(64 - r))


def _round(acc, lane):
    return _rotl(acc + lane * P2, 31) * P1


def xxh64_spans(data: bytes, starts: np.ndarray, lengths: np.ndarray, seed: int = 42) -> np.ndarray:
    """XXH64 of many byte spans of one buffer at once."""
    n = len(starts)
    if not n:
        return np.zeros(0, np.uint64)
    padded = data + b"\0" * 8
    lane64 = np.ndarray((len(padded) - 7,), "<u8", padded, strides=(1,))
    lane32 = np.ndarray((len(padded) - 3,), "<u4", padded, strides=(1,))
    byte = np.frombuffer(padded, np.uint8)
    seed64 = np.uint64(seed)
    with np.errstate(over="ignore"):
        acc = np.full(n, seed64 + P5, np.uint64)
        at = starts.astype(np.int64).copy()
        left = lengths.astype(np.int64).copy()
        wide = np.flatnonzero(left >= 32)
        if len(wide):
            v = [np.full(len(wide), s, np.uint64) for s in (seed64 + P1 + P2, seed64 + P2, seed64, seed64 - P1)]
            live = np.arange(len(wide))
            pos, rest = at[wide], left[wide]
            while len(live):
                for j in range(4):
                    v[j][live] = _round(v[j][live], lane64[pos[live] + 8 * j])
                pos[live] += 32
                rest[live] -= 32
                live = live[rest[live] >= 32]
            total = _rotl(v[0], 1) + _rotl(v[1], 7) + _rotl(v[2], 12) + _rotl(v[3], 18)
            for lane in v:
                total = (total ^ _round(np.uint64(0), lane)) * P1 + P4
            acc[wide], at[wide], left[wide] = total, pos, rest
        acc += lengths.astype(np.uint64)
        for _ in range(3):
            idx = np.flatnonzero(left >= 8)
            if not len(idx):
                break
            acc[idx] = _rotl(acc[idx] ^ _round(np.uint64(0), lane64[at[idx]]), 27) * P1 + P4
            at[idx] += 8
            left[idx] -= 8
        idx = np.flatnonzero(left >= 4)
        if len(idx):
            acc[idx] = _rotl(acc[idx] ^ (lane32[at[idx]].astype(np.uint64) * P1), 23) * P2 + P3
            at[idx] += 4
            left[idx] -= 4
        for _ in range(3):
            idx = np.flatnonzero(left > 0)
            if not len(idx):
                break
            acc[idx] = _rotl(acc[idx] ^ (byte[at[idx]].astype(np.uint64) * P5), 11) * P1
            at[idx] += 1
            left[idx] -= 1
        acc ^= acc >> np.uint64(33)
        acc *= P2
        acc ^= acc >> np.uint64(29)
        acc *= P3
        acc ^= acc >> np.uint64(32)
    return acc


def word_spans(texts: list) -> tuple[bytes, np.ndarray, np.ndarray, np.ndarray]:
    """Words ``[^\\x20\\x09-\\x0D]+`` of ASCII-lower-cased texts in one buffer, single-spaced.

    Returns (buffer, word starts, word ends, words per text). Null texts count as empty.
    """
    return byte_spans([t.encode("utf-8", "surrogatepass").lower() if t else b"" for t in texts])


def byte_spans(texts: list[bytes]) -> tuple[bytes, np.ndarray, np.ndarray, np.ndarray]:
    """As ``word_spans``, of bytes that are lower-cased already."""
    parts, counts = [], np.zeros(len(texts), np.int64)
    for i, t in enumerate(texts):
        words = t.split()
        counts[i] = len(words)
        if words:
            parts.append(b" ".join(words))
    data = b" ".join(parts)
    if not data:
        return b"", np.zeros(0, np.int64), np.zeros(0, np.int64), counts
    gaps = np.flatnonzero(np.frombuffer(data, np.uint8) == 32)
    return data, np.concatenate(([0], gaps + 1)), np.concatenate((gaps, [len(data)])), counts


def shingle_hashes(texts: list, k: int, seed: int = 42) -> tuple[np.ndarray, np.ndarray]:
    """XXH64 of every k-word shingle (repeats kept) and the number per text; short texts give one shingle."""
    data, starts, ends, words = word_spans(texts)
    counts = np.where(words > 0, np.maximum(words - k + 1, 1), 0)
    first = np.concatenate(([0], np.cumsum(words)[:-1])) if len(words) else words
    inside = np.arange(int(counts.sum())) - np.repeat(np.cumsum(counts) - counts, counts)
    at = np.repeat(first, counts) + inside
    last = at + np.repeat(np.minimum(words, k), counts) - 1
    return xxh64_spans(data, starts[at], ends[last] - starts[at], seed), counts


def digests(texts: list) -> tuple[pa.Array, pa.Array]:
    """128 bits of each text (null: that of the empty text), as two columns."""
    raw = b"".join(xxhash.xxh3_128_digest((t or "").encode("utf-8", "surrogatepass")) for t in texts)
    both = np.frombuffer(raw, "<i8").reshape(-1, 2)
    return pa.array(np.ascontiguousarray(both[:, 0])), pa.array(np.ascontiguousarray(both[:, 1]))


def with_digest(df: DataFrame, text: str) -> DataFrame:
    """``df`` with the digest of a column as lo and hi."""
    from pyspark.sql import types as T

    at = df.columns.index(text)
    schema = T.StructType([*df.schema.fields, *[T.StructField(c, T.LongType()) for c in ("lo", "hi")]])

    def run(it):
        for b in batches(it):
            yield pa.RecordBatch.from_arrays([*b.columns, *digests(b.column(at).to_pylist())], names=schema.names)

    return df.mapInArrow(run, schema)


def batches(it, most_bytes: int = 1_000_000):
    """Split Arrow record batches so that each piece holds about ``most_bytes`` (or a single row).

    Workers serve many tasks; at the end of each, what it freed goes back to the system.
    """
    for batch in it:
        rows = batch.num_rows
        if not rows:
            continue
        step = max(1, int(rows * most_bytes / max(batch.nbytes, 1)))
        for i in range(0, rows, step):
            yield batch.slice(i, step)
    give_back()


def give_back() -> None:
    """Return freed memory to the system, where the C library can."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


SIEVE_BITS = 24


def sieve_hash(*cols):
    """The sieve position of a key: the low bits of its hash."""
    from pyspark.sql import functions as F

    return F.xxhash64(*cols).bitwiseAND(F.lit((1 << SIEVE_BITS) - 1))


def sieve(keys: DataFrame, *cols) -> np.ndarray:
    """A bitmap of the keys of ``keys``: 2 MB, whatever the input; built by aggregation, gathered by slot."""
    from pyspark.sql import functions as F

    slots = keys.select(sieve_hash(*cols).alias("h")).groupBy(F.shiftright("h", 6).cast("int").alias("slot")).agg(F.bit_or(F.expr("shiftleft(1L, cast(h & 63 as int))")).alias("bits"))
    out = np.zeros(1 << (SIEVE_BITS - 6), np.uint64)
    for slot, bits in slots.collect():
        out[slot] = np.int64(bits).view(np.uint64)
    return out


def sieved(bits: np.ndarray, h: np.ndarray) -> np.ndarray:
    """Which positions ``h`` are set in the bitmap."""
    return (bits[h >> 6] >> (h & 63).astype(np.uint64) & np.uint64(1)).astype(bool)


def route(df: DataFrame, bits: np.ndarray, *cols) -> tuple[DataFrame, DataFrame]:
    """(rows whose key may be in the sieve, all others): only the former need an exact join, so only they are shuffled."""
    sent = df.sparkSession.sparkContext.broadcast(bits)
    marked = df.withColumn("__sieve", sieve_hash(*cols))

    def side(wanted):
        def run(it):
            for b in batches(it, 8_000_000):
                hit = sieved(sent.value, b.column(b.num_columns - 1).to_numpy(zero_copy_only=False))
                yield b.filter(pa.array(hit == wanted)).select(range(b.num_columns - 1))

        return marked.mapInArrow(run, df.schema)

    return side(True), side(False)
