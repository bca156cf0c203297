"""Columnar codecs and their measures: runs, deltas, bit widths, entropy, Huffman lengths, run bitmaps."""

from __future__ import annotations

import heapq

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def _sliced(df: DataFrame, order: str, col: str, part: str | None) -> tuple[DataFrame, list[str]]:
    """``df`` with ``__slice``, a range of ``order``, and ``__before``, the value of the last row of the slices before
    (a struct, null in the first); and the columns that windows are to be grouped by, so that no task sorts a whole table."""
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    at = F.col(order).cast("double")
    cuts = df.agg(F.percentile_approx(at, [k / n for k in range(1, n)] or [0.5], 10_000)).first()[0] or []
    bounds = F.array(*[F.lit(float(c)) for c in sorted(set(cuts))]) if cuts else F.array().cast("array<double>")
    sliced = df.withColumn("__slice", F.size(F.filter(bounds, lambda b: b <= at)))
    keys = [part] if part else []
    lasts = sliced.groupBy(*keys, "__slice").agg(F.max_by(F.struct(F.col(col).alias("v")), order).alias("last"))
    # a row for each slice: few, whatever the table
    before = F.lag("last").over(Window.partitionBy(*(keys or [F.lit(0)])).orderBy("__slice"))
    return _with(sliced, lasts.select(*keys, "__slice", before.alias("__before")), part), [*keys, "__slice"]


def _with(sliced: DataFrame, few: DataFrame, part: str | None) -> DataFrame:
    """``sliced`` with the columns that ``few`` has for its slice (and group)."""
    few = few.withColumnRenamed("__slice", "__at")
    same = F.col("__slice") == F.col("__at")
    if part:
        few = few.withColumnRenamed(part, "__group")
        same &= F.col(part).eqNullSafe(F.col("__group"))
    return sliced.join(F.broadcast(few), same).drop("__at", "__group")


def runs(df: DataFrame, order: str, col: str, part: str | None = None) -> DataFrame:
    """(run, value, start, length): runs of equal values in ``order`` (numbers); within ``part`` groups if given."""
    sliced, by = _sliced(df, order, col, part)
    w = Window.partitionBy(*by).orderBy(order)
    lag = F.coalesce(F.lag(F.struct(F.col(col).alias("v"))).over(w), F.col("__before"))
    changed = sliced.withColumn("__new", F.when(lag.isNull(), 1).otherwise(F.coalesce((F.col(col) != lag["v"]).cast("int"), F.lit(1))))
    keys = [part] if part else []
    count = changed.groupBy(*by).agg(F.sum("__new").alias("k"))
    first = count.select(*by, (F.sum("k").over(Window.partitionBy(*(keys or [F.lit(0)])).orderBy("__slice")) - F.col("k")).alias("__first"))
    numbered = _with(changed, first, part).withColumn("run", F.col("__first") + F.sum("__new").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return numbered.groupBy(*keys, "run").agg(F.first(col).alias("value"), F.min(order).alias("start"), F.count("*").alias("length"))


def run_stats(df: DataFrame, order: str, col: str, part: str | None = None) -> DataFrame:
    """(runs, n, mean_length, longest) of a column."""
    return runs(df, order, col, part).agg(F.count("*").alias("runs"), F.sum("length").alias("n"), F.round(F.avg("length"), 6).alias("mean_length"), F.max("length").alias("longest"))


def delta(df: DataFrame, order: str, col: str, part: str | None = None) -> DataFrame:
    """``df`` with ``delta``: the difference to the row before (the value itself in the first)."""
    sliced, by = _sliced(df, order, col, part)
    lag = F.coalesce(F.lag(F.struct(F.col(col).alias("v"))).over(Window.partitionBy(*by).orderBy(order)), F.col("__before"))
    return sliced.withColumn("delta", (F.col(col) - F.coalesce(lag["v"], F.lit(0))).cast("long")).drop("__slice", "__before")


def bitpack_width(df: DataFrame, col: str) -> DataFrame:
    """(lo, hi, bits): width of the column when packed above its minimum."""
    span = F.max(col) - F.min(col)
    return df.agg(F.min(col).cast("long").alias("lo"), F.max(col).cast("long").alias("hi"), F.length(F.bin(span)).cast("long").alias("bits"))


def entropy_bits(df: DataFrame, cols: list[str]) -> DataFrame:
    """(col, n, values, bits): Shannon entropy of each column, in bits a value."""
    pairs = df.select(F.explode(F.array(*[F.struct(F.lit(c).alias("col"), F.col(c).cast("string").alias("v")) for c in cols])).alias("p")).groupBy("p.col", "p.v").agg(F.count("*").alias("n"))
    w = Window.partitionBy("col")
    p = F.col("n") / F.sum("n").over(w)
    return pairs.withColumn("h", -p * F.log2(p)).groupBy("col").agg(F.sum("n").alias("n"), F.count("*").alias("values"), F.round(F.sum("h"), 6).alias("bits"))


def huffman_lengths(counts: dict) -> dict:
    """Code length of each symbol (one symbol alone has length 1)."""
    if len(counts) == 1:
        return {k: 1 for k in counts}
    heap = [(n, i, [k]) for i, (k, n) in enumerate(sorted(counts.items(), key=lambda x: (x[1], str(x[0]))))]
    heapq.heapify(heap)
    out = dict.fromkeys(counts, 0)
    at = len(heap)
    while len(heap) > 1:
        a, b = heapq.heappop(heap), heapq.heappop(heap)
        for k in a[2] + b[2]:
            out[k] += 1
        heapq.heappush(heap, (a[0] + b[0], at, a[2] + b[2]))
        at += 1
    return out


def canonical_codes(lengths: dict) -> dict:
    """(code, length) of each symbol, codes counted up by length, then symbol."""
    out, code, last = {}, 0, 0
    for k, n in sorted(lengths.items(), key=lambda x: (x[1], x[0])):
        code <<= n - last
        out[k] = (code, n)
        code, last = code + 1, n
    return out


def huffman_pack(values: np.ndarray, lengths: dict) -> bytes:
    """The values as a bit string of canonical codes, zero-padded to whole bytes."""
    codes = canonical_codes(lengths)
    table = {k: [int(c) for c in format(code, f"0{n}b")] for k, (code, n) in codes.items()}
    bits = np.array([b for v in values.tolist() for b in table[v]], np.uint8)
    return np.packbits(bits).tobytes()


def huffman_unpack(blob: bytes, n: int, lengths: dict) -> np.ndarray:
    codes = {(size, code): k for k, (code, size) in canonical_codes(lengths).items()}
    out, code, size = [], 0, 0
    for bit in np.unpackbits(np.frombuffer(blob, np.uint8)).tolist():
        if len(out) == n:
            break
        code, size = code << 1 | bit, size + 1
        if (size, code) in codes:
            out.append(codes[size, code])
            code = size = 0
    return np.array(out)


def bitmap_pack(bits: np.ndarray) -> bytes:
    """A bit vector as the lengths of its runs, the first of zeros, in variable-length bytes."""
    flips = np.flatnonzero(np.diff(np.concatenate(([0], bits.astype(np.int8)))))
    lengths = np.diff(np.concatenate(([0], flips, [len(bits)])))
    out = bytearray()
    for n in lengths.tolist():
        while n >= 128:
            out.append(n & 127 | 128)
            n >>= 7
        out.append(n)
    return bytes(out)


def bitmap_unpack(blob: bytes) -> np.ndarray:
    lengths, n, shift = [], 0, 0
    for b in blob:
        n |= (b & 127) << shift
        shift += 7
        if b < 128:
            lengths.append(n)
            n = shift = 0
    return np.repeat(np.arange(len(lengths)) % 2, lengths).astype(np.uint8)


def huffman_cost(df: DataFrame, col: str) -> DataFrame:
    """(value, n, bits): Huffman code length of each value; the counts of a rank column are few."""
    counts = {r.v: r.n for r in df.groupBy(F.col(col).cast("long").alias("v")).agg(F.count("*").alias("n")).collect()}
    lengths = huffman_lengths(counts) if counts else {}
    return df.sparkSession.createDataFrame([(int(k), int(counts[k]), int(lengths[k])) for k in sorted(counts)], "value long, n long, bits long")
