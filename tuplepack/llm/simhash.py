"""Near-duplicate detection by SimHash and anchor points of a covering code.

The 64 fingerprint bits are cut into two blocks of 23 bits and one of 18. Each block is covered by the
perfect binary Golay code: every 23-bit word lies within three bits of exactly one codeword. The
triples of codewords (36 bits) are the anchors, so their number stays far above that of any table's
fingerprints. A fingerprint has one home anchor (its nearest); it also visits every anchor within
covering radius plus threshold. Two fingerprints that differ by at most t bits meet at each other's
home anchor (their distance to it is at most radius + t, block by block), so comparing homes with
visitors per anchor misses no link.
"""

from __future__ import annotations

from functools import lru_cache
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tuplepack.llm import _common as C
from tuplepack.llm.graph import components

#: Generator polynomial of the (23, 12) Golay code, and its covering radius (fixed values).
GOLAY = 0b101011100011
RADIUS = 3
BLOCK = 23
#: Shift and mask of the blocks of a fingerprint; the last one stands for a word that begins with five zeros.
BLOCKS = ((41, 0x7FFFFF), (18, 0x7FFFFF), (0, 0x3FFFF))


def _syndrome(word: int) -> int:
    for bit in range(BLOCK - 1, 10, -1):
        if word >> bit & 1:
            word ^= GOLAY << (bit - 11)
    return word


@lru_cache(maxsize=4)
def code_tables(threshold: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """By syndrome: error patterns that lead to a codeword within RADIUS + threshold, and their excess over RADIUS.

    Returns (syndrome of every byte of a 24-bit word, patterns padded with -1, excess).
    """
    per_byte = np.array([[_syndrome(v << s) if v << s < 1 << BLOCK else 0 for v in range(256)] for s in (0, 8, 16)], np.int32)
    single = [_syndrome(1 << i) for i in range(BLOCK)]
    rows: list[list[tuple[int, int]]] = [[] for _ in range(2048)]
    for weight in range(RADIUS + threshold + 1):
        for bits in combinations(range(BLOCK), weight):
            s = e = 0
            for b in bits:
                s ^= single[b]
                e |= 1 << b
            rows[s].append((e, max(0, weight - RADIUS)))
    most = max(map(len, rows))
    patterns = np.full((2048, most), -1, np.int32)
    excess = np.full((2048, most), 99, np.int8)
    for s, row in enumerate(rows):
        patterns[s, : len(row)] = [e for e, _ in row]
        excess[s, : len(row)] = [x for _, x in row]
    return per_byte, patterns, excess


def _near(word: np.ndarray, threshold: int) -> tuple[np.ndarray, np.ndarray]:
    """Message parts (12 bits) of the codewords around 23-bit words, with their excess (99: none)."""
    per_byte, patterns, excess = code_tables(threshold)
    s = per_byte[0][word & 255] ^ per_byte[1][word >> 8 & 255] ^ per_byte[2][word >> 16]
    found = patterns[s]
    return np.where(found < 0, 0, (word[:, None] ^ found) >> 11).astype(np.int32), excess[s]


def _word(fp: np.ndarray, shift: int, mask: int) -> np.ndarray:
    return (fp >> np.uint64(shift)).astype(np.int64) & mask


def home_anchor(fp: np.ndarray) -> np.ndarray:
    out = np.zeros(len(fp), np.int64)
    for block in BLOCKS:
        near, excess = _near(_word(fp, *block), 0)
        out = out << 12 | near[np.arange(len(fp)), np.argmin(excess, axis=1)]
    return out


def visited_anchors(fp: np.ndarray, threshold: int) -> tuple[np.ndarray, np.ndarray]:
    """(index into fp, anchor) for every anchor whose blockwise excess adds up to at most ``threshold``."""
    who, anchor, left = np.arange(len(fp)), np.zeros(len(fp), np.int64), np.full(len(fp), threshold, np.int8)
    for block in BLOCKS:
        near, excess = _near(_word(fp, *block), threshold)
        i, j = np.nonzero(excess[who] <= left[:, None])
        who, anchor, left = who[i], anchor[i] << 12 | near[who[i], j], left[i] - excess[who[i], j]
    return who, anchor


def _slots(anchor: np.ndarray) -> np.ndarray:
    """Places of anchors in a bitmap of 2 MB."""
    with np.errstate(over="ignore"):
        return (anchor.astype(np.uint64) * C.P1 >> np.uint64(40)).astype(np.int64)


def fingerprints_of(texts: list, k: int = 3, seed: int = 42) -> np.ndarray:
    """64-bit SimHash of each text: a bit is set if it is set in over half the shingle hashes; no words: zero."""
    hashes, counts = C.shingle_hashes(texts, k, seed)
    out = np.zeros(len(texts), np.uint64)
    full = np.flatnonzero(counts)
    if len(full):
        starts = (np.cumsum(counts) - counts)[full]
        for bit in range(64):
            ones = np.add.reduceat((hashes >> np.uint64(bit) & np.uint64(1)).astype(np.int32), starts)
            out[full] |= (ones * 2 > counts[full]).astype(np.uint64) << np.uint64(bit)
    return out


def fingerprints(docs: DataFrame, keep: list[str], k: int = 3, seeds: tuple[int, ...] = (42,), text: str = "text") -> DataFrame:
    """``keep`` columns and one signed 64-bit fingerprint column fp0, fp1, ... per seed; texts are read whole."""
    src = docs.select(*keep, F.col(text).alias("__text"))
    schema = T.StructType([docs.schema[c] for c in keep] + [T.StructField(f"fp{i}", T.LongType()) for i in range(len(seeds))])

    def run(it):
        for b in C.batches(it):
            texts = b.column(len(keep)).to_pylist()
            cols = [pa.array(fingerprints_of(texts, k, s).view(np.int64)) for s in seeds]
            yield pa.RecordBatch.from_arrays([*b.columns[: len(keep)], *cols], names=[f.name for f in schema])

    return src.mapInArrow(run, schema)


def link_fingerprints(fps: DataFrame, threshold: int = 2) -> DataFrame:
    """Pairs (a < b, both signed 64-bit) of distinct fingerprints of column ``fp`` at most ``threshold`` bits apart.

    Homes and visitors are joined per anchor with the distance test inside the join, so only links come
    out of it; the join is an ordinary equi-join on the anchor, which the engine may split if skewed.
    """
    distinct = C.settle(fps.select("fp").distinct())

    def homes(it):
        for b in it:
            v = b.column(0).to_numpy(zero_copy_only=False)
            anchor = home_anchor(v.view(np.uint64))
            yield pa.RecordBatch.from_arrays([pa.array(anchor), b.column(0), pa.array(_slots(anchor).astype(np.int32))], names=["anchor", "home", "slot"])

    home = C.settle(distinct.mapInArrow(homes, "anchor long, home long, slot int"))
    # a bit per slot, whatever the input: visits to anchors without a home needn't be sent
    occupied = np.zeros(1 << 18, np.uint64)
    for slot, bits in home.groupBy(F.shiftright("slot", 6).alias("at")).agg(F.bit_or(F.expr("shiftleft(1L, slot & 63)")).alias("bits")).collect():
        occupied[slot] = np.int64(bits).view(np.uint64)
    sent = fps.sparkSession.sparkContext.broadcast(occupied)

    def visitors(it):
        for b in it:
            for i in range(0, b.num_rows, 4_000):
                v = b.column(0).slice(i, 4_000).to_numpy(zero_copy_only=False)
                who, anchor = visited_anchors(v.view(np.uint64), threshold)
                lives = C.sieved(sent.value, _slots(anchor))
                yield pa.RecordBatch.from_arrays([pa.array(anchor[lives]), pa.array(v[who[lives]])], names=["anchor", "fp"])

    visit = distinct.mapInArrow(visitors, "anchor long, fp long")
    near = F.bit_count(F.col("home").bitwiseXOR(F.col("fp"))) <= threshold
    return (
        home.drop("slot")
        .join(visit, "anchor")
        .where((F.col("home") != F.col("fp")) & near)
        .select(F.least("home", "fp").alias("a"), F.greatest("home", "fp").alias("b"))
        .distinct()
    )


def group_fingerprints(fps: DataFrame, links: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """``fps`` with ``component_id``: the smallest id reachable over equal fingerprints and ``links`` (a, b)."""
    reps = fps.groupBy("fp").agg(F.min(id_col).alias("least"))
    root = components(links)
    member = reps.join(root.withColumnRenamed("node", "fp"), "fp")
    lowest = member.groupBy("root").agg(F.min("least").alias("component_id"))
    linked = member.join(lowest, "root").select("fp", "component_id")
    label = reps.join(linked, "fp", "left").select("fp", F.coalesce("component_id", "least").alias("component_id"))
    return fps.join(C.settle(label), "fp", "left")


def simhash_components(docs: DataFrame, threshold: int = 2, k: int = 3) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id for every document.

    Null and empty texts have the zero fingerprint and link like any other; a null doc_id is kept and
    gets the component of its fingerprint; repeated rows stay repeated; an empty table gives no rows.
    """
    fps = C.settle(fingerprints(docs, ["doc_id"], k).withColumnRenamed("fp0", "fp"))
    out = group_fingerprints(fps, link_fingerprints(fps, threshold))
    return out.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op2_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash_components(C.read_table(spark, sf_dir, "documents"))
