"""Benchmark decontamination by greedy string tiling.

Texts and test items become token sequences (lower case, ASCII punctuation and white space separate
tokens). Windows of ``min_match`` tokens get rolling Karp-Rabin hashes; windows shared by a document
and an item are the seeds. Seeds grow into maximal runs along their diagonals, checked token by
token, and the longest run that is still unmarked becomes a tile (of equals the first in the document,
then in the item), again and again, until none of ``min_match`` tokens is left. The share of an item's
tokens under tiles is its coverage, which moved or reordered passages keep.

A benchmark of up to BROADCAST_BYTES of text is broadcast with an index of its windows. A larger one
meets the documents by a join on window hashes, of which only those that some item has are sent.
"""

from __future__ import annotations

import heapq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tuplepack.llm import _common as C

MIN_MATCH = 5
COVERAGE = 0.5
#: Largest benchmark that is broadcast, in bytes of text.
BROADCAST_BYTES = 4_000_000
#: Seeds listed at a time; a text with more of them is walked item by item, a window of the item at a time.
MOST_SEEDS = 2_000_000

_KR_BASE = np.uint64(0x9E3779B97F4A7C15)
_APART = bytes(b if chr(b).isalnum() or b >= 128 else 32 for b in range(256))


def token_hashes(texts: list) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hash of every token and the number of tokens per text (null: none)."""
    data, starts, ends, counts = C.byte_spans([t.lower().encode("utf-8", "surrogatepass").translate(_APART) if t else b"" for t in texts])
    return C.xxh64_spans(data, starts, ends - starts), counts


def windows(tokens: np.ndarray, k: int) -> np.ndarray:
    """Karp-Rabin hashes of all windows of ``k`` tokens."""
    n = len(tokens) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    with np.errstate(over="ignore"):
        h = np.zeros(n, np.uint64)
        for j in range(k):
            h = h * _KR_BASE + tokens[j : j + n]
    return h


class Items:
    """Test items with an index of their windows."""

    def __init__(self, ids: list, texts: list, min_match: int):
        tokens, counts = token_hashes(texts)
        ends = np.cumsum(counts)
        self.ids, self.min_match = ids, min_match
        self.tokens = [tokens[e - n : e] for e, n in zip(ends, counts)]
        self.indexes = []  # (window length, sorted hashes, item, position)
        for k in sorted({min(min_match, int(n)) for n in counts if n}):
            rows = [(windows(t, k), i) for i, t in enumerate(self.tokens) if min(min_match, len(t)) == k]
            h = np.concatenate([w for w, _ in rows])
            item = np.concatenate([np.full(len(w), i) for w, i in rows])
            pos = np.concatenate([np.arange(len(w)) for w, _ in rows])
            order = np.argsort(h, kind="stable")
            sieve = np.zeros(1 << 20, bool)
            sieve[(h >> np.uint64(44)).astype(np.int64)] = True
            self.indexes.append((k, h[order], item[order], pos[order], sieve))

    def seeds(self, tokens: np.ndarray, counts: np.ndarray):
        """(text, item, position in text, position in item, window length) of the shared windows of a batch, all of a
        text and length at once; for texts with more than MOST_SEEDS: (text, None, None, None, window length)."""
        ends = np.cumsum(counts)
        text = np.repeat(np.arange(len(counts)), counts)
        for k, hashes, item, pos, sieve in self.indexes:
            w = windows(tokens, k)
            hit = np.flatnonzero(sieve[(w >> np.uint64(44)).astype(np.int64)])
            hit = hit[hit + k <= ends[text[hit]]]
            lo = np.searchsorted(hashes, w[hit], "left")
            n = np.searchsorted(hashes, w[hit], "right") - lo
            hit, lo, n = hit[n > 0], lo[n > 0], n[n > 0]
            per = np.bincount(text[hit], n, minlength=len(counts)).astype(np.int64)
            for x in np.flatnonzero(per > MOST_SEEDS):
                yield int(x), None, None, None, k
            few = per[text[hit]] <= MOST_SEEDS
            hit, lo, n = hit[few], lo[few], n[few]
            first = np.flatnonzero(np.diff(text[hit], prepend=-1))
            total = np.concatenate(([0], np.cumsum(n)))
            a = 0
            while a < len(hit):  # whole texts, some MOST_SEEDS at a time
                z = np.searchsorted(total[first], total[a] + MOST_SEEDS, "right")
                z = int(first[z]) if z < len(first) else len(hit)
                z = max(z, a + 1)
                s = slice(a, z)
                at = np.repeat(lo[s], n[s]) + np.arange(n[s].sum()) - np.repeat(np.cumsum(n[s]) - n[s], n[s])
                i = np.repeat(hit[s], n[s])
                t = text[i]
                yield t, item[at], i - (ends - counts)[t], pos[at], k
                a = z


def runs(doc: np.ndarray, item: np.ndarray, i: np.ndarray, j: np.ndarray, k: int) -> list[tuple[int, int, int]]:
    """Maximal runs (length, start in doc, start in item) from seeds of ``k`` tokens, compared token by token."""
    if not len(i):
        return []
    order = np.lexsort((i, i - j))
    i, j = i[order], j[order]
    cut = np.flatnonzero((np.diff(i - j) != 0) | (np.diff(i) != 1)) + 1
    out = []
    for a, b in zip(np.concatenate(([0], cut)), np.concatenate((cut, [len(i)]))):
        n = int(i[b - 1] - i[a]) + k
        if np.array_equal(doc[i[a] : i[a] + n], item[j[a] : j[a] + n]):
            out.append((n, int(i[a]), int(j[a])))
    return out


def dense_runs(doc: np.ndarray, item: np.ndarray, k: int) -> list[tuple[int, int, int]]:
    """As ``runs``, of all shared windows of ``k`` tokens, a window of the item at a time: memory for the runs only."""
    w, v = windows(doc, k), windows(item, k)
    order = np.argsort(w, kind="stable")
    lo, hi = (np.searchsorted(w[order], v, side) for side in ("left", "right"))
    starts, ends = [], []
    before = np.zeros(len(w) + 1, bool)  # matches of the window before, moved on by one
    for j in range(len(v) + 1):
        now = np.zeros(len(w) + 1, bool)
        if j < len(v):
            now[order[lo[j] : hi[j]]] = True
        new = np.flatnonzero(now & ~before)
        starts.append((new, np.full(len(new), j)))
        old = np.flatnonzero(before & ~now)
        ends.append((old - 1, np.full(len(old), j - 1)))
        before = np.concatenate(([False], now[:-1]))
        if now[len(w) - 1] and j < len(v):  # a run that ends with the document
            ends.append((np.array([len(w) - 1]), np.array([j])))
            before[len(w)] = False
    (i, j), (e, f) = (tuple(np.concatenate(x) for x in zip(*pairs)) for pairs in (starts, ends))
    a, b = np.lexsort((i, i - j)), np.lexsort((e, e - f))
    return [(int(n), int(x), int(y)) for n, x, y in zip(e[b] - i[a] + k, i[a], j[a]) if np.array_equal(doc[x : x + n], item[y : y + n])]


def tiles(found: list[tuple[int, int, int]], n_doc: int, n_item: int, min_match: int) -> list[tuple[int, int, int]]:
    """Greedy tiles (start in doc, start in item, length): the longest unmarked run first, ties by position."""
    doc, item = np.zeros(n_doc, bool), np.zeros(n_item, bool)
    heap = [(-n, i, j) for n, i, j in found]
    heapq.heapify(heap)
    out = []
    while heap:
        n, i, j = heapq.heappop(heap)
        free = ~(doc[i : i - n] | item[j : j - n])
        if free.all():
            doc[i : i - n] = item[j : j - n] = True
            out.append((i, j, -n))
            continue
        edge = np.diff(np.concatenate(([0], free.astype(np.int8), [0])))
        for a, b in zip(np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)):
            if b - a >= min_match:
                heapq.heappush(heap, (int(a - b), i + int(a), j + int(a)))
    return sorted(out)


def matches(texts: list, items: Items):
    """(text number, item number, tiles, item tokens) of every text and item that share a seed."""
    tokens, counts = token_hashes(texts)
    starts = np.cumsum(counts) - counts
    for t, it, i, j, k in items.seeds(tokens, counts):
        if it is None:
            doc = tokens[starts[t] : starts[t] + counts[t]]
            for y, item in enumerate(items.tokens):
                if len(item) and min(items.min_match, len(item)) == k and (found := dense_runs(doc, item, k)):
                    yield t, y, tiles(found, len(doc), len(item), k), len(item)
            continue
        order = np.lexsort((it, t))
        t, it, i, j = t[order], it[order], i[order], j[order]
        cut = np.flatnonzero((np.diff(t) != 0) | (np.diff(it) != 0)) + 1
        for a, b in zip(np.concatenate(([0], cut)), np.concatenate((cut, [len(t)]))):
            x, y = int(t[a]), int(it[a])
            doc, item = tokens[starts[x] : starts[x] + counts[x]], items.tokens[y]
            yield x, y, tiles(runs(doc, item, i[a:b], j[a:b], k), len(doc), len(item), k), len(item)


def _some(bench: DataFrame, item_col: str = "item_id", text: str = "text") -> DataFrame:
    return bench.select(F.col(f"`{item_col}`").alias("i"), F.col(f"`{text}`").alias("t")).where("length(t) > 0")


def broadcast_items(bench: DataFrame, min_match: int):
    """The items as a broadcast, or None if they are larger than BROADCAST_BYTES."""
    some = _some(bench)
    if (some.agg(F.sum(F.octet_length("t"))).first()[0] or 0) > BROADCAST_BYTES:
        return None
    rows = some.collect()
    return bench.sparkSession.sparkContext.broadcast(Items([r.i for r in rows], [r.t for r in rows], min_match))


def candidates(docs: DataFrame, bench: DataFrame, min_match: int, text: str = "text") -> DataFrame:
    """Settled (lo, hi, i, t): the items that share a window with the text of digest (lo, hi)."""
    items = C.settle(_some(bench).withColumn("uid", F.monotonically_increasing_id()))

    def of_items(it):
        for b in C.batches(it):
            tokens, counts = token_hashes(b.column(1).to_pylist())
            cut = np.concatenate(([0], np.cumsum(counts)))
            found = [_keys(tokens[a:z], min(min_match, z - a)) for a, z in zip(cut, cut[1:])]
            yield pa.RecordBatch.from_arrays([b.column(2).take(pa.array(np.repeat(np.arange(len(found)), [len(x) for x in found]))), pa.array(np.concatenate(found).view(np.int64))], names=["uid", "h"])

    keys = C.settle(items.mapInArrow(of_items, "uid long, h long"))
    bits = docs.sparkSession.sparkContext.broadcast(C.sieve(keys, "h"))

    def of_docs(it):
        for b in C.batches(it):
            texts = b.column(0).to_pylist()
            tokens, counts = token_hashes(texts)
            cut = np.concatenate(([0], np.cumsum(counts)))
            found = [np.unique(np.concatenate([_keys(tokens[a:z], k) for k in range(1, min_match + 1)])) if z > a else np.zeros(0, np.uint64) for a, z in zip(cut, cut[1:])]
            who = pa.array(np.repeat(np.arange(len(found)), [len(x) for x in found]))
            lo, hi = C.digests(texts)
            yield pa.RecordBatch.from_arrays([lo.take(who), hi.take(who), pa.array(np.concatenate(found).view(np.int64))], names=["lo", "hi", "h"])

    sent = docs.select(F.col(f"`{text}`")).mapInArrow(of_docs, "lo long, hi long, h long").withColumn("__sieve", C.sieve_hash("h"))

    def live(it):
        for b in it:
            yield b.filter(pa.array(C.sieved(bits.value, b.column(3).to_numpy()))).select([0, 1, 2])

    met = sent.mapInArrow(live, "lo long, hi long, h long").distinct().join(keys, "h").select("lo", "hi", "uid").distinct()
    return C.settle(met.join(items, "uid").select("lo", "hi", "i", "t"))


def _keys(tokens: np.ndarray, k: int) -> np.ndarray:
    """Hashes of the windows of ``k`` tokens, different for each length."""
    with np.errstate(over="ignore"):
        return windows(tokens, k) * _KR_BASE + np.uint64(k) if k else np.zeros(0, np.uint64)


def _leak_type(docs: DataFrame, bench: DataFrame, id_col: str) -> T.StructType:
    tile = T.StructType([T.StructField(c, T.IntegerType()) for c in ("doc_start", "item_start", "n_tokens")])
    return T.StructType([docs.schema[id_col], T.StructField("item_id", bench.schema["item_id"].dataType), T.StructField("coverage", T.DoubleType()), T.StructField("matched", T.IntegerType()), T.StructField("tiles", T.ArrayType(tile))])


def _leaks(texts: list, items: Items, coverage: float):
    """(text number, item id, coverage, matched, tiles) where the coverage reaches the threshold."""
    for x, y, tl, n in matches(texts, items):
        matched = sum(z for _, _, z in tl)
        if matched >= coverage * n:
            yield x, items.ids[y], matched / n, matched, [dict(zip(("doc_start", "item_start", "n_tokens"), z)) for z in tl]


def find_leaks(docs: DataFrame, bench: DataFrame, min_match: int = MIN_MATCH, coverage: float = COVERAGE, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(id, item_id, coverage, matched, tiles) for every document and item whose coverage reaches the threshold.

    Null and empty texts leak nothing; repeated rows give repeated results; a null id stays null; an
    item shorter than ``min_match`` tokens must appear whole; other columns aren't read, so their names don't matter.
    """
    schema = _leak_type(docs, bench, id_col)
    kinds = [pa.float64(), pa.int32(), pa.list_(pa.struct([("doc_start", pa.int32()), ("item_start", pa.int32()), ("n_tokens", pa.int32())]))]
    sent = broadcast_items(bench, min_match)
    src = docs.select(F.col(f"`{id_col}`"), F.col(f"`{text}`").alias("__text"))
    if sent is None:
        met = candidates(docs, bench, min_match, text)
        src, _ = C.route(C.with_digest(src, "__text"), C.sieve(met, "lo", "hi"), "lo", "hi")
        src = src.join(met, ["lo", "hi"]).select(id_col, "__text", "i", "t")

    def run(it):
        for b in C.batches(it):
            texts = b.column(1).to_pylist()
            if sent is not None:
                found, item = list(_leaks(texts, sent.value, coverage)), None
                item = pa.array([f[1] for f in found], schema_arrow)
            else:
                pairs = [(t, Items([k], [x], min_match)) for k, (t, x) in enumerate(zip(texts, b.column(3).to_pylist()))]
                found = [(k, *f[1:]) for k, (t, one) in enumerate(pairs) for f in _leaks([t], one, coverage)]
                item = b.column(2).take(pa.array([f[0] for f in found], pa.int64()))
            cols = list(zip(*found)) or [[]] * 5
            yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(cols[0], pa.int64())), item, *(pa.array(c, k) for c, k in zip(cols[2:], kinds))], names=schema.names)

    from pyspark.sql.pandas.types import to_arrow_type

    schema_arrow = to_arrow_type(schema["item_id"].dataType)
    return src.mapInArrow(run, schema)


def drop_leaky(docs: DataFrame, bench: DataFrame, min_match: int = MIN_MATCH, coverage: float = COVERAGE, text: str = "text") -> DataFrame:
    """``docs`` without the documents that cover an item; columns of any name pass through."""
    schema, at = docs.schema, docs.columns.index(text)
    sent = broadcast_items(bench, min_match)
    if sent is None:
        row = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row")
        keyed = C.with_digest(docs.select(row, F.col(f"`{text}`").alias("__text")), "__text")
        met = candidates(docs, bench, min_match, text)
        texts = C.route(keyed.select("lo", "hi", "__text"), C.sieve(met, "lo", "hi"), "lo", "hi")[0].dropDuplicates(["lo", "hi"])
        leaks = C.settle(find_leaks(texts.withColumn("__key", F.struct("lo", "hi")), bench, min_match, coverage, "__key", "__text").select("__key.*").distinct())
        may, rest = C.route(keyed, C.sieve(leaks, "lo", "hi"), "lo", "hi")
        return rest.select("row").unionByName(may.join(leaks, ["lo", "hi"], "left_anti").select("row")).select("row.*")

    def run(it):
        for b in C.batches(it):
            clean = np.ones(b.num_rows, bool)
            clean[[f[0] for f in _leaks(b.column(at).to_pylist(), sent.value, coverage)]] = False
            yield b.filter(pa.array(clean))

    return docs.mapInArrow(run, schema)


def op4_decontam(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find_leaks(C.read_table(spark, sf_dir, "documents"), C.read_table(spark, sf_dir, "benchmark"))
