"""Substring dedup by hashing lines and passages, keeping the earliest occurrence of each.

Units of a text are its lines of ``line_words`` words or more and, as passages may begin and end inside
lines, runs of ``unit_words`` words that the words choose: of every WINDOW successive runs the one of
least hash is a unit, so any shared passage of 50 words has units that cover 30 of its words or more.
Units are normalised (lower case, single spaces) and digested; digests are grouped globally. The
earliest holder of a digest keeps it: by doc_id (nulls last), then text, then the other columns, then
the place in the text. All later occurrences go, those in the same document and in repeated rows too:
a repeated line goes by itself, repeated runs where they cover ``min_words`` words or more at a
stretch. What stays is as it was, and the offsets of what was cut refer to the original.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tuplepack.llm import _common as C

UNIT_WORDS = 16
MIN_WORDS = 30
LINE_WORDS = 16
#: Of so many successive runs of words one is a unit: 50 - 2 * (WINDOW - 1) = MIN_WORDS.
WINDOW = 11

_WORD = re.compile(r"\S+")


class Units:
    """The units of a batch of texts: ``text`` number, ``first`` word, ``end`` word (in the text), ``digest``, whether a ``line``.

    They are sorted by text; in a text the lines come first, in their order, then the runs.
    """

    def __init__(self, texts: list, unit_words: int = UNIT_WORDS, line_words: int = LINE_WORDS):
        lines = [[x.split() for x in t.lower().split("\n")] if t else [] for t in texts]
        counts = np.array([sum(map(len, ls)) for ls in lines], np.int64)
        data = " ".join([w for ls in lines for x in ls for w in x]).encode("utf-8", "surrogatepass")
        begin = np.cumsum(counts) - counts
        n = int(counts.sum())
        if n:
            gaps = np.flatnonzero(np.frombuffer(data, np.uint8) == 32)
            starts, ends = np.concatenate(([0], gaps + 1)), np.concatenate((gaps, [len(data)]))
        else:
            starts = ends = np.zeros(0, np.int64)
        size = np.array([len(x) for ls in lines for x in ls], np.int64)
        whose = np.repeat(np.arange(len(texts)), [len(ls) for ls in lines])
        long = size >= max(1, line_words)
        at = (np.cumsum(size) - size)[long]
        line_text, line_size = whose[long], size[long]
        line_digest = C.xxh64_spans(data, starts[at], ends[at + line_size - 1] - starts[at], 1)
        text_of = np.repeat(np.arange(len(texts)), counts)
        g = run_digests(C.xxh64_spans(data, starts, ends - starts), unit_words)
        picked = chosen(g, text_of, unit_words)
        text = np.concatenate((line_text, text_of[picked]))
        order = np.argsort(text, kind="stable")
        self.text = text[order]
        self.first = (np.concatenate((at, picked)) - begin[text])[order]
        self.end = self.first + np.concatenate((line_size, np.full(len(picked), unit_words)))[order]
        self.digest = np.concatenate((line_digest, g[picked]))[order]
        self.line = (np.arange(len(text)) < len(at))[order]
        self.cut = np.searchsorted(self.text, np.arange(len(texts) + 1))


def run_digests(words: np.ndarray, unit_words: int) -> np.ndarray:
    """A digest of every run of ``unit_words`` successive word hashes."""
    n = len(words) - unit_words + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    with np.errstate(over="ignore"):
        g = np.zeros(n, np.uint64)
        for k in range(unit_words):
            g = g * C.P2 + words[k : k + n]
        g = (g ^ g >> np.uint64(29)) * C.P3
        return g ^ g >> np.uint64(32)


def chosen(g: np.ndarray, text_of: np.ndarray, unit_words: int, window: int = WINDOW) -> np.ndarray:
    """Where a run has the least digest (the last of equals) of ``window`` successive runs of one text."""
    n = len(g) - window + 1
    if n <= 0:
        return np.zeros(0, np.int64)
    inside = np.flatnonzero(text_of[:n] == text_of[window - 1 + unit_words - 1 :][:n])
    least = np.lib.stride_tricks.sliding_window_view(g, window)[inside, ::-1].argmin(1)
    hit = np.zeros(len(g), bool)
    hit[inside + window - 1 - least] = True
    return np.flatnonzero(hit)


def _keyed(docs: DataFrame, id_col: str, text: str) -> list:
    """The 128 bits that stand for a row, and the id for its rank."""
    others = [F.col(f"`{c}`") for c in docs.columns if c != text]
    return [
        F.xxhash64(F.to_json(F.struct(*others, F.lit(0).alias("__")))).alias("kh"),
        F.xxhash64(F.col(f"`{text}`")).alias("th"),
        F.col(f"`{id_col}`").alias("id"),
    ]


def find_repeats(docs: DataFrame, unit_words: int = UNIT_WORDS, line_words: int = LINE_WORDS, id_col: str = "doc_id", text: str = "text") -> tuple[DataFrame, DataFrame]:
    """Settled (kh, th, units): per row the numbers of its units that have an earlier holder; (kh, th) of rows that occur several times."""
    src = docs.select(*_keyed(docs, id_col, text), F.col(f"`{text}`").alias("text"))
    schema = T.StructType([*src.schema.fields[:-1], T.StructField("units", T.ArrayType(T.LongType()))])

    def digests(it):
        for b in C.batches(it):
            u = Units(b.column(3).to_pylist(), unit_words, line_words)
            lists = pa.ListArray.from_arrays(pa.array(u.cut, pa.int32()), pa.array(u.digest.view(np.int64)))
            yield pa.RecordBatch.from_arrays([*b.columns[:3], lists], names=schema.names)

    table = C.settle(src.mapInArrow(digests, schema))
    multi = C.settle(table.groupBy("kh", "th").agg(F.count("*").alias("n")).where("n > 1").select("kh", "th"))
    # only digests that occur twice travel with their places
    twice = C.settle(table.select(F.explode("units").alias("h")).groupBy("h").agg(F.count("*").alias("n")).where("n > 1").select("h"))
    bits = C.sieve(twice, "h")
    placed, _ = C.route(table.select("kh", "th", "id", F.posexplode("units").alias("no", "h")), bits, "h")
    placed = C.settle(placed.join(twice, "h", "left_semi"))
    rank = F.struct(F.col("id").isNull().alias("last"), "id", "th", "kh", "no")
    # written, so that the join's sides are plain exchanges and a frequent digest's rows can be split
    first = C.settle(placed.groupBy("h").agg(F.min(rank).alias("first")))
    late = placed.join(first, "h").where(rank != F.col("first"))
    repeats = C.settle(late.groupBy("kh", "th").agg(F.sort_array(F.collect_set("no")).alias("units")))
    for done in (table, twice, placed, first):
        C.drop_settled(done)
    return repeats, multi


def cut_repeats(docs: DataFrame, unit_words: int = UNIT_WORDS, min_words: int = MIN_WORDS, line_words: int = LINE_WORDS, id_col: str = "doc_id", text: str = "text", spans: str | None = "removed") -> DataFrame:
    """``docs`` with the repeats cut out of ``text`` and, if ``spans`` names it, a column of the [start, end) offsets cut from the original.

    Null and empty texts pass unchanged; of rows that are equal in all columns one keeps the text; ids may
    have any type that can be ordered, a null id ranks last; other columns pass through, whatever their
    names (a column called as ``spans`` stays, and the new one gets an underscore); empty tables give no rows.
    """
    names = docs.columns
    packed = docs.select(F.struct(*[F.col(f"`{c}`") for c in names]).alias("row"), *_keyed(docs, id_col, text)).drop("id")
    repeats, multi = find_repeats(docs, unit_words, line_words, id_col, text)
    may, rest = C.route(packed, C.sieve(repeats.select("kh", "th").union(multi), "kh", "th"), "kh", "th")
    lone = F.lit(False).alias("copy")
    if not multi.isEmpty():
        # one of equal rows goes its way, the others are copies of it from the first word to the last
        several = may.join(multi, ["kh", "th"], "left_semi").groupBy("kh", "th").agg(F.first("row").alias("row"), F.count("*").alias("n"))
        copies = several.select("row", "kh", "th", F.explode(F.expr("transform(sequence(1L, n), i -> i > 1)")).alias("copy"))
        may = may.join(multi, ["kh", "th"], "left_anti").select("row", "kh", "th", lone).unionByName(copies)
    else:
        may = may.select("row", "kh", "th", lone)
    joined = may.join(repeats, ["kh", "th"], "left").select("row", "units", "copy").unionByName(rest.select("row", F.lit(None).cast("array<int>").alias("units"), lone))
    at = names.index(text)
    span_type = T.ArrayType(T.StructType([T.StructField("start", T.IntegerType()), T.StructField("end", T.IntegerType())]))
    schema = T.StructType([*docs.schema.fields, *([T.StructField(C.fresh(spans, names), span_type)] if spans else [])])
    span_arrow = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))

    def cut(it):
        for b in C.batches(it):
            row = b.column(0)
            cols = row.flatten() if isinstance(row, pa.StructArray) else row.combine_chunks().flatten()
            texts, late = cols[at].to_pylist(), b.column(1).to_pylist()
            copy = b.column(2).to_pylist()
            todo = [k for k, t in enumerate(texts) if t and (late[k] or copy[k])]
            u = Units([texts[k] for k in todo], unit_words, line_words)
            gone: list = [[] for _ in texts]
            for j, k in enumerate(todo):
                mine = slice(u.cut[j], u.cut[j + 1])
                out = cut_spans(texts[k], u.first[mine], u.end[mine], u.digest[mine], u.line[mine], None if copy[k] else late[k], min_words)
                gone[k] = [{"start": a, "end": z} for a, z in out]
                if out:
                    keep, last = [], 0
                    for a, z in out:
                        keep.append(texts[k][last:a])
                        last = z
                    texts[k] = "".join(keep) + texts[k][last:]
            cols = [*cols]
            cols[at] = pa.array(texts, cols[at].type)
            yield pa.RecordBatch.from_arrays([*cols, *([pa.array(gone, span_arrow)] if spans else [])], names=schema.names)

    return joined.mapInArrow(cut, schema)


def cut_spans(text: str, first: np.ndarray, end: np.ndarray, digest: np.ndarray, line: np.ndarray, late: list[int] | None, min_words: int) -> list[tuple[int, int]]:
    """Offsets of what to cut, given a text's units and the numbers of those that have an earlier holder (None: all).

    A run that overlaps its own first occurrence in this text is no repeat of it.
    """
    starts = [m.start() for m in _WORD.finditer(text)]
    n = len(starts)
    gone = set(range(len(first)) if late is None else late)
    hit, whole, kept = np.zeros(n, bool), np.zeros(n, bool), {}
    for no, (i, j, d, is_line) in enumerate(zip(first.tolist(), end.tolist(), digest.tolist(), line.tolist())):
        if no not in gone:
            kept[d] = j
        elif i >= kept.get(d, 0):
            hit[i:j] = True
            whole[i:j] |= is_line
    edge = np.flatnonzero(np.diff(np.concatenate(([0], hit.view(np.int8), [0]))))
    for a, z in zip(edge[::2], edge[1::2]):
        whole[a:z] |= z - a >= min_words
    edge = np.flatnonzero(np.diff(np.concatenate(([0], whole.view(np.int8), [0]))))
    ends = [*starts[1:], len(text)]
    return [(starts[a] if a else 0, ends[z - 1]) for a, z in zip(edge[::2], edge[1::2])]


def op9_linededup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document with its kept text, what was cut (offsets of the original) and how much."""
    out = cut_repeats(C.read_table(spark, sf_dir, "documents"))
    return out.select("doc_id", "text", F.size("removed").alias("n_removed"), F.expr("aggregate(removed, 0L, (a, r) -> a + r.end - r.start)").alias("chars_removed"), "removed")
