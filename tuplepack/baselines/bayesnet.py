"""Structure-learning semantic compressor: a Bayesian network over quantised columns and ideal arithmetic coding."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplepack.functions import methods
from tuplepack.model.search import sample_codes
from tuplepack.operators import encode
from tuplepack.plans.plan import TablePlan

BINS = 64
#: Bytes that one conditional frequency takes in the stored model.
CELL_BYTES = 2
#: Combinations up to which a count is an array: of a column with its parents, and of all columns of a task.
DENSE, DENSE_ALL = 1 << 19, 1 << 23
CHUNK_ROWS = 1 << 17


@dataclass
class Network:
    """Column order and parents (positions in the plan's modelled columns); numbers are binned as parents."""

    order: list[int]
    parents: dict[int, list[int]]
    widths: list[int]  # codes in a bin, by column


def _counts(keys: np.ndarray, most: int) -> np.ndarray:
    """How often each key below ``most`` that occurs does, by rising key."""
    if most > max(DENSE, 4 * len(keys)):
        return np.unique(keys, return_counts=True)[1]
    n = np.bincount(keys, minlength=1)
    return n[n > 0]


def _bits(a: np.ndarray, keys: np.ndarray) -> float:
    """Empirical conditional entropy times rows, plus what the counts cost. ``keys`` count from 0, ``a`` from -1."""
    span = int(a.max(initial=-1)) + 2
    joint = _counts(keys * span + a + 1, (int(keys.max(initial=0)) + 1) * span)
    base = _counts(keys, int(keys.max(initial=0)) + 1)
    return float((base * np.log2(base)).sum() - (joint * np.log2(joint)).sum()), len(joint)


def _packed(keys: np.ndarray) -> np.ndarray:
    """The same order of keys with no number left out."""
    return np.unique(keys, return_inverse=True)[1].reshape(-1)


def learn(x: list[np.ndarray], plan: TablePlan, scale: float, most_parents: int = 2) -> Network:
    """Greedy structure on a sample: columns from few values to many, each with the parents that save most.

    ``scale`` is the size of the table against the sample: savings grow with it, the cost of cells doesn't.
    """
    cols = plan.modelled
    widths = [max(1, -(-p.nodes // BINS)) for p in cols]
    binned = [np.maximum(v, -1) // w for v, w in zip(x, widths)]
    spans = [int(v.max(initial=-1)) + 2 for v in binned]
    order = sorted(range(len(cols)), key=lambda i: (len(np.unique(binned[i])), i))
    parents: dict[int, list[int]] = {}
    for k, i in enumerate(order):
        chosen: list[int] = []
        keys = np.zeros(len(x[0]), np.int64)
        bits, cells = _bits(binned[i], keys)
        best = bits * scale + cells * 8 * CELL_BYTES
        while len(chosen) < most_parents:
            options = []
            for j in order[:k]:
                if j not in chosen:
                    kj = keys * spans[j] + binned[j] + 1
                    b, c = _bits(binned[i], kj)
                    options.append((b * scale + c * 8 * CELL_BYTES, j, kj))
            if not options or min(options)[0] >= best:
                break
            best, j, keys = min(options, key=lambda o: o[:2])
            keys = _packed(keys)
            chosen.append(j)
        parents[i] = chosen
    return Network(order, parents, widths)


class _Tally:
    """Counts of each column's values with its parents' over chunks of rows, given as columns of bins."""

    def __init__(self, groups: list[list[int]], spans: list[int]):
        self.groups, self.spans, self.dense = groups, spans, {}
        free = DENSE_ALL
        for i, g in enumerate(groups):
            cells = 1
            for j in g:
                cells *= spans[j]
            if cells <= min(DENSE, free):
                self.dense[i] = np.zeros(cells, np.int64)
                free -= cells

    def add(self, bins: list[np.ndarray]):
        """Counts a chunk; yields (group, bins, counts) of what isn't kept in an array."""
        inside = [len(b) and b.min() >= -1 and b.max() < s - 1 for b, s in zip(bins, self.spans)]
        shifted = [b.astype(np.int32) + 1 if ok else None for b, ok in zip(bins, inside)]
        for i, g in enumerate(self.groups):
            if i in self.dense and all(inside[j] for j in g):
                key = shifted[g[0]]
                for j in g[1:]:
                    key = key * self.spans[j] + shifted[j]
                self.dense[i] += np.bincount(key, minlength=len(self.dense[i]))
            else:
                yield i, *np.unique(np.stack([bins[j].astype(np.int64) for j in g], 1), axis=0, return_counts=True)

    def kept(self):
        for i, n in self.dense.items():
            at = np.flatnonzero(n)
            yield i, np.stack(np.unravel_index(at, [self.spans[j] for j in self.groups[i]]), 1) - 1, n[at]


def coded_bits(coded: DataFrame, plan: TablePlan, net: Network) -> DataFrame:
    """(col, bits, cells): ideal code length of each column given its parents, from counts of all rows in one scan."""
    cols = plan.modelled
    if not cols:
        return coded.sparkSession.createDataFrame([], "col string, bits double, cells long")
    # codes run from -1 to one past the last
    spans = [(p.nodes // w) + 3 for p, w in zip(cols, net.widths)]
    groups = [[*net.parents[i], i] for i in range(len(cols))]
    bins = coded.select(*[F.floor(F.greatest(F.col(f"x_{i}"), F.lit(-1)) / w).alias(f"b_{i}") for i, w in enumerate(net.widths)])

    def run(it):
        tally = _Tally(groups, spans)

        def out(i, at, n):
            m = at.shape[1] - 1
            g = pa.ListArray.from_arrays(pa.array(np.arange(len(at) + 1, dtype=np.int32) * m), pa.array(at[:, :m].ravel().astype(np.int64)))
            return pa.RecordBatch.from_arrays([pa.array(np.full(len(at), i, np.int32)), g, pa.array(at[:, m].astype(np.int64)), pa.array(n.astype(np.int64))], names=["i", "g", "v", "n"])

        held, rows = [], 0
        for b in it:
            held.append(b)
            rows += b.num_rows
            if rows >= CHUNK_ROWS:
                for found in tally.add([c.to_numpy() for c in pa.Table.from_batches(held).columns]):
                    yield out(*found)
                held, rows = [], 0
        if rows:
            for found in tally.add([c.to_numpy() for c in pa.Table.from_batches(held).columns]):
                yield out(*found)
        for found in tally.kept():
            yield out(*found)

    inner = bins.mapInArrow(run, "i int, g array<long>, v long, n long").groupBy("i", "g", "v").agg(F.sum("n").alias("n"))
    per = inner.groupBy("i", "g").agg(F.sum("n").alias("t"), F.sum(F.col("n") * F.log2("n")).alias("s"), F.count("*").alias("c"))
    # what a bin leaves open is stored plainly
    rest = F.element_at(F.array(*[F.lit(float(np.log2(w))) for w in net.widths]), F.col("i") + 1)
    sums = per.groupBy("i").agg(F.sum(F.col("t") * F.log2("t") - F.col("s") + F.col("t") * rest).alias("bits"), F.sum("c").alias("cells"))
    names = F.element_at(F.array(*[F.lit(p.name) for p in cols]), F.col("i") + 1)
    return sums.orderBy("i").select(names.alias("col"), "bits", "cells")


def compressed_size(df: DataFrame, plan: TablePlan, sample_rows: int = 20_000, seed: int = 42, seen: dict | None = None) -> dict[str, float]:
    """Bytes of the table under the learned network: data, model, and the number of columns with parents."""
    total = df.count()
    x = sample_codes(df, plan, sample_rows, total, seed, seen)
    net = learn(x, plan, max(1.0, total / max(1, len(x[0]) if x else 1)))
    coded = encode.encode_table(df, plan).select(*[f"x_{i}" for i in range(len(plan.modelled))])
    with methods.compiled(df.sparkSession):
        row = coded_bits(coded, plan, net).agg(F.sum("bits").alias("bits"), F.sum("cells").alias("cells")).first()
    return {"data": (row.bits or 0.0) / 8, "model": float((row.cells or 0) * CELL_BYTES), "total": (row.bits or 0.0) / 8 + (row.cells or 0) * CELL_BYTES, "linked": sum(bool(v) for v in net.parents.values())}
