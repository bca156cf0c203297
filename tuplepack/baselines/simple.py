"""Dependency trees, representative rows, k-means partitions, principal components."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.ml.feature import PCA, VectorAssembler
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplepack.model.search import objective, sample_codes
from tuplepack.operators import encode
from tuplepack.plans.plan import TablePlan

CELL_BYTES = 3


def tree_outliers(df: DataFrame, plan: TablePlan, sample_rows: int = 10_000, seed: int = 42) -> dict[str, float]:
    """Each column is predicted by the majority value given its best single predictor; misses are stored.

    The predictors form a tree (a column predicts only later ones); sizes count misses at the width of
    a value and its position, and the cells of the prediction tables. The tree is chosen on a sample;
    misses and cells are counted over all rows.
    """
    total = df.count()
    x = sample_codes(df, plan, sample_rows, total, seed)
    m = len(plan.modelled)
    n = len(x[0]) if m else 0
    order = sorted(range(m), key=lambda i: (plan.modelled[i].nodes, i))
    coded = encode.encode_table(df, plan)
    tallies = None
    for k, i in enumerate(order):
        width = max(1, int(plan.modelled[i].nodes - 1).bit_length())
        best = None
        for j in [None, *order[:k]]:
            key = np.zeros(n, np.int64) if j is None else np.maximum(x[j], -1)
            pairs, counts = np.unique(np.stack((key, x[i]), 1), axis=0, return_counts=True)
            top: dict[int, int] = {}
            for (a, _), c in zip(pairs.tolist(), counts.tolist()):
                top[a] = max(top.get(a, 0), c)
            miss = n - sum(top.values())
            cost = miss * (width + 1) * total / max(n, 1) + len(top) * CELL_BYTES * 8
            if best is None or cost < best[0]:
                best = (cost, j)
        key = F.lit(0) if best[1] is None else F.greatest(F.col(f"x_{best[1]}"), F.lit(-1))
        tops = coded.groupBy(key.alias("g"), F.col(f"x_{i}").alias("v")).agg(F.count("*").alias("n")).groupBy("g").agg(F.max("n").alias("n"))
        row = tops.agg(F.lit(i).alias("i"), F.coalesce(F.sum("n"), F.lit(0)).alias("kept"), F.count("*").alias("cells"))
        tallies = row if tallies is None else tallies.unionAll(row)
    bits = 0.0
    misses = 0
    for i, kept, cells in tallies.collect() if m else []:
        width = max(1, int(plan.modelled[i].nodes - 1).bit_length())
        bits += min((total - kept) * (width + 1) + cells * CELL_BYTES * 8, width * total) + total  # a bit a row tells misses
        misses += total - kept
    return {"total": bits / 8, "miss_share": misses / max(1, total * m)}


def representative_rows(df: DataFrame, plan: TablePlan, k: int = 16, rounds: int = 5, sample_rows: int = 5_000, seed: int = 42) -> dict[str, float]:
    """Rows are described by the closest of ``k`` representative rows and the columns where they differ.

    Representatives are refitted on a sample to the majority of their rows; then all rows are described.
    """
    total = df.count()
    x = sample_codes(df, plan, sample_rows, total, seed)
    m = np.stack(x, 1) if x else np.zeros((0, 0), np.int64)
    n = len(m)
    rng = np.random.default_rng(seed)
    reps = m[rng.permutation(n)[:k]].copy() if n else m
    for _ in range(rounds):
        near = (m[:, None, :] != reps[None]).sum(2).argmin(1) if n else np.zeros(0, int)
        for r in range(len(reps)):
            mine = m[near == r]
            for j in range(m.shape[1]):
                if len(mine):
                    v, c = np.unique(mine[:, j], return_counts=True)
                    reps[r, j] = v[c.argmax()]
    widths = np.array([max(1, int(p.nodes - 1).bit_length()) for p in plan.modelled])
    cols = len(plan.modelled)

    def describe(it):
        for b in it:
            if b.num_rows:
                all_x = np.stack([c.to_numpy(zero_copy_only=False) for c in b.columns], 1)
                for i in range(0, len(all_x), 2_000):
                    x = all_x[i : i + 2_000]
                    wrong = x != reps[(x[:, None, :] != reps[None]).sum(2).argmin(1)]
                    yield pa.RecordBatch.from_arrays([pa.array([int(wrong.sum())]), pa.array([int((wrong * widths).sum())])], names=["wrong", "bits"])

    wrong = bits = 0
    if n:
        coded = encode.encode_table(df, plan).select(*[f"x_{i}" for i in range(cols)])
        wrong, bits = coded.mapInArrow(describe, "wrong long, bits long").agg(F.sum("wrong"), F.sum("bits")).first()
        bits += total * (cols + np.ceil(np.log2(max(2, len(reps)))))
    return {"total": float(bits / 8 + len(reps) * widths.sum() / 8), "miss_share": wrong / (total * cols) if n else 0.0}


def _near(x: np.ndarray, centres: np.ndarray) -> np.ndarray:
    """The closest centre of each column of ``x``."""
    return ((centres**2).sum(1)[:, None] - 2 * (centres @ x)).argmin(0)


def _first_centres(x: np.ndarray, k: int, rng: np.random.Generator) -> np.ndarray:
    """Columns of ``x``, each drawn by its squared distance from those before it."""
    out = x[:, [rng.integers(x.shape[1])]].T
    while len(out) < k:
        far = ((x.T[:, None] - out[None]) ** 2).sum(2).min(1)
        out = np.vstack((out, x[:, rng.choice(x.shape[1], p=far / far.sum() if far.any() else None)]))
    return out


def kmeans_centres(df: DataFrame, plan: TablePlan, ks: list[int], seed: int = 42, rounds: int = 20, tol: float = 1e-4, start_rows: int = 4_000) -> dict[int, np.ndarray]:
    """Centres of the scaled codes of all rows for each number of clusters in ``ks``; one scan a round serves all of them.

    The codes are packed once into blocks, column after column. The first centres come from a sample; every
    round goes over all rows. Codes are added up as integers, so the order of rows doesn't matter.
    """
    m = len(plan.modelled)
    scale = np.array([float(max(p.nodes - 1, 1)) for p in plan.modelled])[:, None]
    kind = np.min_scalar_type(int(scale.max()) + 1)

    def pack(it):
        for b in it:
            if b.num_rows:
                x = np.stack([np.maximum(c.to_numpy(zero_copy_only=False), 0).astype(kind) for c in b.columns])
                yield pa.RecordBatch.from_arrays([pa.array([x.tobytes()], pa.binary())], names=["x"])

    x = np.maximum(np.stack(sample_codes(df, plan, start_rows, df.count(), seed)), 0) / scale
    if not x.size:
        return {k: np.zeros((k, m)) for k in ks}
    rng = np.random.default_rng(seed)
    out = {k: _first_centres(x, k, rng) for k in ks}
    blocks = encode.encode_table(df, plan).select(*[f"x_{i}" for i in range(m)]).mapInArrow(pack, "x binary").persist()
    moving = list(ks)
    for _ in range(rounds):
        if not moving:
            break

        def add_up(it, sets=[out[k] for k in moving]):
            total = [np.zeros((len(c), m + 1), np.int64) for c in sets]
            for b in it:
                for raw in b.column(0):
                    x = np.frombuffer(raw.as_buffer(), kind).reshape(m, -1).astype(np.float64)
                    unit = x / scale
                    for c, t in zip(sets, total):
                        hot = (np.arange(len(c))[:, None] == _near(unit, c)).astype(np.float64)
                        t[:, :m] += np.rint(hot @ x.T).astype(np.int64)
                        t[:, m] += hot.sum(1).astype(np.int64)
            flat = np.concatenate([t.ravel() for t in total])
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(flat), dtype=np.int32)), pa.array(flat)], names=["i", "v"])

        sums = blocks.mapInArrow(add_up, "i int, v long").groupBy("i").agg(F.sum("v").alias("v")).toArrow().sort_by("i").column("v").to_numpy()
        at = 0
        for k in list(moving):
            t = sums[at : at + k * (m + 1)].reshape(k, m + 1)
            at += t.size
            full = t[:, m:] > 0
            to = np.where(full, t[:, :m] / np.maximum(t[:, m:], 1) / scale.T, out[k])
            if (((to - out[k]) ** 2).sum(1) <= tol**2).all():
                moving.remove(k)
            out[k] = to
    blocks.unpersist()
    return out


def kmeans_partition_sizes(df: DataFrame, plan: TablePlan, ks: list[int], width: int, rows: int = 4_000, seed: int = 42, stop=None) -> dict[int, dict[str, float]]:
    """Clusters of all rows first, then a model for each: by number of clusters the total on a sample of ``rows``."""
    n = len(plan.modelled)
    if not n:
        return {k: dict.fromkeys(("decoder", "codes", "failures", "mapping", "total"), 0) for k in ks}
    centres = kmeans_centres(df, plan, ks, seed)
    part = encode.encode_table(df, plan).select(*[f"x_{i}" for i in range(n)])
    sample = part.withColumn("h", F.xxhash64(*[f"x_{i}" for i in range(n)])).orderBy("h").limit(rows).toArrow()
    codes = [sample.column(i).to_numpy() for i in range(n)]
    scaled = np.stack([np.maximum(x, 0) / max(p.nodes - 1, 1) for x, p in zip(codes, plan.modelled)])
    labels = {k: _near(scaled, centres[k]) for k in ks}
    groups = [(k, c) for k in ks for c in range(k) if (labels[k] == c).any()]
    spark = df.sparkSession
    sent = spark.sparkContext.broadcast((codes, labels))

    def train(it):
        codes, labels = sent.value
        for b in it:
            for i in b.column(0).to_pylist():
                k, c = groups[i]
                trial, _ = objective([x[labels[k] == c] for x in codes], plan, width, 1, seed=seed, stop=stop)
                yield pa.RecordBatch.from_arrays([pa.array([k] * len(trial.parts), pa.int32()), pa.array(list(trial.parts)), pa.array([int(v) for v in trial.parts.values()], pa.int64())], names=["k", "part", "bytes"])

    out = {k: {"decoder": 0, "codes": 0, "failures": 0, "mapping": 0} for k in ks}
    if groups:  # each cluster's model in a task of its own
        for k, part, size in spark.range(0, len(groups), 1, len(groups)).mapInArrow(train, "k int, part string, bytes long").collect():
            out[k][part] += size
    for k in ks:
        out[k]["mapping"] += int(sample.num_rows * np.ceil(np.log2(k)) / 8) if k > 1 else 0
        out[k]["total"] = sum(out[k].values())
    return out


def kmeans_partition_size(df: DataFrame, plan: TablePlan, k: int, width: int, rows: int = 4_000, seed: int = 42, stop=None) -> dict[str, float]:
    return kmeans_partition_sizes(df, plan, [k], width, rows, seed, stop)[k]


def pca_variance(df: DataFrame, cols: list[str], k: int) -> list[float]:
    """Share of variance that each of the first ``k`` principal components explains."""
    v = VectorAssembler(inputCols=cols, outputCol="v").transform(df.select(*[F.col(c).cast("double").alias(c) for c in cols]))
    return PCA(k=k, inputCol="v", outputCol="p").fit(v).explainedVariance.toArray().tolist()


