"""The experiments: each returns tidy rows, so that reports are ordinary queries."""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tuplepack import metrics, workloads
from tuplepack.baselines import bayesnet, lossless, simple
from tuplepack.model import search
from tuplepack.model.net import Stop
from tuplepack.operators.profile import plan_columns
from tuplepack.plans import archive
from tuplepack.plans.archive import Options
from tuplepack.plans.plan import TablePlan

THRESHOLDS = (0.005, 0.01, 0.05, 0.1)
QUICK = Stop(tol=3e-3, patience=3, epochs=15)


def plan_of(df: DataFrame, workload: str, err: float, seen: dict | None = None) -> TablePlan:
    return plan_columns(df, err or None, workloads.KINDS.get(workload), seen=seen)


def without_buckets(df: DataFrame, plan: TablePlan, workload: str, seen: dict | None = None) -> tuple[TablePlan, Options]:
    """The same thresholds as tolerances on exact lattices instead of buckets."""
    exact = plan_of(df, workload, 0, seen)
    tol = {}
    for p in plan.modelled:
        if p.kind == "number" and p.err and any(q.name == p.name and q.kind == "number" for q in exact.columns):
            q = exact[p.name]
            tol[p.name] = int(p.err * ((q.hi - q.lo) // q.step))
    return exact, Options(tolerance=tol)


def _tidy(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, "workload string, method string, threshold double, part string, bytes double, ratio double, seconds double")


def compressed(df: DataFrame, path: str, plan: TablePlan, rows: int = 4000, widths=(0, 1, 2), experts=(1,), opt: Options | None = None, linear: bool = False, seed: int = 42, stop: Stop = QUICK, seen: dict | None = None) -> tuple[dict, dict]:
    """(bytes by part, seconds by phase) of a whole table, the model chosen on a sample."""
    opt = opt or Options()
    watch = metrics.Stopwatch()
    spark = df.sparkSession
    with watch.time("tuning"):
        total = df.count()
        x = search.sample_codes(df, plan, rows, total, seed, seen)
        if linear:
            models = [search.train(x, plan, search.spec_of(plan, w, 1, linear=True), opt, seed, stop) for w in widths if w]
            sizes = [sum(archive.packed_size(*archive.encode_batch(x, plan, m, opt), m).values()) for m in models]
            model = models[int(np.argmin(sizes))]
        else:
            run = search.spark_runner(spark, x, plan, opt, seed, stop)
            model = min(search.grid_minimize(run, list(widths), list(experts)), key=lambda t: t[0].bytes)[1]
    with watch.time("compression"):
        archive.compress(df, path, plan, model, opt)
    with watch.time("decompression"):
        archive.decompress(spark, path).write.format("noop").mode("overwrite").save()
    return metrics.size_breakdown(spark, path), watch.seconds


def ratio_sweep(spark: SparkSession, sf_dir: str, path: str, names=("flags", "numeric"), thresholds=THRESHOLDS, rows: int = 4000) -> DataFrame:
    """Sizes of the engine and the structure learner at each threshold, and of the lossless baselines."""
    out = []
    for name in names:
        df = workloads.WORKLOADS[name](spark, sf_dir).persist()
        raw = metrics.raw_csv_bytes(df).first().bytes
        for method, size in (("gzip", lossless.gzip_size(df, f"{path}/gz")), ("parquet", lossless.parquet_size(df, f"{path}/pq", "gzip"))):
            out.append((name, method, 0.0, "total", float(size), metrics.ratio(size, raw), 0.0))
        seen: dict = {}
        for err in (0.0,) if name == "categorical" else thresholds:
            plan = plan_of(df, name, err, seen)
            bn = bayesnet.compressed_size(df, plan, seen=seen)
            out.append((name, "network", err, "total", bn["total"], metrics.ratio(bn["total"], raw), 0.0))
            parts, seconds = compressed(df, f"{path}/a", plan, rows, seen=seen)
            out += [(name, "engine", err, k, float(v), metrics.ratio(v, raw), seconds["compression"]) for k, v in parts.items()]
        df.unpersist()
    return _tidy(spark, out)


def runtime_split(spark: SparkSession, sf_dir: str, path: str, names=("flags", "numeric"), err: float = 0.1) -> DataFrame:
    """Seconds of tuning, compression and decompression; the lossless baselines beside them."""
    out = []
    for name in names:
        df = workloads.WORKLOADS[name](spark, sf_dir).persist()
        raw = metrics.raw_csv_bytes(df).first().bytes
        for method, write in (("gzip", lambda: lossless.gzip_size(df, f"{path}/gz")), ("parquet", lambda: lossless.parquet_size(df, f"{path}/pq"))):
            t = time.time()
            size = write()
            out.append((name, method, err, "compression", float(size), metrics.ratio(size, raw), time.time() - t))
        parts, seconds = compressed(df, f"{path}/a", plan_of(df, name, 0 if name == "categorical" else err))
        out += [(name, "engine", err, k, float(parts["total"]), metrics.ratio(parts["total"], raw), s) for k, s in seconds.items()]
        df.unpersist()
    return _tidy(spark, out)


def ablation(spark: SparkSession, sf_dir: str, path: str, names=("numeric",), err: float = 0.1, rows: int = 4000) -> DataFrame:
    """Linear single layer; layers without buckets; one expert; everything. Methods of the same settings share a run."""
    out = []
    for name in names:
        df = workloads.WORKLOADS[name](spark, sf_dir).persist()
        raw = metrics.raw_csv_bytes(df).first().bytes
        seen: dict = {}
        plan = plan_of(df, name, 0 if name == "categorical" else err, seen)
        exact, tolerant = without_buckets(df, plan, name, seen)
        runs: dict = {}
        for method, p, kw in (("linear", plan, {"linear": True}), ("no buckets", exact, {"opt": tolerant}), ("one expert", plan, {}), ("all", plan, {"experts": (1, 2)})):
            key = (p.to_json(), kw.get("linear"), kw.get("experts"), repr(kw.get("opt") or Options()))
            if key not in runs:
                runs[key] = compressed(df, f"{path}/a", p, rows, seen=seen, **kw)
            parts, seconds = runs[key]
            out.append((name, method, err, "total", float(parts["total"]), metrics.ratio(parts["total"], raw), seconds["compression"]))
        df.unpersist()
    return _tidy(spark, out)


def partition_study(spark: SparkSession, sf_dir: str, name: str = "lines", partitions=(1, 2, 4), thresholds=(0.01,), rows: int = 2000, width: int = 1) -> DataFrame:
    """Sizes on a sample by number of partitions: experts behind a gate, and clusters made first.

    All numbers of clusters are fitted in the same scans; each has the seconds of all.
    """
    out = []
    df = workloads.WORKLOADS[name](spark, sf_dir).persist()
    total = df.count()
    for err in thresholds:
        plan = plan_of(df, name, err)
        x = search.sample_codes(df, plan, rows, total, 42)
        raw = 1.0 * metrics.raw_csv_bytes(df).first().bytes * min(rows, total) / total
        run = search.spark_runner(spark, x, plan, stop=Stop(epochs=60))
        for (trial, _), k in zip(run([(width, k) for k in partitions]), partitions):
            out.append((name, f"experts {k}", err, "total", float(trial.bytes), metrics.ratio(trial.bytes, raw), trial.seconds))
        t = time.time()
        sizes = simple.kmeans_partition_sizes(df, plan, list(partitions[1:]), width, rows, stop=Stop(epochs=60))
        for k, size in sizes.items():
            out.append((name, f"clusters {k}", err, "total", float(size["total"]), metrics.ratio(size["total"], raw), time.time() - t))
    df.unpersist()
    return _tidy(spark, out)


def search_trace(spark: SparkSession, sf_dir: str, name: str = "flags", err: float = 0.1, rows=(400, 1600), budget: int = 6) -> DataFrame:
    """Best size after each trial of the optimiser, on the sample of ``rows`` sizes at which the search ended."""
    df = workloads.WORKLOADS[name](spark, sf_dir)
    plan = plan_of(df, name, err)
    found = search.search_model(df, plan, list(rows), [0, 1, 2, 4], [1, 2], budget=budget, stop=QUICK, batch=3)
    return search.trace(spark, found.trials)


def sample_sweep(spark: SparkSession, sf_dir: str, path: str, name: str = "numeric", fractions=(0.001, 0.01, 0.1), err: float = 0.1) -> DataFrame:
    """Ratio of the whole table by the share of rows that the model was trained on."""
    df = workloads.WORKLOADS[name](spark, sf_dir).persist()
    total = df.count()
    raw = metrics.raw_csv_bytes(df).first().bytes
    plan = plan_of(df, name, err)
    out = []
    for f in fractions:
        parts, seconds = compressed(df, f"{path}/a", plan, max(20, int(total * f)), (2,))
        out.append((name, f"sample {f:g}", err, "total", float(parts["total"]), metrics.ratio(parts["total"], raw), seconds["tuning"]))
    df.unpersist()
    return _tidy(spark, out)


def report(rows: DataFrame) -> DataFrame:
    """Ratios by workload and method, thresholds across."""
    return rows.where(F.col("part") == "total").groupBy("workload", "method").pivot("threshold").agg(F.round(F.first("ratio"), 3))


def sizes_by_part(rows: DataFrame) -> DataFrame:
    """Bytes rolled up from part to workload."""
    return rows.where("method = 'engine' and part <> 'total'").rollup("workload", "part").agg(F.round(F.sum("bytes"), 0).alias("bytes"))
