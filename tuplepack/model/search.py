"""Search for code width and number of experts: Bayesian optimisation inside a loop over growing samples."""

from __future__ import annotations

import math
import pickle
import time
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tuplepack.functions import methods, sampling
from tuplepack.model import fixedpoint
from tuplepack.model.fixedpoint import FixedModel
from tuplepack.model.net import NetSpec, Stop, fit_local
from tuplepack.operators import encode
from tuplepack.plans import archive
from tuplepack.plans.archive import Options
from tuplepack.plans.plan import TablePlan


#: Largest sample that is gathered and broadcast to the trials; beyond it each trial trains across the cluster.
GATHER_ROWS = 500_000
#: Steps of the training across the cluster.
SPREAD_STEPS = 60


@dataclass
class Trial:
    width: int
    experts: int
    bytes: int
    weights: int
    seconds: float
    parts: dict = field(default_factory=dict)


def sample_rows(df: DataFrame, rows: int, total: int, seed: int, seen: dict | None = None) -> DataFrame:
    """The rows of a deterministic sample. ``seen`` keeps them, for further plans and smaller samples of the same table."""
    if seen is None or rows >= total:
        return sampling.hash_sample(df, rows, total, seed)
    if ("sample", seed) not in seen or seen["sample", seed][0] < rows:
        with methods.compiled(df.sparkSession):
            seen["sample", seed] = rows, df.sparkSession.createDataFrame(sampling.hash_sample(df, rows, total, seed).toArrow(), df.schema)
    most, kept = seen["sample", seed]
    return sampling.hash_sample(kept, rows, most, seed)


def sample_codes(df: DataFrame, plan: TablePlan, rows: int, total: int, seed: int, seen: dict | None = None) -> list[np.ndarray]:
    """The codes ``x_*`` of a deterministic sample, gathered: at most ``rows`` rows. ``seen``: see ``sample_rows``."""
    part = sample_rows(df, rows, total, seed, seen)
    coded = encode.encode_table(part, plan).select(*[f"x_{i}" for i in range(len(plan.modelled))])
    with methods.compiled(df.sparkSession):
        t = coded.toArrow()
    x = [t.column(i).to_numpy() for i in range(t.num_columns)]
    order = np.lexsort(x) if x else None  # the order of arrival must not matter
    x = [v[order] for v in x]
    if x:
        shuffled = np.random.default_rng(seed).permutation(len(x[0]))
        x = [v[shuffled] for v in x]
    return x


def train(x: list[np.ndarray], plan: TablePlan, spec: NetSpec, opt: Options | None = None, seed: int = 42, stop: Stop | None = None) -> FixedModel:
    """A trained, truncated integer model for the rows at hand."""
    opt = opt or Options()
    scalars, codes = archive.model_input(x, plan)
    tol = np.array([opt.tolerance.get(p.name, 0) / max(p.nodes - 1, 1) for p in plan.modelled]) if opt.tolerance else None
    net = fit_local(scalars, codes, spec, seed, stop, tolerance=tol)
    return archive.choose_digits(x, plan, net, opt)


def spec_of(plan: TablePlan, width: int, experts: int, linear: bool = False, shared: str = "") -> NetSpec:
    """Shape for a plan; wide dictionaries share one output layer unless told otherwise."""
    cards = archive.cards(plan)
    if linear:
        return NetSpec.linear(cards, width)
    if not shared and sum(d for d in cards if d > 2) > 1024:
        shared = "onehot"
    return NetSpec.default(cards, width, experts, shared)


def objective(x: list[np.ndarray], plan: TablePlan, width: int, experts: int, opt: Options | None = None, seed: int = 42, stop: Stop | None = None) -> tuple[Trial, FixedModel]:
    """Train and compress the given rows; the value is the total of the parts."""
    t = time.time()
    opt = opt or Options()
    model = train(x, plan, spec_of(plan, width, experts), opt, seed, stop)
    parts = archive.packed_size(*archive.encode_batch(x, plan, model, opt), model)
    return Trial(width, experts, sum(parts.values()), model.weights(), time.time() - t, parts), model


def _kernel(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    d = np.sqrt(((a[:, None, :] - b[None, :, :]) ** 2).sum(2)) / 0.5
    return (1 + math.sqrt(5) * d + 5 / 3 * d * d) * np.exp(-math.sqrt(5) * d)


def expected_improvement(tried: np.ndarray, values: np.ndarray, grid: np.ndarray) -> np.ndarray:
    """Of each grid point, under a Gaussian process (Matern 5/2) through the log sizes tried so far."""
    y = np.log(values)
    mean, sd = y.mean(), y.std() + 1e-6
    y = (y - mean) / sd
    k = _kernel(tried, tried) + 1e-4 * np.eye(len(tried))
    ks = _kernel(grid, tried)
    solve = np.linalg.solve(k, np.column_stack((y, ks.T)))
    mu = ks @ solve[:, 0]
    var = np.maximum(1 - (ks * solve[:, 1:].T).sum(1), 1e-9)
    s = np.sqrt(var)
    z = (y.min() - mu) / s
    cdf = 0.5 * (1 + np.array([math.erf(v / math.sqrt(2)) for v in z]))
    return (y.min() - mu) * cdf + s * np.exp(-z * z / 2) / math.sqrt(2 * math.pi)


def bayes_minimize(run, widths: list[int], experts: list[int], budget: int, batch: int = 1, seed: int = 42, max_seconds: float = math.inf) -> list:
    """Results of ``run([(width, experts), ...])`` for at most ``budget`` combinations, proposed from the history so far."""
    grid = [(w, e) for w in sorted(set(widths)) for e in sorted(set(experts)) if w or e == 1]
    axis = lambda v, all_: sorted(set(all_)).index(v) / max(len(set(all_)) - 1, 1)
    points = np.array([[axis(w, widths), axis(e, experts)] for w, e in grid])
    rng = np.random.default_rng(seed)
    todo, history, began = list(range(len(grid))), [], time.time()
    while todo and len(history) < budget and time.time() - began < max_seconds:
        n = min(batch, budget - len(history), len(todo))
        if len(history) < 3:
            # a spread start: the cheapest shape, then the middle, then chance
            first = [i for i in (0, len(grid) // 2) if i in todo] + list(rng.permutation(todo))
            pick = list(dict.fromkeys(int(i) for i in first))[:n]
        else:
            tried = points[[grid.index((t.width, t.experts)) for t, *_ in history]]
            gain = expected_improvement(tried, np.array([t.bytes for t, *_ in history], float), points[todo])
            pick = [todo[i] for i in np.argsort(-gain, kind="stable")[:n]]
        history += run([grid[i] for i in pick])
        todo = [i for i in todo if i not in pick]
    return history


def grid_minimize(run, widths: list[int], experts: list[int], batch: int = 4) -> list:
    """All combinations."""
    grid = [(w, e) for w in sorted(set(widths)) for e in sorted(set(experts)) if w or e == 1]
    out = []
    for i in range(0, len(grid), batch):
        out += run(grid[i : i + batch])
    return out


def random_minimize(run, widths: list[int], experts: list[int], budget: int, seed: int = 42) -> list:
    grid = [(w, e) for w in sorted(set(widths)) for e in sorted(set(experts)) if w or e == 1]
    pick = np.random.default_rng(seed).permutation(len(grid))[:budget]
    return run([grid[i] for i in pick])


def spark_runner(spark: SparkSession, x: list[np.ndarray], plan: TablePlan, opt: Options | None = None, seed: int = 42, stop: Stop | None = None):
    """A ``run`` that trains each combination in a task of its own; the sample is broadcast once."""
    sent = spark.sparkContext.broadcast((x, plan, opt or Options(), stop))

    def run(combos: list[tuple[int, int]]) -> list[tuple[Trial, FixedModel]]:
        def one(pdf: pd.DataFrame) -> pd.DataFrame:
            x, plan, opt, stop = sent.value
            out = [pickle.dumps(objective(x, plan, int(r.w), int(r.e), opt, seed, stop)) for r in pdf.itertuples()]
            return pd.DataFrame({"i": pdf.i, "result": out})

        table = spark.createDataFrame([(i, w, e) for i, (w, e) in enumerate(combos)], "i int, w int, e int")
        rows = table.repartition(len(combos), "i").groupBy("i").applyInPandas(one, "i int, result binary").collect()
        return [pickle.loads(bytes(r.result)) for r in sorted(rows, key=lambda r: r.i)]

    return run


def spread_runner(part: DataFrame, plan: TablePlan, rows: int, opt: Options | None = None, seed: int = 42, steps: int | None = None):
    """A ``run`` for samples too large to gather: each combination is trained by gradients summed over all rows of
    ``part``, and its size is measured on all of them; only its digits are chosen on a gathered sample."""
    from tuplepack.model import distributed

    opt = opt or Options()
    few = sample_codes(part, plan, min(rows, 20_000), rows, seed)

    def run(combos: list[tuple[int, int]]) -> list[tuple[Trial, FixedModel]]:
        out = []
        for width, experts in combos:
            t = time.time()
            spec = spec_of(plan, width, experts)
            net = distributed.fit_sync(part, plan, spec, steps or SPREAD_STEPS, seed=seed)[0] if width else fit_local(*archive.model_input(few, plan), spec, seed)
            model = archive.choose_digits(few, plan, net, opt)
            parts = archive.measured_size(part, plan, model, opt)
            out.append((Trial(width, experts, sum(parts.values()), model.weights(), time.time() - t, parts), model))
        return out

    return run


def local_runner(x, plan, opt=None, seed: int = 42, stop: Stop | None = None):
    return lambda combos: [objective(x, plan, w, e, opt, seed, stop) for w, e in combos]


def generalization_gap(bytes1: int, bytes2: int, raw_bytes: int) -> float:
    """Difference of two compressed sample sizes as a share of the original data."""
    return abs(bytes2 - bytes1) / max(raw_bytes, 1)


@dataclass
class Found:
    model: FixedModel
    trials: list
    sample_rows: int
    gap: float | None
    full: bool  # trained on the whole table


def default_grid(n_rows: int, plan: TablePlan) -> tuple[list[int], list[int]]:
    """Few experts for small tables (each one more costs its weights), more for large ones."""
    widths = [w for w in (0, 1, 2, 4, 8) if w < max(2, len(plan.modelled))]
    return widths, [1, 2] if n_rows < 100_000 else [1, 2, 4] if n_rows < 10_000_000 else [1, 2, 4, 9]


def search_model(df: DataFrame, plan: TablePlan, sample_rows: list[int], widths: list[int] | None = None, experts: list[int] | None = None, stop_tol: float = 0.01, budget: int = 8, seed: int = 42, normalize: str = "full", opt: Options | None = None, batch: int = 4, max_seconds: float = math.inf, stop: Stop | None = None, minimize=bayes_minimize) -> Found:
    """Grow the sample until a second one, never trained on, compresses alike.

    A size that covers the table ends the search with a model of all rows. Samples of more than GATHER_ROWS
    rows stay in the cluster: their trials are trained by summed gradients. The gap is taken relative to
    the raw size of the whole table ('full') or of the sample ('sample', the stricter test). If no size
    converges, the model of the largest sample is returned.
    """
    if not sample_rows:
        raise ValueError("no sample size given")
    from tuplepack import metrics

    opt = opt or Options()
    sized = metrics.raw_csv_bytes(df).first()
    total, raw = sized.n_rows, sized.bytes
    w0, e0 = default_grid(total, plan)
    widths, experts = widths or w0, experts or e0
    found = None
    for size in sorted(set(sample_rows)):
        whole = size >= total
        spread = min(size, total) > GATHER_ROWS
        if spread:
            part = df if whole else sampling.hash_sample(df, size, total, seed)
            run = spread_runner(part, plan, min(size, total), opt, seed)
        else:
            run = spark_runner(df.sparkSession, sample_codes(df, plan, min(size, total), total, seed), plan, opt, seed, stop)
        history = minimize(run, widths, experts, budget=budget, batch=batch, seed=seed, max_seconds=max_seconds) if minimize is bayes_minimize else minimize(run, widths, experts)
        best, model = min(history, key=lambda t: (t[0].bytes, t[0].weights))
        if whole:
            return Found(model, [t for t, _ in history], total, None, True)
        if spread:
            other = sum(archive.measured_size(sampling.hash_sample(df, size, total, seed + 1), plan, model, opt).values())
        else:
            x2 = sample_codes(df, plan, size, total, seed + 1)
            other = sum(archive.packed_size(*archive.encode_batch(x2, plan, model, opt), model).values())
        gap = generalization_gap(best.bytes, other, raw if normalize == "full" else raw * size / total)
        found = Found(model, [t for t, _ in history], size, gap, False)
        if gap < stop_tol:
            break
    return found


def trace(spark: SparkSession, trials: list[Trial]) -> DataFrame:
    """(trial, width, experts, bytes, best): best size after each trial."""
    from pyspark.sql import Window

    rows = [(i + 1, t.width, t.experts, int(t.bytes)) for i, t in enumerate(trials)]
    df = spark.createDataFrame(rows, "trial long, width int, experts int, bytes long")
    return df.withColumn("best", F.min("bytes").over(Window.orderBy("trial").rowsBetween(Window.unboundedPreceding, 0)))
