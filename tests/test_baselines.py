"""Baselines count over all rows, whatever sample they were fitted on."""

from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from tuplepack import experiments
from tuplepack.baselines import bayesnet, simple
from tuplepack.functions import methods
from tuplepack.model import search
from tuplepack.model.net import Stop
from tuplepack.operators import encode, profile
from tuplepack.operators.profile import plan_columns, statistics
from tuplepack.plans.plan import ColumnPlan, TablePlan


def test_misses_are_counted_over_all_rows(spark):
    n = 20_000
    df = spark.range(n).selectExpr("id", "if(id % 2857 = 5, 'b', 'a') AS c", "concat('d', id % 4) AS d")
    rare = df.where("c = 'b'").count()
    plan = plan_columns(df.drop("id"))  # the id only spreads the sample
    assert len(plan.modelled) == 2
    want = pytest.approx((rare + 3 * n // 4) / (2 * n), abs=1e-12)
    assert simple.tree_outliers(df, plan, sample_rows=100)["miss_share"] == want
    assert simple.representative_rows(df, plan, k=1, sample_rows=100)["miss_share"] == want


def test_clusters_of_several_numbers_share_scans(spark, monkeypatch):
    df = spark.range(12_000).selectExpr("(id % 3) * 100 + id % 7 AS a", "if(id % 3 = 0, 200, 0) + id % 5 AS b", "id % 4 AS c")
    plan = plan_columns(df, 0.01)
    rows = df.select("a", "b", "c").toPandas()
    x = np.stack([((rows[p.name] - p.lo) // (p.step * (p.width or 1))).to_numpy() / (p.nodes - 1) for p in plan.modelled], 1)
    got = simple.kmeans_centres(df, plan, [1, 3])
    assert got[1] == pytest.approx(x.mean(0)[None])
    for g in range(3):  # every centre is the mean of all rows that are nearest to it
        mine = ((x[:, None] - got[3][None]) ** 2).sum(2).argmin(1) == g
        assert mine.any() and got[3][g] == pytest.approx(x[mine].mean(0), abs=1e-3)
    assert all((v == got[k]).all() for k, v in simple.kmeans_centres(df.repartition(7), plan, [1, 3]).items())

    calls, encode_table = [], simple.encode.encode_table
    monkeypatch.setattr(simple.encode, "encode_table", lambda *a: calls.append(1) or encode_table(*a))
    brief = Stop(epochs=2)
    one = simple.kmeans_partition_sizes(df, plan, [2], 1, 500, stop=brief)
    scans = len(calls)
    more = simple.kmeans_partition_sizes(df, plan, [2, 3, 4], 1, 500, stop=brief)
    assert len(calls) == 2 * scans and list(more) == [2, 3, 4]
    assert more[2] == one[2] == simple.kmeans_partition_size(df, plan, 2, 1, 500, stop=brief)
    assert all(v["total"] == sum(v[p] for p in ("decoder", "codes", "failures", "mapping")) > 0 for v in more.values())


def test_further_plans_of_a_table_scan_nothing(spark, sf, monkeypatch):
    df = spark.read.parquet(f"{sf}/lineitem.parquet")
    seen = {}
    first = plan_columns(df, 0.01, seen=seen)
    assert first.to_json() == plan_columns(df, 0.01).to_json()
    want = plan_columns(df, 0.1).to_json(), plan_columns(df, None).to_json()

    def no_scan(*_):
        raise AssertionError("scanned again")

    monkeypatch.setattr(type(df), "agg", no_scan)
    assert (plan_columns(df, 0.1, seen=seen).to_json(), plan_columns(df, None, seen=seen).to_json()) == want


def test_ablation_runs_equal_settings_once(spark, sf, monkeypatch):
    calls = []
    monkeypatch.setattr(experiments, "compressed", lambda df, path, plan, rows, **kw: calls.append(kw) or ({"total": 10 + len(calls)}, {"compression": 1.0}))
    rows = {r.method: r.bytes for r in experiments.ablation(spark, sf, "", ("categorical",)).collect()}
    # exact columns have no buckets to leave out
    assert len(calls) == 3 and len(rows) == 4 and rows["no buckets"] == rows["one expert"]
    calls.clear()
    assert experiments.ablation(spark, sf, "", ("lines",)).count() == len(calls) == 4


def _entropy_bits(rows):
    """Bits of the last column given the others, and the number of different rows."""
    n, joint = Counter(rows), Counter(r[:-1] for r in rows)
    return sum(c * np.log2(joint[r[:-1]] / c) for r, c in n.items()), len(n)


def test_the_learner_counts_all_columns_in_one_scan(spark, monkeypatch):
    df = spark.range(3000).selectExpr("if(id % 41 = 0, null, id % 5) AS a", "(id * id) % 7 AS b", "(id % 5) * 300 + (id * id) % 7 AS c", "id * id AS far")
    plan = plan_columns(df.drop("far"))
    plan = TablePlan([*plan.columns, ColumnPlan("far", "number", "bigint", hi=10)])  # codes far beyond the plan's range
    coded = encode.encode_table(df, plan).select("x_0", "x_1", "x_2").withColumn("x_3", F.monotonically_increasing_id() % 1000 * 1_000_000_007)
    net = bayesnet.Network([0, 1, 2, 3], {0: [], 1: [0], 2: [0, 1], 3: [1]}, [1, 1, 19, 1])
    bits = bayesnet.coded_bits(coded, plan, net)
    assert bits._jdf.queryExecution().executedPlan().toString().count("MapInArrow") == 1
    assert bits._jdf.queryExecution().optimizedPlan().collectLeaves().size() == 1
    x = coded.select("x_0", "x_1", F.expr("floor(x_2 / 19)"), "x_3").collect()
    got = {r.col: (r.bits, r.cells) for r in bits.collect()}
    for col, use, rest in (("a", (0,), 0), ("b", (0, 1), 0), ("c", (0, 1, 2), np.log2(19)), ("far", (1, 3), 0)):
        want, cells = _entropy_bits([tuple(r[i] for i in use) for r in x])
        assert got[col] == (pytest.approx(want + 3000 * rest, abs=1e-6), cells)
    monkeypatch.setattr(bayesnet, "DENSE", 0)  # the same counts without arrays
    assert {r.col: (pytest.approx(r.bits), r.cells) for r in bayesnet.coded_bits(coded, plan, net).collect()} == got


def test_structure_is_that_of_plain_counts(monkeypatch):
    rng = np.random.default_rng(1)
    x = [rng.integers(-1, 4, 4000), rng.integers(0, 200, 4000), rng.integers(0, 3, 4000)]
    x += [(x[0] + x[2]) % 6, x[1] // 2 + x[2]]
    plan = TablePlan([ColumnPlan(f"c{i}", "number", "bigint", hi=int(v.max())) for i, v in enumerate(x)])

    def plain(a, keys):
        pairs, joint = np.unique(np.stack((keys, a), 1), axis=0, return_counts=True)
        base = np.unique(keys, return_counts=True)[1]
        return float((base * np.log2(base)).sum() - (joint * np.log2(joint)).sum()), len(joint)

    got = bayesnet.learn(x, plan, 50.0)
    assert any(got.parents.values())
    assert bayesnet._bits(x[0], x[1]) == plain(x[0], x[1])
    monkeypatch.setattr(bayesnet, "_bits", plain)
    assert bayesnet.learn(x, plan, 50.0) == got


def test_samples_of_a_table_are_kept(spark, sf, monkeypatch):
    df = spark.read.parquet(f"{sf}/lineitem.parquet")
    total, plan, seen = df.count(), plan_columns(df, 0.05), {}
    for rows in (900, 300, 900):
        want, got = search.sample_codes(df, plan, rows, total, 42), search.sample_codes(df, plan, rows, total, 42, seen)
        assert len(got[0]) == rows and all((a == b).all() for a, b in zip(want, got))
    assert len(seen) == 1


def test_wide_projections_are_compiled(spark, sf, monkeypatch):
    limits, make = [], statistics
    monkeypatch.setattr(profile, "statistics", lambda df: limits.append(spark.conf.get(methods.LIMIT)) or make(df))
    before = spark.conf.get(methods.LIMIT, None)
    plan_columns(spark.read.parquet(f"{sf}/nation.parquet"))
    assert [int(v) for v in limits] == [methods.COMPILED] and spark.conf.get(methods.LIMIT, None) == before
    with pytest.raises(ValueError), methods.compiled(spark):
        raise ValueError
    assert spark.conf.get(methods.LIMIT, None) == before
