"""Archives: exactness, bounds, layouts, edge inputs, streams, sources, measures."""

import math
from datetime import date, datetime
from decimal import Decimal

import pytest
from pyspark.sql import functions as F

from tuplepack import metrics, queries_archive, workloads
from tuplepack.model import search
from tuplepack.model.net import Stop
from tuplepack.operators.profile import plan_columns
from tuplepack.plans import archive
from tuplepack.plans.archive import Options
from tuplepack.sources import datasource
from tuplepack.streaming import archive as streams
from tuplepack.workloads import table


def roundtrip(df, **kw):
    path = queries_archive.archived(df, **kw)
    return path, archive.decompress(df.sparkSession, path)


def exact(a, b):
    assert metrics.roundtrip_diff(a, b).first().asDict() == {"missing": 0, "extra": 0}


@pytest.mark.parametrize("name", ["nation", "orders", "events", "embeddings", "labels"])
def test_tables_come_back(spark, sf, name):
    df = table(spark, sf, name)
    exact(df, roundtrip(df)[1])


def test_edge_values_come_back(spark):
    rows = [
        (None, None, None, None, None, None, None, None),
        ("a", 1, 0.5, True, Decimal("1.25"), date(2020, 1, 1), datetime(2020, 1, 1, 1, 2, 3, 4), [1, 2]),
        ("b", 2**62, -0.0, False, Decimal("-7.10"), date(1969, 12, 31), datetime(1960, 5, 5), []),
        ("", -(2**60), float("inf"), None, Decimal("0.00"), None, None, None),
        ("a", 7, float("nan"), True, None, date(2020, 1, 1), datetime(2020, 1, 1), [None]),
    ] * 3
    df = spark.createDataFrame(rows, "s string, n long, f double, b boolean, d decimal(10,2), dt date, ts timestamp, l array<int>")
    back = roundtrip(df)[1]
    assert back.schema.simpleString() == df.schema.simpleString()
    key = lambda r: str([math.copysign(1, v) if v == 0 and isinstance(v, float) else v for v in r])
    assert sorted(map(key, back.collect())) == sorted(map(key, df.collect()))


@pytest.mark.parametrize("rows", [[], [("x", 1.5)], [("x", 1.5)] * 50])
def test_small_and_constant_tables(spark, rows):
    df = spark.createDataFrame(rows, "a string, b double")
    assert sorted(roundtrip(df)[1].collect()) == sorted(df.collect())


@pytest.mark.parametrize("err", [0.005, 0.01, 0.05, 0.1, 0.6])
def test_errors_stay_within_the_threshold(spark, sf, err):
    df = table(spark, sf, "orders").drop("o_orderdate")
    path = queries_archive.archived(df, err, 2)
    back = archive.decompress(spark, path, with_row_id=True, ordered=True).collect()
    rows = df.collect()
    for c in ("o_orderkey", "o_custkey", "o_totalprice"):
        v = [r[c] for r in rows]
        assert max(abs(a[c] - b) for a, b in zip(back, v)) <= err * (max(v) - min(v)) * (1 + 1e-9)
    assert [r.o_orderpriority for r in back] == [r.o_orderpriority for r in rows]


def test_threshold_on_a_category_raises(spark, sf):
    with pytest.raises(ValueError):
        plan_columns(table(spark, sf, "orders"), {"o_orderstatus": 0.1})


def test_layouts_agree_and_order_is_kept(spark, sf):
    df = table(spark, sf, "part")
    for layout in archive.LAYOUTS:
        path, back = roundtrip(df, experts=2, opt=Options(layout=layout))
        exact(df, back)
        if layout == "unordered":
            with pytest.raises(ValueError):
                archive.decompress(spark, path, ordered=True)
        else:
            keys = [r.p_partkey for r in archive.decompress(spark, path, ["p_partkey"], ordered=True).collect()]
            assert keys == [r.p_partkey for r in df.collect()]


def test_unseen_values_of_later_rows_are_exact(spark, sf):
    df = table(spark, sf, "orders")
    plan = plan_columns(df.where("o_orderstatus <> 'P' and o_totalprice < 200000"))
    x = search.sample_codes(df, plan, 300, df.count(), 1)
    model = search.train(x, plan, search.spec_of(plan, 1, 1), stop=Stop(epochs=2))
    path = queries_archive.scratch(spark)
    archive.compress(df, path, plan, model)
    exact(df, archive.decompress(spark, path))


def test_skewed_column_keeps_its_head(spark):
    df = spark.range(4000).select(F.when(F.col("id") % 10 < 9, F.lit("common")).otherwise(F.concat(F.lit("rare"), "id")).alias("v"), (F.col("id") % 7).alias("w"))
    plan = plan_columns(df, max_ndv=100, head_coverage=0.89)
    assert plan["v"].kind == "head" and plan["v"].values == ["common"]
    path = queries_archive.scratch(spark)
    x = search.sample_codes(df, plan, 300, 4000, 1)
    archive.compress(df, path, plan, search.train(x, plan, search.spec_of(plan, 1, 1), stop=Stop(epochs=2)))
    exact(df, archive.decompress(spark, path))


def test_parts_add_up_to_the_files(spark, sf):
    df = table(spark, sf, "part")
    path, _ = roundtrip(df, experts=2)
    parts = metrics.size_breakdown(spark, path)
    from tuplepack.plans import files

    assert parts["total"] == sum(files.sizes(spark, path).values())
    assert sum(v for k, v in parts.items() if k != "total") == parts["total"]
    assert parts["mapping"] > 0 and parts["codes"] > 0


def test_projection_reads_only_what_it_needs(spark, sf):
    path, _ = roundtrip(table(spark, sf, "orders"))
    plan = archive.decompress(spark, path, ["o_orderstatus"])._jdf.queryExecution().executedPlan().toString()
    schema = plan[plan.index("ReadSchema") :]
    assert "o_totalprice" not in schema and schema.count("f_") == 1


def test_source_reads_codes(spark, sf):
    df = table(spark, sf, "orders")
    path, _ = roundtrip(df)
    codes, a = datasource.load_codes(spark, path, ["o_orderstatus"])
    i = [p.name for p in a.plan.modelled].index("o_orderstatus")
    got = {r[0]: r[1] for r in codes.groupBy(f"x_{i}").count().collect()}
    want = {a.plan["o_orderstatus"].values.index(r[0]): r[1] for r in df.groupBy("o_orderstatus").count().collect()}
    assert got == want


def test_full_search_branches(spark, sf):
    df = workloads.parallel_lines(spark, sf)
    plan = plan_columns(df, 0.01)
    stop = Stop(epochs=3)
    whole = search.search_model(df, plan, [10_000], [1], [1], budget=1, stop=stop)
    assert whole.full and whole.gap is None
    wide = search.search_model(df, plan, [50, 20], [1], [1, 2], budget=2, stop_tol=10.0, stop=stop)
    assert not wide.full and wide.sample_rows == 20 and len(wide.trials) == 2
    strict = search.search_model(df, plan, [50, 20], [1], [1], budget=1, stop_tol=-1.0, stop=stop)
    assert strict.sample_rows == 50
    best = [r.best for r in search.trace(spark, wide.trials).orderBy("trial").collect()]
    assert best == sorted(best, reverse=True)


def test_stream_segments_and_drift(spark, sf):
    out = queries_archive.QUERIES["stream_events_roundtrip"](spark, sf)
    exact(table(spark, sf, "events"), out)
    assert streams.drift([0.3, 0.5, 0.5, 0.5], 0.3) and not streams.drift([0.5, 0.3, 0.5], 0.3)


def test_measures():
    assert metrics.ratio(25, 100) == 25 and metrics.gain(75, 100) == 0.25 and metrics.times_smaller(25, 100) == 4


def test_full_data_training_lowers_the_loss(spark, sf):
    from tuplepack.model import distributed

    df = workloads.text_statistics(spark, sf).drop("doc_id")
    plan = plan_columns(df, 0.05)
    net, losses = distributed.fit_sync(df, plan, search.spec_of(plan, 1, 2), steps=12, parts=1)
    assert losses[-1] < losses[0]
    from tuplepack.model import fixedpoint

    path = queries_archive.scratch(spark)
    archive.compress(df, path, plan_columns(df), fixedpoint.freeze(search.train(search.sample_codes(df, plan_columns(df), 100, 200, 1), plan_columns(df), search.spec_of(plan_columns(df), 1, 1), stop=Stop(epochs=1)).mixture, 4))
    exact(df, archive.decompress(spark, path))


def test_layout_choice(spark):
    from tuplepack.operators import experts

    long_runs = spark.range(600).select(F.col("id").alias("row_id"), F.floor(F.col("id") / 300).cast("long").alias("expert"))
    mixed = spark.range(600).select(F.col("id").alias("row_id"), F.pmod("id", F.lit(2)).alias("expert"))
    assert experts.choose(long_runs) == "labelled" and experts.choose(mixed, keep_order=False) == "unordered" and experts.choose(mixed, experts=1) == ""
    assert sorted(experts.grouped(mixed).collect()) == sorted(mixed.collect()) and "row_id" not in experts.grouped(mixed, False).columns


def test_readers(spark, sf, tmp_path):
    from tuplepack.sources import readers

    df = table(spark, sf, "nation")
    for fmt in ("csv", "json", "orc", "parquet"):
        df.write.format(fmt).save(f"{tmp_path}/{fmt}")
        exact(df, readers.read_raw(spark, f"{tmp_path}/{fmt}", fmt, "n_nationkey int, n_name string, n_regionkey int"))
    with pytest.raises(ValueError):
        readers.read_raw(spark, f"{tmp_path}/csv", "csv")
    path, _ = roundtrip(df)
    readers.create_view(spark, path, "nations_archive", ["n_name"])
    assert spark.sql("SELECT count(*) FROM nations_archive WHERE n_name LIKE 'NATION%'").first()[0] == 25
    assert readers.file_sizes(spark, path, "*.bin").first().length > 0
