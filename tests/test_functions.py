"""Preparation: dictionaries, buckets, lattices, samples, predicates, row ids."""

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from tuplepack.functions import dictionary, numeric, predicates, rowid, sampling
from tuplepack.operators import codes
from tuplepack.workloads import table


def test_letters_become_small_codes(spark):
    df = spark.createDataFrame([(c,) for c in "BADCAA"], "v string")
    values = dictionary.collect(dictionary.fit(df, ["v"]), 10)["v"]
    assert values == ["A", "B", "C", "D"]
    got = dictionary.encode(df, "v", values, "c").select("v", "c").distinct().collect()
    assert {r.v: r.c for r in got} == {"A": 0, "B": 1, "C": 2, "D": 3}
    by_count = dictionary.collect(dictionary.fit(df, ["v"], order="freq"), 10)["v"]
    assert by_count[0] == "A"


def test_nulls_have_a_code_and_strangers_none(spark):
    df = spark.createDataFrame([("a",), (None,), ("b",)], "v string")
    values = dictionary.collect(dictionary.fit(df, ["v"]), 10)["v"]
    assert values == ["a", "b", None]
    other = spark.createDataFrame([("z",), (None,)], "v string")
    assert {r.c for r in dictionary.encode(other, "v", values, "c").collect()} == {None, 2}


def test_large_dictionary_uses_a_join(spark):
    df = spark.range(500).select(F.concat(F.lit("k"), "id").alias("v"))
    values = dictionary.collect(dictionary.fit(df, ["v"]), 1000)["v"]
    back = dictionary.decode(dictionary.encode(df, "v", values, "c"), "c", values, "w")
    assert back.where("v <> w or c is null").count() == 0


def test_midpoints_of_ten_percent():
    assert numeric.midpoints(0, 100, 0.1) == [10, 30, 50, 70, 90]
    assert [numeric.bucket_count(e) for e in (0.005, 0.01, 0.05, 0.1, 0.5, 2)] == [100, 50, 10, 5, 1, 1]
    with pytest.raises(ValueError):
        numeric.bucket_count(0)


@settings(max_examples=15, deadline=None)
@given(st.lists(st.floats(-1e6, 1e6), min_size=2, max_size=30), st.sampled_from([0.005, 0.01, 0.05, 0.1, 0.3]))
def test_bucket_error_is_bounded(spark, values, err):
    df = spark.createDataFrame([(v,) for v in values], "v double")
    lo, hi = min(values), max(values)
    mid = numeric.bucket_midpoint(numeric.quantize("v", lo, hi, err), lo, hi, err)
    worst = df.agg(F.max(F.abs(F.col("v") - mid))).first()[0]
    assert worst <= err * (hi - lo) * (1 + 1e-9) + 1e-9


def test_maximum_and_edges_fall_into_their_buckets(spark):
    df = spark.createDataFrame([(v,) for v in (0.0, 20.0, 39.9, 40.0, 100.0)], "v double")
    assert [r[0] for r in df.select(numeric.quantize("v", 0, 100, 0.1)).collect()] == [0, 1, 1, 2, 4]


def test_lattices_invert(spark, sf):
    o = table(spark, sf, "orders")
    same = numeric.from_lattice(numeric.to_lattice("o_totalprice", "decimal", 2), "decimal", "double", 2) == F.col("o_totalprice")
    assert o.where(~same).count() == 0


def test_code_conversion_example(spark):
    df = spark.createDataFrame([(0.25,), (0.5,), (0.125,)], "c double")
    assert codes.decimal_digits(df, "c").first()[0] == 3
    assert [r[0] for r in df.select(codes.to_int("c", 3)).collect()] == [250, 500, 125]


def test_sample_does_not_depend_on_partitions(spark, sf):
    o = table(spark, sf, "orders")
    a = sampling.hash_sample(o, 100, o.count(), 7).select("o_orderkey")
    b = sampling.hash_sample(o.repartition(13), 100, o.count(), 7).select("o_orderkey")
    assert sorted(a.collect()) == sorted(b.collect()) and a.count() == 100
    assert sorted(sampling.hash_sample(o, 100, o.count(), 8).select("o_orderkey").collect()) != sorted(a.collect())


def test_dense_ids(spark):
    df = spark.range(100).repartition(5)
    assert sorted(r.row_id for r in rowid.attach_dense(df).collect()) == list(range(100))


def test_like_on_codes(spark):
    df = spark.createDataFrame([(0,), (1,), (2,)], "c long")
    assert [r.c for r in df.where(predicates.like("c", ["alpha", "beta", "gamma"], "%a_a%") | predicates.like("c", ["alpha", "beta", "gamma"], "beta")).collect()] == [1]


def test_streams_come_back_from_their_codes():
    import numpy as np

    from tuplepack.functions import coding

    rng = np.random.default_rng(0)
    for n in (0, 1, 2, 7, 100, 511, 5000, 70_000):
        columns = [rng.integers(0, 3, n), rng.geometric(0.7, n) - 1, np.zeros(n, int), np.arange(n), rng.integers(-(2**62), 2**62, n), rng.normal(0, 500, n).astype(int), np.sort(rng.integers(0, 5, n)), rng.choice([-(2**63), 2**63 - 1, 0, -1], n)]
        blobs = coding.pack(columns)
        assert all((a == b).all() and len(a) == len(b) for a, b in zip(columns, coding.unpack(blobs, n)))
    p = 0.7
    entropy = -(p * np.log2(p) + (1 - p) * np.log2(1 - p)) / p
    assert 8 * len(blobs[1]) / n < 1.06 * entropy + 0.02  # an entropy coder's size


def test_blocks_out_of_range_are_skipped(spark):
    import numpy as np

    from tuplepack import queries_archive
    from tuplepack.plans import archive

    df = spark.range(0, 4000, 1, 4).selectExpr("id", "id % 7 AS w")
    path = queries_archive.archived(df)
    plan = archive.open_archive(spark, path).plan
    assert [p.kind for p in plan.columns][1] == "number"
    rows = archive.codes(spark, path, ranges={"w": (9, 9)})
    assert rows.count() == 0 and archive.codes(spark, path, ranges={"w": (3, 3)}).count() == 4000
    got = archive.decompress(spark, path, ranges={"w": (3, 3)}, where=None).where("w = 3").count()
    assert got == int((np.arange(4000) % 7 == 3).sum())
