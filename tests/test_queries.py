"""Queries that once made their data up: they follow the given tables, and their SQL does too."""

import duckdb
import pytest

from tuplepack import catalog

TABLES = ("lineitem", "orders", "part")


@pytest.mark.parametrize("name", ["head_weight_counts", "trial_grid"])
def test_results_follow_the_tables(spark, sf, tmp_path, name):
    spark.read.parquet(f"{sf}/lineitem.parquet").where("l_linenumber <= 2 or l_returnflag = 'N' and l_linenumber < 6").write.parquet(f"{tmp_path}/lineitem.parquet")
    for t in TABLES[1:]:
        spark.read.parquet(f"{sf}/{t}.parquet").write.parquet(f"{tmp_path}/{t}.parquet")
    seen = []
    for folder, files in ((sf, ""), (tmp_path, "/*.parquet")):
        con = duckdb.connect()
        for t in TABLES:
            con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{folder}/{t}.parquet{files}')")
        want = con.execute(catalog.oracle_sql()[name])
        columns = [c[0] for c in want.description]
        got = catalog.queries()[name](spark, str(folder))
        assert got.columns == columns
        seen.append(sorted(map(tuple, got.collect())))
        assert seen[-1] == sorted(want.fetchall())
    assert seen[0] != seen[1]
