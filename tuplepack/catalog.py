"""Named queries over the given tables, with the SQL that must give the same rows.

Queries come in groups: preparation, failures and codes, columnar codecs, dependencies, relations,
operators around archives, archives themselves, streams, baselines and experiments.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from tuplepack import queries_archive, queries_prepare, queries_relations

GROUPS = (queries_prepare, queries_relations, queries_archive)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A table compressed within five percent and read back."""
    return queries_archive.QUERIES["roundtrip_lossy_orders"](spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {k: f for g in GROUPS for k, f in g.QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {k: s for g in GROUPS for k, s in g.SQL.items()}
