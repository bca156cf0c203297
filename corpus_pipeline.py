"""A corpus pipeline of five stages: quality, near duplicates, repeated passages, benchmark leaks, source mix."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tuplepack.llm import _common as C
from tuplepack.llm import decontam, linededup, mixing, neardup, quality


def classify(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep the documents whose probability of the best grade reaches the threshold."""
    model = quality.train(docs, C.read_table(spark, sf_dir, "labels"))
    return quality.score(docs, model, docs.columns, only_kept=True)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep one document of each near-duplicate group."""
    return neardup.keep_one(docs)


def cut_repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Cut passages that an earlier document holds; n_chars follows the text."""
    return linededup.cut_repeats(docs, spans=None).withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))


def drop_benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop the documents that cover a benchmark item."""
    return decontam.drop_leaky(docs, C.read_table(spark, sf_dir, "benchmark"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Give every document its rate and number of copies in the mix; documents with no copy go."""
    mixed, _, _ = mixing.mix(docs, carry=True)
    new = {"n_words": "size", "mix_rate": "rate", "mix_copies": "copies"}
    return mixed.where("copies > 0").select("row.*", *[F.col(c).alias(C.fresh(name, docs.columns)) for name, c in new.items()])


STAGES = [
    ("quality classifier", classify),
    ("SimHash near-dedup", drop_near_duplicates),
    ("substring dedup", cut_repeated_passages),
    ("benchmark decontamination", drop_benchmark_leaks),
    ("source mix", mix_sources),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rows of the last stage; each stage's own tables go when it ends, and its input when the next one has ended."""
    docs = C.read_table(spark, sf_dir, "documents")
    for _, stage in STAGES:
        before, docs = docs, C.settle_only(lambda stage=stage, docs=docs: stage(spark, docs, sf_dir))
        C.drop_settled(before)
    return docs
