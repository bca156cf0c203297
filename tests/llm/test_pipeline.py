"""The pipeline: stages in order, columns, and what they leave."""

import corpus_pipeline as P
from tuplepack.llm import _common as C


def test_stages_keep_columns_and_do_their_work(spark, sf):
    docs = C.read_table(spark, sf, "documents")
    columns, seen = docs.columns, docs.count()
    assert len(P.STAGES) == 5
    for k, (_, stage) in enumerate(P.STAGES):
        docs = C.settle(stage(spark, docs, sf))
        n = docs.count()
        assert 0 < n <= seen
        if k < 4:
            assert docs.columns == columns
        seen = n
    assert docs.columns[: len(columns)] == columns and docs.where("mix_copies < 1").count() == 0
    assert docs.groupBy("doc_id").count().where("count > 1").count() == 0


def test_empty_corpus_passes_through(spark, sf):
    docs = C.read_table(spark, sf, "documents").limit(0)
    for _, stage in P.STAGES:
        docs = C.settle(stage(spark, docs, sf))
    assert docs.count() == 0
