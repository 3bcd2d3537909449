"""The pipeline against its operators' brute-force versions, stage by stage."""

import corpus_pipeline
from kwtrees.llm import common, registry, toxicity
from helpers import rows_of, sql_rows
from test_operators import brute_components, brute_contamination

import pytest


def test_stages(spark, sf):
    docs = common.table(spark, sf, "documents")
    columns = docs.columns
    kept = {}
    for name, stage in corpus_pipeline.STAGES:
        before = docs
        docs = common.materialize(stage(spark, docs, sf), "test-stage")
        given = [(r.doc_id, r.text) for r in before.select("doc_id", "text").collect()]
        kept[name] = {r.doc_id for r in docs.select("doc_id").collect()}
        if name != "packing":
            assert docs.columns == columns
        if name == "toxicity":
            score = {r.doc_id: r.score for r in toxicity.score(before, common.table(spark, sf, "labels")).collect()}
            assert kept[name] == {i for i, s in score.items() if s < 0.5}
        elif name == "ngram_jaccard":
            assert kept[name] == {c for _, c in brute_components(given).values()}
        elif name == "decontamination":
            items = [(r.item_id, r.text) for r in common.table(spark, sf, "benchmark").collect()]
            assert kept[name] == {i for i, x in brute_contamination(given, items).items() if not x[4]}
        else:
            assert kept[name] == {i for i, _ in given}


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_sql(spark, duck, sf, name):
    df = registry.queries()[name](spark, sf)
    assert rows_of(df) == sql_rows(duck, registry.oracle_sql()[name], df.columns)
