import pytest
from pyspark.sql import functions as F

from kwtrees import workloads as W
from kwtrees.catalog import PRESETS, infer_foreign_keys
from kwtrees.functions.text import analyze, stem_word, stop_words, tokenize
from kwtrees.operators import search
from kwtrees.operators.tuple_sets import scored, search_column
from kwtrees.plans import estimate as E
from kwtrees.sources import files
from kwtrees.sources.index import build_index


@pytest.mark.parametrize("name", sorted(PRESETS))
def test_catalogs_hold(spark, sf, name):
    found = PRESETS[name].bind(spark, sf).validate()
    limit = {"repeated:part_refs": 1, "repeated:lineitem": 0}
    assert all(n <= limit.get(k, 0) for k, n in found.items()), found


def test_inferred_keys(spark, sf):
    frames = PRESETS["tpch"].bind(spark, sf).frames
    found = infer_foreign_keys(frames, [("customer", "c_custkey", "orders", "o_custkey"), ("orders", "o_custkey", "customer", "c_custkey")])
    assert found == [("customer", "c_custkey", "orders", "o_custkey")]


def test_text(spark):
    df = spark.createDataFrame([("The cars' RUNNING, ran: 3x!",), (None,), ("",)], "t string")
    rows = [r.x for r in df.select(tokenize("t").alias("x")).collect()]
    assert rows == [["the", "cars", "running", "ran", "3x"], [], []]
    assert df.select(analyze("t", ["the"], "light").alias("x")).first().x == ["cars", "runn", "ran", "3x"]
    assert "the" in stop_words(spark)
    assert [stem_word(w) for w in ("caresses", "ponies", "cats", "agreed", "hopping", "plastered", "happy")] == ["caress", "poni", "cat", "agree", "hop", "plaster", "happi"]
    with pytest.raises(ValueError):
        analyze("t", None, "other")


def test_index_equals_scan_and_appends(spark, sf):
    catalog = PRESETS["tpch"].bind(spark, sf)
    query = W.q_or()
    scan = {tuple(r) for r in scored(catalog, "part", query).collect()}
    index = build_index(catalog, files.scratch(spark), ("part",), buckets=4)
    assert {tuple(r) for r in index.scored("part", query).collect()} == scan
    plan = index.lookup(("red",))._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [" in plan and "bucket" in plan
    # in two halves: the same scores, since statistics are sums
    halves = build_index(catalog.over({**catalog.frames, "part": catalog.frame("part").where("tid % 2 = 0")}), files.scratch(spark), ("part",), buckets=4)
    halves.append("part", catalog.frame("part").where("tid % 2 = 1"), catalog.relations["part"].text)
    assert {tuple(r) for r in halves.scored("part", query).collect()} == scan


def test_indexed_search(spark, sf):
    catalog = PRESETS["tpch"].bind(spark, sf)
    index = build_index(catalog, files.scratch(spark), W.RELS, buckets=4)
    a = search.skip_topk(W.engine.prepare(spark, catalog, W.q_or(), W.RELS, index)).rows.collect()
    b = search.skip_topk(W.engine.prepare(spark, catalog, W.q_or(), W.RELS)).rows.collect()
    assert a == b


def test_scorers_and_null_text(spark):
    df = spark.createDataFrame([(1, "red car"), (2, None), (3, "red red house"), (4, "")], "id long, t string")
    for scorer in ("eq1", "bm25", "tfidf"):
        rows = search_column(df, "id", "t", ("red", "car"), 5, scorer=scorer).collect()
        assert rows[0].tid == 1 and {r.tid for r in rows} == {1, 3}
    assert [r.tid for r in search_column(df, "id", "t", ("red", "car"), 5, "and").collect()] == [1]
    assert search_column(df, "id", "t", ("none",), 5).count() == 0


def test_estimates(spark, sf):
    ctx = W.context(spark, sf, "tpch", W.q_or(most=4), W.RELS)
    report = W.estimator_report(ctx).collect()
    assert sorted(r.qerror for r in report)[len(report) // 2] <= 2
    for n in ctx.nets:
        counted = int(E.count_exact(ctx.catalog, n, ctx.sets, ctx.query).first()["trees"])
        assert counted == search.join_network(ctx.catalog, n, ctx.sets, ctx.query).count()
    assert E.and_factor_disjoint([[3, 1], [2, 2]], [4, 4]) == pytest.approx((3 * 2 + 1 * 2) / 16)
    assert E.and_factor_disjoint([[3, 1]], [4]) == 0.0
    assert E.and_factor_mask([{1: 1, 3: 1}], 3) == pytest.approx(0.5)


def test_workloads_run(spark, sf):
    rows = W.sweep(spark, PRESETS["tpch"].bind(spark, sf), [W.q_or(5, 3)], W.RELS)
    assert {r["strategy"] for r in rows} == {"exhaustive", "skip", "global", "adaptive"}
    assert W.summary(rows, ("strategy",))
    grid = {(r["m"], r["most"]): r for r in W.workload(spark, sf, "W10")}
    assert grid[3, 4]["by_subset"] > 5 * grid[3, 4]["single"]
    words = W.random_queries(PRESETS["tpch"].bind(spark, sf), W.RELS, 3)
    assert len(words) == 3 and words == W.random_queries(PRESETS["tpch"].bind(spark, sf), W.RELS, 3)


def test_terms_source(spark):
    files.register_terms_source(spark)
    got = spark.read.format("kwtrees_terms").option("text", "Red building").load().orderBy("position").collect()
    assert [r.term for r in got] == ["red", "building"]


def test_no_text_reaches_a_join(spark, sf):
    ctx = W.context(spark, sf, "tpch", W.q_or(), W.RELS)
    plan = search.exhaustive_topk(ctx).rows._jdf.queryExecution().executedPlan().toString()
    assert "c_name" not in plan and "p_name" not in plan.split("InMemoryRelation")[0]


def test_link_rank_counts_in_flow(spark):
    from kwtrees.operators.prior import link_rank

    edges = spark.createDataFrame([(1, 2), (3, 2), (2, 1)], "src bigint, dst bigint")
    rank = {r.node: r.weight for r in link_rank(edges, 4).collect()}
    assert rank[3] == pytest.approx(0.15) and min(rank[1], rank[2]) > 1
    assert link_rank(edges.where(F.lit(False)), 2).count() == 0
