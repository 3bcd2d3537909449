import random

import pytest

from kwtrees import engine
from kwtrees.catalog import Catalog, ForeignKey, Relation
from kwtrees.examples import shop, trace_of_example
from kwtrees.functions.combine import InverseSize, MaxOverSize, MinusMax, SumOverLogSize, SumOverSize, UNIT, WeightedSum, check_monotone
from kwtrees.operators import search
from kwtrees.operators.brute import brute_force
from kwtrees.operators.joins import Options
from kwtrees.operators.tuple_sets import summarize
from kwtrees.plans.bounds import EXHAUSTED, future_bound, max_possible, max_possible_and
from kwtrees.plans.networks import Link, Network, generate_networks
from kwtrees.query import KeywordQuery, parse


def got(rows):
    return [(r["score"], r["size"], r["tids"]) for r in rows.orderBy("rank").collect()]


def test_worked_scores(spark):
    ctx = shop(spark, KeywordQuery(("one", "two"), 20, "or", 3))
    scores = got(search.exhaustive_topk(ctx).rows)
    assert [s for s, _, _ in scores] == pytest.approx([1.33, 1.165, 1.0, 1.0, 0.665, 0.665, 0.5533, 0.33, 0.33], abs=1e-4)
    assert scores[1][2] == "complaint:3|product:2|"


def test_worked_and_top3(spark):
    ctx = shop(spark, KeywordQuery(("one", "two"), 3, "and", 2))
    for strategy in search.STRATEGIES.values():
        assert [t for *_, t in got(strategy(ctx).rows)] == ["complaint:3|", "complaint:3|product:2|", "complaint:1|product:1|"]


def test_worked_schedule_takes_four_queries(spark):
    assert trace_of_example(spark) == [(1, "C2", 3), (2, "C3", 4)]


def test_bound_arithmetic():
    net = Network(tuple((f"r{i}", "*" if i < 3 else "") for i in range(6)), tuple(Link(i, i + 1, f"e{i}") for i in range(5)))
    bound, at = future_bound(net, [2_000_000, None, None], [9_000_000, 7_000_000, 9_000_000], SumOverSize())
    assert bound == 3_000_000 * UNIT and at == 0
    assert future_bound(net, [None] * 3, [1, 1, 1], SumOverSize()) == (EXHAUSTED, -1)
    tops = {"r0": 9, "r1": 7, "r2": 9}
    assert max_possible(net, tops, SumOverSize()) == future_bound(net, [9, 7, 9], [9, 7, 9], SumOverSize())[0]
    assert max_possible_and(net, {r: {1: t} for r, t in tops.items()}, 3, SumOverSize()) == EXHAUSTED


def test_combines_are_monotone_and_others_rejected(spark):
    for c in (SumOverSize(), SumOverLogSize(), MaxOverSize(), WeightedSum((("r0", 3),)), InverseSize()):
        assert check_monotone(c)
    assert not check_monotone(MinusMax())
    ctx = shop(spark, KeywordQuery(("one", "two"), 3, "or", 2))
    ctx.combine = MinusMax()
    with pytest.raises(ValueError):
        search.skip_topk(ctx)


def _random_db(rnd, spark, shape):
    """A small database: a chain, a shared parent, two keys to one parent, or a
    cycle of keys."""
    ids = lambda: list(range(1, rnd.randint(3, 5)))
    one = {r: ids() for r in "abc"}
    pick = lambda r: rnd.choice([*one[r], None])
    if shape in ("chain", "cycle"):
        last = "tid bigint, cb bigint, ca bigint"
        rows = {"a": [(i, i) for i in one["a"]], "b": [(i, i, pick("a")) for i in one["b"]], "c": [(i, pick("b"), pick("a")) for i in one["c"]]}
        cols = {"a": "tid bigint, ak bigint", "b": "tid bigint, bk bigint, ba bigint", "c": last}
        fks = (ForeignKey("ba", "a", ("ak",), "b", ("ba",)), ForeignKey("cb", "b", ("bk",), "c", ("cb",)))
        fks += (ForeignKey("ca", "a", ("ak",), "c", ("ca",)),) * (shape == "cycle")
    else:
        rows = {"a": [(i, i) for i in one["a"]], "b": [(i, i) for i in one["b"]], "c": [(i, pick("a"), pick("b" if shape == "star" else "a")) for i in one["c"]]}
        cols = {"a": "tid bigint, ak bigint", "b": "tid bigint, bk bigint", "c": "tid bigint, c1 bigint, c2 bigint"}
        other = ForeignKey("c2", "b", ("bk",), "c", ("c2",)) if shape == "star" else ForeignKey("c2", "a", ("ak",), "c", ("c2",))
        fks = (ForeignKey("c1", "a", ("ak",), "c", ("c1",)), other)
    catalog = Catalog(shape, {r: Relation(r, lambda d: "") for r in "abc"}, fks)
    frames = {r: spark.createDataFrame(rows[r], cols[r]) for r in "abc"}
    dicts = {r: [dict(zip([c.split()[0] for c in cols[r].split(", ")], x)) for x in rows[r]] for r in "abc"}
    return catalog.over(frames), dicts


def _sets(spark, catalog, scores, per_block):
    out = {}
    for r in "abc":
        own = [(t, s, mask) for (q, t), (s, mask) in scores.items() if q == r]
        if own:
            out[r] = summarize(r, spark.createDataFrame(own, "tid bigint, score_u bigint, kwmask bigint"), catalog, first_block=1, rows_per_block=per_block)
    return out


@pytest.mark.parametrize("shape,m", [("star", 2), ("double", 3), ("cycle", 2)])
def test_strategies_agree_with_brute_force(spark, shape, m):
    rnd = random.Random(f"{shape}{m}")
    catalog, dicts = _random_db(rnd, spark, shape)
    most, k = (4 if m == 2 else 3), rnd.choice((3, 7))
    terms = ("x", "y", "z")[:m]
    scores = {(r, x["tid"]): (rnd.choice((1, 2, 2, 5)) * 100_000, rnd.randint(1, 2**m - 1)) for r in "abc" for x in dicts[r] if rnd.random() < 0.6}
    sets = _sets(spark, catalog, scores, 2)
    nets = generate_networks(catalog, sets, m, most)
    by_canon = {n.canon: n for n in nets}
    for semantics in ("or", "and"):
        want = {t: (key // UNIT) / 1_000_000 for key, _, t in brute_force(catalog, dicts, scores, m, most, SumOverSize(), semantics)}
        trees = lambda rows: [(by_canon[r["cn"]].tree(r["tids"]), r["score"]) for r in rows.orderBy("rank").collect()]  # noqa: E731, B023
        whole = trees(search.exhaustive_topk(search.Context(spark, catalog, KeywordQuery(terms, 10_000, semantics, most), sets, nets)).rows)
        assert dict(whole) == want and len(whole) == len(want)
        ctx = search.Context(spark, catalog, KeywordQuery(terms, k, semantics, most), sets, nets)
        reference = whole[:k]
        for name, strategy in {**search.STRATEGIES, "per_network": search.adaptive_per_network_topk}.items():
            assert trees(strategy(ctx).rows) == reference, (name, semantics)
        for h in (search.SearchHandle(ctx, policy="random", keep_deltas=True), search.SearchHandle(ctx, policy="round_robin", turns=True, keep_deltas=True))[: 2 * (shape == "cycle")]:
            pages = [x for n in (2, k, 5) for x in trees(h.next(n))]
            assert pages == whole[: k + 7], semantics
            h.close()
    for s in sets.values():
        s.close()


def test_two_trees_over_the_same_tuples(spark):
    """One tuple in each relation of a key cycle: a path over any two of the three
    keys is a tree of its own."""
    catalog = Catalog("ring", {r: Relation(r, lambda d: "") for r in "abc"}, (ForeignKey("ba", "a", ("ak",), "b", ("ba",)), ForeignKey("cb", "b", ("bk",), "c", ("cb",)), ForeignKey("ca", "a", ("ak",), "c", ("ca",))))
    catalog = catalog.over({"a": spark.createDataFrame([(1, 1)], "tid bigint, ak bigint"), "b": spark.createDataFrame([(1, 1, 1)], "tid bigint, bk bigint, ba bigint"), "c": spark.createDataFrame([(1, 1, 1)], "tid bigint, cb bigint, ca bigint")})
    sets = _sets(spark, catalog, {(r, 1): (100_000, 1) for r in "abc"}, 1)
    ctx = search.Context(spark, catalog, KeywordQuery(("x", "y"), 20, "or", 3), sets, generate_networks(catalog, sets, 2, 3))
    for name, strategy in search.STRATEGIES.items():
        assert strategy(ctx).rows.count() == 9, name  # three tuples, three pairs, three paths


def test_future_bound_is_never_below_the_exact_one(spark):
    """The exact future score of each set, from the joined trees themselves, is
    never above the bound made from set summaries."""
    from pyspark.sql import functions as F

    rnd = random.Random(5)
    catalog, dicts = _random_db(rnd, spark, "cycle")
    scores = {(r, x["tid"]): (rnd.randint(1, 9) * 100_000, rnd.choice((1, 2, 3))) for r in "abc" for x in dicts[r]}
    sets = _sets(spark, catalog, scores, 1)
    ctx = search.Context(spark, catalog, KeywordQuery(("x", "y"), 5, "or", 3), sets, generate_networks(catalog, sets, 2, 3))
    seen = 0
    for net in ctx.nets:
        prefix = search.Prefix(ctx, net)
        while prefix.bound() > EXHAUSTED:
            prefix.advance("promising", rnd)
            heads = prefix.heads()
            for place, (i, s) in enumerate(zip(net.scored, prefix.sets)):
                if heads[place] is None:
                    continue
                unread = ctx.trees(net, {i: search.Slice(prefix.read[place])}).agg(F.max("key")).first()[0]
                over = future_bound(net, [heads[place] if p == place else None for p in range(len(heads))], [x.top for x in prefix.sets], ctx.combine)[0]
                if unread is not None:
                    seen += 1
                    assert unread <= over
    assert seen > 3


def test_combinations_that_lack_a_word_are_not_joined(spark):
    catalog, _ = _random_db(random.Random(1), spark, "chain")
    sets = _sets(spark, catalog, {("a", 1): (500_000, 1), ("a", 2): (100_000, 2), ("b", 1): (400_000, 1), ("b", 2): (100_000, 2)}, 1)
    ctx = search.Context(spark, catalog, KeywordQuery(("x", "y"), 5, "and", 2), sets, generate_networks(catalog, sets, 2, 2))
    net = next(n for n in ctx.nets if n.size == 2)
    delta, asked, rejected = search.Prefix(ctx, net).advance("promising", random.Random(0))
    assert delta is None and (asked, rejected) == (0, 1)  # both top tuples hold only the first word
    out = search.prefix_topk_global(ctx)
    assert out.counters["rejected"] == 2 and out.counters["parameterized_queries"] == 2


def test_bounds_hold_and_paging(spark, sf):
    from kwtrees import workloads as W

    ctx = W.context(spark, sf, "tpch", W.q_or(25, 4), W.RELS, first_block=8)
    whole = got(search.exhaustive_topk(ctx).rows)
    h = search.SearchHandle(ctx, keep_deltas=True)
    pages = got(h.next(10)) + got(h.next(10)) + got(h.next(5))
    assert pages == whole
    bounds = [b for _, _, b, _ in h.trace]
    assert bounds == sorted(bounds, reverse=True)


def test_options_and_edges(spark, sf):
    from kwtrees import workloads as W

    base = W.context(spark, sf, "tpch", W.q_or(10, 3), W.RELS)
    for options in (Options(reduce=True), Options(free_mode="complement")):
        ctx = W.context(spark, sf, "tpch", W.q_or(10, 3), W.RELS, options=options)
        assert search.exhaustive_topk(ctx).rows.count() == search.exhaustive_topk(base).rows.count()
    nothing = W.context(spark, sf, "tpch", KeywordQuery(("nosuchword", "other")), W.RELS)
    for f in search.STRATEGIES.values():
        assert f(nothing).rows.count() == 0
    zero = W.context(spark, sf, "tpch", W.q_or(0), W.RELS)
    assert search.exhaustive_topk(zero).rows.count() == 0 and search.skip_topk(zero).rows.count() == 0
    assert parse("Red red BUILDING").terms == ("red", "building")
    with pytest.raises(ValueError):
        KeywordQuery(("a",), semantics="xor")


def test_promising_reads_no_more_than_round_robin(spark, sf):
    from kwtrees import workloads as W

    ctx = W.context(spark, sf, "tpch", W.q_or(10, 4, 3), W.RELS, first_block=8)
    cost = {p: search.prefix_topk_global(ctx, p, wave=1).counters["parameterized_queries"] for p in ("promising", "round_robin")}
    assert cost["promising"] <= cost["round_robin"]


def test_engine_front_door(spark, sf):
    from kwtrees.catalog import TPCH

    out = engine.search(spark, TPCH.bind(spark, sf), "red building", "skip", ("part", "customer"), k=5, most=3)
    assert out.rows.count() == 5 and out.counters["skipped"] >= 1
    ctx = engine.prepare(spark, TPCH.bind(spark, sf), parse("red building", k=5, most=3), ("part", "customer"))
    assert engine.explain(ctx).count() == len(ctx.nets)
    assert engine.details(ctx.catalog, out.rows, "part").count() > 0


def test_twin_leaves_joined_to_their_best_partners(spark):
    """As many pairs as a parent has children under each first twin at most, and
    the first trees are those of the whole join: ties, scores, texts of ids that do
    not order like the ids, and a parent without partners."""
    rnd = random.Random(8)
    rows = [(rnd.choice((-3, 1)) * i if i < 9 else i, rnd.choice((1, 1, 1, 2, None)), rnd.choice((5, 5, 7, 9)) * 100_000) for i in range(1, 130)] + [(500, 3, 900_000)]
    own = Catalog("twins", {r: Relation(r, lambda d: "") for r in ("place", "person")}, (ForeignKey("pp", "place", ("p_id",), "person", ("p_ref",)),))
    catalog = own.over({"place": spark.createDataFrame([(i, i) for i in (1, 2, 3)], "tid bigint, p_id int"), "person": spark.createDataFrame([x[:2] for x in rows], "tid bigint, p_ref int")})
    sets = {"person": summarize("person", spark.createDataFrame([(t, s, 1) for t, _, s in rows], "tid bigint, score_u bigint, kwmask bigint"), catalog)}
    query = KeywordQuery(("one", "two"), 6, "or", 3)
    ctx = search.Context(spark, catalog, query, sets, generate_networks(catalog, sets, 2, 3))
    net = next(n for n in ctx.nets if n.size == 3)
    every = sorted(ctx.trees(net).collect(), key=lambda r: (-r.key, r.tids))
    for k in (1, 2, 6, 40):
        ctx.options = Options(leaf_prune=k)
        some = sorted(ctx.trees(net).collect(), key=lambda r: (-r.key, r.tids))
        assert some[:k] == every[:k] and len(some) <= k * len(rows) and (k > 6 or len(some) < len(every))
