"""How many results a query has: estimates from counts, and the exact number."""

from __future__ import annotations

from itertools import product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..catalog import Catalog
from ..query import KeywordQuery
from .networks import Network, spanning_order


def relation_rows(catalog: Catalog) -> dict[str, int]:
    """Rows of each relation, counted once for a bound catalog."""
    known = catalog.__dict__.setdefault("row_counts", {})
    for r, df in catalog.frames.items():
        if r not in known:
            known[r] = df.count()
    return known


def estimate_or(catalog: Catalog, net: Network, sets, rows: dict[str, int]) -> float:
    """Key joins keep one partner per child on average: the product of the nodes'
    sizes over the parents' relation sizes, divided by the tree's symmetries."""
    size = 1.0
    for rel, mark in net.nodes:
        size *= sets[rel].size if mark else rows[rel]
    for x in net.links:
        size /= max(1, rows[net.nodes[x.a][0]])
    return size / (1 + len(net.automorphisms))


def and_factor_disjoint(counts: list[list[int]], sizes: list[int]) -> float:
    """Share of results with all words, if no tuple holds two words: the sum, over
    the ways to give each set one word of its own, of the products of shares.
    counts[i][w]: tuples of set i with word w. More words than sets: none."""
    m = len(counts[0]) if counts else 0
    total = 0.0
    for words in product(range(m), repeat=len(counts)):
        if set(words) == set(range(m)):
            part = 1.0
            for i, w in enumerate(words):
                part *= counts[i][w] / sizes[i] if sizes[i] else 0.0
            total += part
    return min(1.0, total)


def and_factor_mask(masks: list[dict[int, int]], full: int) -> float:
    """Independence between the sets only: each set's own mask shares."""
    state = {0: 1.0}
    for hist in masks:
        whole = sum(hist.values())
        following: dict[int, float] = {}
        for u, p in state.items():
            for mask, n in hist.items():
                following[u | mask] = following.get(u | mask, 0.0) + p * n / whole
        state = following
    return state.get(full, 0.0)


def estimate(catalog: Catalog, net: Network, sets, query: KeywordQuery, rows: dict[str, int], mode: str = "mask") -> float:
    out = estimate_or(catalog, net, sets, rows)
    if query.semantics == "and":
        own = [sets[net.nodes[i][0]] for i in net.scored]
        if mode == "disjoint":
            out *= and_factor_disjoint([s.word_counts(query.m) for s in own], [s.size for s in own])
        else:
            out *= and_factor_mask([{k: n for k, (n, _) in s.masks.items()} for s in own], query.full)
    return out


def total(catalog: Catalog, nets: list[Network], sets, query: KeywordQuery, mode: str = "mask") -> float:
    rows = relation_rows(catalog)
    return sum(estimate(catalog, n, sets, query, rows, mode) for n in nets)


def estimate_sampled(catalog: Catalog, net: Network, sets, query: KeywordQuery, share: int = 4, options=None) -> float:
    """Joins only the first scored set's tuples in one of ``share`` hash classes
    and scales up. For estimates only, never for answers."""
    from dataclasses import replace

    from ..operators.joins import join_network
    from ..operators.tuple_sets import TupleSet

    from pyspark.sql import functions as F

    rel = net.nodes[net.scored[0]][0]
    ts = sets[rel]
    part = TupleSet(rel, ts.frame.where(F.pmod(F.xxhash64("tid"), F.lit(share)) == 0), ts.blocks, ts.masks)
    scale = share if sum(net.nodes[i][0] == rel for i in net.scored) == 1 else share ** sum(net.nodes[i][0] == rel for i in net.scored)
    return float(scale * join_network(catalog, net, {**sets, rel: part}, replace(query), None, options).count())


def count_exact(catalog: Catalog, net: Network, sets, query: KeywordQuery) -> DataFrame:
    """cn, trees. Where no relation recurs, counts are passed from the leaves to
    the root and no tree is built; else the trees are joined and counted."""
    from ..operators.joins import join_network

    if len({r for r, _ in net.nodes}) < net.size or query.semantics == "and":
        return join_network(catalog, net, sets, query).agg(F.count("*").cast("decimal(38,0)").alias("trees")).select(F.lit(net.canon).alias("cn"), "trees")

    def node(i: int) -> DataFrame:
        rel, mark = net.nodes[i]
        return (sets[rel].frame if mark else catalog.keys(rel)).select("tid", *catalog.join_columns(rel)).withColumn("c", F.lit(1).cast("decimal(38,0)"))

    root = net.scored[0]
    frames = {i: node(i) for i in range(net.size)}
    for i, j, link in reversed(spanning_order(net, root)):
        fk = catalog.edge(link.edge)
        mine, theirs = (fk.pk_cols, fk.fk_cols) if link.a == i else (fk.fk_cols, fk.pk_cols)
        sent = frames[i].groupBy(*(F.col(x).alias(f"z{n}") for n, x in enumerate(mine))).agg(F.sum("c").cast("decimal(38,0)").alias("cz"))
        on = None
        for n, y in enumerate(theirs):
            part = F.col(y) == F.col(f"z{n}")
            on = part if on is None else on & part
        got = frames[j].join(sent, on)
        frames[j] = got.select(*(c for c in got.columns if not c.startswith("z") and c not in ("c", "cz")), (F.col("c") * F.col("cz")).cast("decimal(38,0)").alias("c"))
    return frames[root].agg(F.coalesce(F.sum("c"), F.lit(0)).cast("decimal(38,0)").alias("trees")).select(F.lit(net.canon).alias("cn"), "trees")


def prune_empty(catalog: Catalog, nets: list[Network], sets) -> list[Network]:
    """Networks without those in which some scored set meets no partner at all
    over one of its links (a semi-join per set and link, each tested once)."""
    known: dict[tuple, bool] = {}

    def empty(net: Network, link) -> bool:
        key = (*net.nodes[link.a], *net.nodes[link.b], link.edge)
        if key not in known:
            fk = catalog.edge(link.edge)
            side = lambda i, cols: (sets[net.nodes[i][0]].frame if net.nodes[i][1] else catalog.keys(net.nodes[i][0])).select(*(F.col(c).alias(f"z{n}") for n, c in enumerate(cols)))
            known[key] = side(link.b, fk.fk_cols).join(side(link.a, fk.pk_cols), [f"z{n}" for n in range(len(fk.fk_cols))], "left_semi").isEmpty()
        return known[key]

    return [n for n in nets if not any(empty(n, x) for x in n.links if n.nodes[x.a][1] or n.nodes[x.b][1])]
