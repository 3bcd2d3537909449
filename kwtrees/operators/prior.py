"""Baselines of earlier systems: exhaustive per-subset search scored by inverse
size, and graph-proximity scores with node and edge weights."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..catalog import Catalog
from ..functions.combine import InverseSize
from ..plans.networks import Network, generate_networks_by_subset
from ..query import KeywordQuery
from .joins import join_network, results, tid_text
from .search import Context, SearchResult, ranked


def prior_results(ctx: Context) -> tuple[DataFrame, int]:
    """AND only: networks over keyword subsets, all results, scored 1/size; and how
    many networks there are."""
    subsets = [(r, m) for r, s in ctx.sets.items() for m in s.masks]
    nets = generate_networks_by_subset(ctx.catalog, subsets, ctx.query.m, ctx.query.most)
    query = KeywordQuery(ctx.query.terms, ctx.query.k, "and", ctx.query.most)
    union = None
    for net in nets:
        part = results(net, join_network(ctx.catalog, net, ctx.sets, query), InverseSize())
        union = part if union is None else union.unionByName(part)
    if union is None:
        union = ctx.spark.createDataFrame([], "key bigint, size int, cn string, tids string")
    return union, len(nets)


def prior_exhaustive(ctx: Context, k: int | None = None) -> SearchResult:
    """The first k of all results."""
    union, nets = prior_results(ctx)
    return SearchResult(ranked(union, k or ctx.query.k), {"networks": nets})


def link_rank(edges: DataFrame, rounds: int = 5, damping: float = 0.85) -> DataFrame:
    """node, weight after a fixed number of rounds of rank flow along edges
    (src, dst); weights start at 1 and are not normalised."""
    out = edges.groupBy("src").agg(F.count("*").alias("deg"))
    nodes = edges.select(F.col("src").alias("node")).union(edges.select(F.col("dst"))).distinct()
    rank = nodes.withColumn("weight", F.lit(1.0))
    flow = edges.join(out, "src")
    for i in range(rounds):
        sent = flow.join(rank, flow["src"] == rank["node"]).groupBy("dst").agg(F.sum(F.round(F.col("weight") / F.col("deg"), 12).cast("decimal(38,12)")).alias("got"))
        rank = nodes.join(sent, F.col("node") == F.col("dst"), "left").select("node", (F.lit(1.0 - damping) + F.lit(damping) * F.coalesce(F.col("got").cast("double"), F.lit(0.0))).alias("weight"))
        if i % 3 == 2:
            rank = rank.checkpoint() if rank.sparkSession.sparkContext.getCheckpointDir() else rank
    return rank


@dataclass(frozen=True)
class GraphProximity:
    """Relation affinity, node weight and edge weight of a tree, added or
    multiplied; only trees that hold all words have a score.

    Relation affinity is the catalog's constant for adjacent relations (1 unless
    given); the node term the mean of the nodes' weights; the edge term
    1 / (1 + sum of log2(1 + children of the parent))."""

    op: str = "add"
    affinity: tuple[tuple[str, float], ...] = ()

    def relation_term(self, net: Network) -> float:
        known = dict(self.affinity)
        return sum(known.get(x.edge, 1.0) for x in net.links) / len(net.links) if net.links else 1.0

    def score(self, net: Network, node: Column, edge: Column) -> Column:
        rel = F.lit(self.relation_term(net))
        return rel + node + edge if self.op == "add" else rel * node * edge


def graph_trees(catalog: Catalog, net: Network, sets, query: KeywordQuery, score: GraphProximity, weights: dict[str, DataFrame]) -> DataFrame:
    """cn, tids, score of a network's complete trees. ``weights``: node weights by
    relation (node, weight); 1 where none is given."""
    trees = join_network(catalog, net, sets, KeywordQuery(query.terms, query.k, "and", query.most))
    node, edge = F.lit(0.0), F.lit(0.0)
    for i, (rel, _) in enumerate(net.nodes):
        if rel in weights:
            w = weights[rel].select(F.col("node").alias(f"n{i}"), F.col("weight").alias(f"w{i}"))
            trees = trees.join(w, F.col(f"t{i}") == F.col(f"n{i}"), "left")
            node = node + F.coalesce(f"w{i}", F.lit(1.0))
        else:
            node = node + F.lit(1.0)
    for n, x in enumerate(net.links):
        fk = catalog.edge(x.edge)
        children = catalog.keys(fk.fk_rel).groupBy(*fk.fk_cols).agg(F.count("*").alias(f"c{n}"))
        parent = catalog.keys(fk.pk_rel).select(F.col("tid").alias(f"p{n}"), *(F.col(c).alias(f"v{n}_{j}") for j, c in enumerate(fk.pk_cols)))
        children = children.select(*(F.col(c).alias(f"u{n}_{j}") for j, c in enumerate(fk.fk_cols)), f"c{n}")
        on = None
        for j in range(len(fk.pk_cols)):
            part = F.col(f"v{n}_{j}") == F.col(f"u{n}_{j}")
            on = part if on is None else on & part
        degree = parent.join(children, on).select(f"p{n}", f"c{n}")
        trees = trees.join(degree, F.col(f"t{x.a}") == F.col(f"p{n}"))
        edge = edge + F.log2(1.0 + F.col(f"c{n}"))
    value = score.score(net, node / F.lit(float(net.size)), F.lit(1.0) / (F.lit(1.0) + edge))
    return trees.select(F.lit(net.canon).alias("cn"), tid_text(net).alias("tids"), value.alias("score"))
