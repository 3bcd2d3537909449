"""Joining one network: a chain of key joins over ids, never over text.

Each scored node is fed by a slice of its tuple set (a block, a prefix, or all),
each free node by its relation's key columns. A slice of a known, small size is
broadcast; everything else is left to the optimizer and adaptive execution."""

from __future__ import annotations

from bisect import insort
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..catalog import Catalog
from ..functions.combine import Combine
from ..plans.networks import Network, spanning_order
from ..query import KeywordQuery
from .tuple_sets import TupleSet

#: Rows of a slice (about 50 bytes each) up to which it may be broadcast.
BROADCAST_ROWS = 200_000


@dataclass(frozen=True)
class Slice:
    """Blocks ``first`` to ``last`` (inclusive) of a scored node's set."""

    first: int = 0
    last: int = 1 << 30

    def rows(self, ts: TupleSet) -> int:
        return sum(n for b, (n, _) in enumerate(ts.blocks) if self.first <= b <= self.last)


@dataclass
class Options:
    free_mode: str = "base"          # or "complement": free sets without scored tuples
    and_scope: str = "nonfree"       # or "tree": free tuples may bring words too
    score_scope: str = "nonfree"     # or "full": free tuples are scored too
    leaf_prune: int | None = None    # per-parent top tuples kept of a prunable leaf, or of each first of twin leaves
    reduce: bool = False             # semi-join reduction of free nodes at the leaves


def _sliced_masks(net: Network, sets: dict[str, TupleSet], slices: dict[int, Slice]) -> list[dict[int, int]]:
    """Tuples by keyword mask of each scored node's slice."""
    out = []
    for i in net.scored:
        rel, mark = net.nodes[i]
        cut = slices.get(i, Slice())
        counts = sets[rel].mask_counts(cut.first, cut.last)
        out.append(counts if mark == "*" else {m: n for m, n in counts.items() if m == int(mark[1:])})
    return out


def combinations(net: Network, sets: dict[str, TupleSet], slices: dict[int, Slice], full: int) -> tuple[int, int]:
    """How many combinations of the scored nodes' tuples there are, and how many
    of them hold all words; from the sets' summaries, before any join."""
    total, state = 1, {0: 1}
    for counts in _sliced_masks(net, sets, slices):
        total *= sum(counts.values())
        following: dict[int, int] = {}
        for u, n in state.items():
            for mask, c in counts.items():
                following[u | mask] = following.get(u | mask, 0) + n * c
        state = following
    return total, state.get(full, 0)


def feasible_masks(net: Network, sets: dict[str, TupleSet], full: int, slices: dict[int, Slice] | None = None) -> list[set[int]]:
    """Per scored node, the keyword masks of its slice that some choice of the
    others' masks completes; all others are dropped before any join."""
    masks = [set(x) for x in _sliced_masks(net, sets, slices or {})]
    out = []
    for i, own in enumerate(masks):
        unions = {0}
        for j, other in enumerate(masks):
            if j != i:
                unions = {u | x for u in unions for x in other}
        out.append({x for x in own if any(x | u == full for u in unions)})
    return out


def _prunable(net: Network, i: int) -> bool:
    """A scored leaf that holds the key to its only neighbour, of a relation that
    does not recur: only the best of it per parent can reach the top."""
    around = list(net.around(i))
    return len(around) == 1 and around[0][2] and sum(r == net.nodes[i][0] for r, _ in net.nodes) == 1


def _twins(net: Network) -> tuple[int, int] | None:
    """Two scored leaves under one node that are alone of their relation, where
    exchanging them is the network's only symmetry."""
    if len(net.automorphisms) != 1:
        return None
    moved = [p for p, to in enumerate(net.automorphisms[0]) if p != to]
    rel, mark = net.nodes[moved[0]]
    if len(moved) != 2 or not mark or sum(r == rel for r, _ in net.nodes) != 2 or not set(moved) <= set(net.leaves()):
        return None
    return moved[0], moved[1]


def _partners(own: DataFrame, i: int, j: int, keys: list[str], n: int) -> DataFrame:
    """Of twins ``i`` and ``j`` (t_i below t_j) the pairs that can be among a
    network's n first trees, as rows of ``j`` with t_i in ``w{j}``. Whatever a tree
    holds besides, the n best that follow t_i under its parent stand before all
    others: by score, then by the id's text. ``own``: the rows of ``j``."""

    def run(table: pa.Table) -> pa.Table:
        tids, scores = (table.column(f"{c}{j}").to_numpy() for c in "ts")
        best: list[tuple[int, str, int]] = []
        first, at = [], []
        for x in tids.argsort()[::-1].tolist():
            first += [tids[x]] * len(best)
            at += [y for _, _, y in best]
            insort(best, (-int(scores[x]), f"{tids[x]}|", x))
            del best[n:]
        return table.take(pa.array(at, pa.int64())).append_column(f"w{j}", pa.array(first, pa.int64()))

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in own.schema) + f", w{j} bigint"
    return own.dropna(subset=keys).groupBy(*keys).applyInArrow(run, schema)


def join_network(catalog: Catalog, net: Network, sets: dict[str, TupleSet], query: KeywordQuery, slices: dict[int, Slice] | None = None, options: Options | None = None) -> DataFrame:
    """All trees of a network over the slices: t0.. (ids), s0.. (scores of scored
    nodes) and mask (union of the keyword masks)."""
    options = options or Options()
    slices = slices or {}
    twins = _twins(net) if options.leaf_prune and query.semantics == "or" and not slices else None
    frames: dict[int, DataFrame] = {}
    sizes: dict[int, int] = {}
    fit = dict(zip(net.scored, feasible_masks(net, sets, query.full, slices))) if query.semantics == "and" and options.and_scope == "nonfree" else {}
    for i, (rel, mark) in enumerate(net.nodes):
        needed = list(dict.fromkeys(c for x in net.links if i in (x.a, x.b) for c in (catalog.edge(x.edge).pk_cols if x.a == i else catalog.edge(x.edge).fk_cols)))
        if mark:
            ts, cut = sets[rel], slices.get(i, Slice())
            df = ts.frame.where((F.col("block") >= cut.first) & (F.col("block") <= cut.last)) if i in slices else ts.frame
            if mark != "*":  # the per-subset baseline's sets
                df = df.where(F.col("kwmask") == int(mark[1:]))
            if i in fit and fit[i] != set(ts.masks):
                df = df.where(F.col("kwmask").isin(sorted(fit[i])) if fit[i] else F.lit(False))
            if options.leaf_prune and net.size > 1 and query.semantics == "or" and _prunable(net, i):
                order = Window.partitionBy(*needed).orderBy(F.desc("score_u"), F.concat(F.col("tid").cast("string"), F.lit("|")))
                df = df.withColumn("r", F.row_number().over(order)).where(F.col("r") <= options.leaf_prune)
            sizes[i] = cut.rows(ts)
            df = df.select(F.col("tid").alias(f"t{i}"), F.col("score_u").alias(f"s{i}"), F.col("kwmask").alias(f"m{i}"), *(F.col(c).alias(f"k{i}_{c}") for c in needed))
            if twins and i == twins[1]:
                df = _partners(df, *twins, [f"k{i}_{c}" for c in needed], options.leaf_prune)
                sizes[i] *= options.leaf_prune
        else:
            df = catalog.keys(rel)
            if options.free_mode == "complement" and rel in sets:
                df = df.join(sets[rel].frame.select("tid"), "tid", "left_anti")
            cols = [F.col("tid").alias(f"t{i}"), *(F.col(c).alias(f"k{i}_{c}") for c in needed)]
            if (options.score_scope == "full" or options.and_scope == "tree") and rel in sets:
                df = df.join(sets[rel].frame.select("tid", "score_u", "kwmask"), "tid", "left")
                cols += [F.coalesce("score_u", F.lit(0)).cast("bigint").alias(f"s{i}"), F.coalesce("kwmask", F.lit(0)).cast("bigint").alias(f"m{i}")]
            df = df.select(*cols)
        frames[i] = df
    if options.reduce:
        frames = _reduced(catalog, net, frames)
    start = min(sizes, key=lambda i: (sizes[i], i))
    out = frames[start]
    for i, j, link in spanning_order(net, start):
        fk = catalog.edge(link.edge)
        mine, theirs = (fk.pk_cols, fk.fk_cols) if link.a == i else (fk.fk_cols, fk.pk_cols)
        on = None
        for x, y in zip(mine, theirs):
            part = F.col(f"k{i}_{x}") == F.col(f"k{j}_{y}")
            on = part if on is None else on & part
        if twins and i in twins and {f"t{x}" for x in twins} - {f"t{i}"} <= set(out.columns):
            on = on & (F.col(f"w{twins[1]}") == F.col(f"t{twins[0]}"))
        side = F.broadcast(frames[i]) if sizes.get(i, BROADCAST_ROWS + 1) <= BROADCAST_ROWS else frames[i]
        out = out.join(side, on)
        for other in range(net.size):  # no tuple twice in a tree
            if other != i and net.nodes[other][0] == net.nodes[i][0] and f"t{other}" in out.columns:
                out = out.where(F.col(f"t{other}") != F.col(f"t{i}"))
    for image in net.automorphisms:  # each tree once
        i = next(p for p in range(net.size) if image[p] != p)
        out = out.where(F.col(f"t{i}") < F.col(f"t{image[i]}"))
    masks = [F.col(c) for c in out.columns if c[0] == "m" and c[1:].isdigit()]
    union = masks[0]
    for m in masks[1:]:
        union = union.bitwiseOR(m)
    out = out.select(*(f"t{i}" for i in range(net.size)), *(c for c in out.columns if c[0] == "s" and c[1:].isdigit()), union.alias("mask"))
    return out.where(F.col("mask") == query.full) if query.semantics == "and" else out


def _reduced(catalog: Catalog, net: Network, frames: dict[int, DataFrame]) -> dict[int, DataFrame]:
    """One leaf-to-root pass of semi-joins: tuples that no joined subtree meets
    are dropped before anything fans out."""
    root = net.scored[0]
    out = dict(frames)
    for i, j, link in reversed(spanning_order(net, root)):
        fk = catalog.edge(link.edge)
        mine, theirs = (fk.pk_cols, fk.fk_cols) if link.a == i else (fk.fk_cols, fk.pk_cols)
        keys = out[i].select(*(F.col(f"k{i}_{x}").alias(f"z{n}") for n, x in enumerate(mine)))
        on = None
        for n, y in enumerate(theirs):
            part = F.col(f"k{j}_{y}") == F.col(f"z{n}")
            on = part if on is None else on & part
        out[j] = out[j].join(keys, on, "left_semi")
    return out


def tid_text(net: Network) -> Column:
    return F.concat(*(F.concat(F.lit(f"{r}:"), F.col(f"t{i}").cast("string"), F.lit("|")) for i, (r, _) in enumerate(net.nodes)))


def results(net: Network, joined: DataFrame, combine: Combine) -> DataFrame:
    """key, size, cn, tids of joined trees."""
    cols = [c for c in joined.columns if c[0] == "s" and c[1:].isdigit()]
    rels = [net.nodes[int(c[1:])][0] for c in cols]
    key = combine.key([F.col(c) for c in cols], net.size, rels)
    return joined.select(key.cast("bigint").alias("key"), F.lit(net.size).alias("size"), F.lit(net.canon).alias("cn"), tid_text(net).alias("tids"))


ORDER = (F.desc, "key"), (F.asc, "size"), (F.asc, "cn"), (F.asc, "tids")


def ordered(df: DataFrame, k: int) -> DataFrame:
    """The k first in the total order: score, smaller trees, network, ids."""
    return df.orderBy(*(f(c) for f, c in ORDER)).limit(k)


def sort_key(row) -> tuple:
    return (-row["key"], row["size"], row["cn"], row["tids"])


def with_tree(net: Network, df: DataFrame) -> DataFrame:
    """A network's results with ``tree``, the text of their tuples and key edges."""
    ids = F.split("tids", r"\|")
    parts = [F.concat(ids[x.a], F.lit(f"<{x.edge}<"), ids[x.b]) for x in net.links] or [ids[0]]
    return df.withColumn("tree", F.array_join(F.array_sort(F.array(*parts)), ";"))


def one_tree_once(df: DataFrame) -> DataFrame:
    """Trees that several networks gave, once, with the best score (needed from
    three words on, where a tuple inside a tree may count as scored or as free).
    Trees are one only if they have the same tuples and the same key edges."""
    best = F.min(F.struct((-F.col("key")).alias("nk"), "size", "cn", "tids"))
    return df.groupBy("tree").agg(best.alias("b")).select((-F.col("b.nk")).alias("key"), "b.size", "b.cn", "b.tids")
