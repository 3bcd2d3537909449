"""The execution strategies: exhaustive, skipping, prefix (single and global),
adaptive, and the baselines. All return the same answers in deterministic tie
mode; they differ in what they read."""

from __future__ import annotations

import random
import time
from dataclasses import dataclass, field, replace
from functools import cached_property

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..catalog import Catalog
from ..functions.combine import Combine, SumOverSize, check_monotone, shown
from ..plans import estimate as E
from ..plans.bounds import EXHAUSTED, future_bound, max_possible, max_possible_and
from ..plans.networks import Network, generate_networks
from ..query import KeywordQuery
from .joins import Options, Slice, combinations, join_network, one_tree_once, ordered, results, sort_key, with_tree
from .tuple_sets import TupleSet

ROW = "key bigint, size int, cn string, tids string"
#: Adaptive choice: prefix reading when more than this many times k results are expected.
CHOICE = 6.0
#: And, since every step of prefix reading is a job: so many results cost no more
#: to join at once than one further step costs to start.
JOB_ROWS = 20_000


@dataclass
class Context:
    """What a strategy works on."""

    spark: SparkSession
    catalog: Catalog
    query: KeywordQuery
    sets: dict[str, TupleSet]
    nets: list[Network]
    combine: Combine = field(default_factory=SumOverSize)
    options: Options = field(default_factory=Options)

    @property
    def tops(self) -> dict[str, int]:
        return {r: s.top for r, s in self.sets.items()}

    def trees(self, net: Network, slices: dict[int, Slice] | None = None) -> DataFrame:
        return results(net, join_network(self.catalog, net, self.sets, self.query, slices, self.options), self.combine)

    @cached_property
    def by_canon(self) -> dict[str, Network]:
        return {n.canon: n for n in self.nets}

    def best(self, parts: list[tuple[Network, DataFrame]], k: int) -> list:
        """The k best rows of some networks' results, in one job. From three words
        on each part keeps k rows of its own, so that a tree that several networks
        give takes no other tree's place when it is counted once."""
        union = None
        for _, part in parts:
            part = ordered(part, k) if self.query.m > 2 else part
            union = part if union is None else union.unionByName(part)
        return (union if self.query.m > 2 else ordered(union, k)).collect()

    def merged(self, best: list, new: list, k: int | None) -> list:
        """Best rows first, a tree (tuples and key edges) once."""
        out, seen = [], set()
        for r in sorted([*best, *new], key=sort_key):
            tree = self.by_canon[r["cn"]].tree(r["tids"])
            if tree not in seen:
                seen.add(tree)
                out.append(r)
        return out if k is None else out[:k]

    def close(self) -> None:
        """Release the kept tuple sets."""
        for s in self.sets.values():
            s.close()

    def free_extra(self, net: Network) -> int:
        """With free tuples scored, what they may add to a bound."""
        if self.options.score_scope != "full":
            return 0
        return sum(self.tops.get(r, 0) for r, mark in net.nodes if not mark)

    def max_possible(self, net: Network, by_mask: bool = True) -> int:
        if self.query.semantics == "and" and by_mask and self.options.and_scope == "nonfree" and not self.free_extra(net):
            return max_possible_and(net, {r: {m: t for m, (_, t) in s.masks.items()} for r, s in self.sets.items()}, self.query.full, self.combine)
        return max_possible(net, self.tops, self.combine, self.free_extra(net))


@dataclass
class SearchResult:
    rows: DataFrame
    counters: dict = field(default_factory=dict)
    trace: list = field(default_factory=list)


def ranked(df: DataFrame, k: int, skip: int = 0) -> DataFrame:
    """rank, score, size, cn, tids of the first k rows (after ``skip``)."""
    top = ordered(df, k + skip)
    out = top.withColumn("rank", F.row_number().over(Window.orderBy(F.desc("key"), "size", "cn", "tids")))
    return out.where(F.col("rank") > skip).select("rank", shown("key").alias("score"), "size", "cn", "tids")


def _frame(spark: SparkSession, rows) -> DataFrame:
    return spark.createDataFrame([(int(r["key"]), int(r["size"]), r["cn"], r["tids"]) for r in rows], ROW)


def _monotone(combine: Combine) -> None:
    if not (combine.monotone and check_monotone(combine, 100)):
        raise ValueError("this strategy needs a tuple-monotone combine")


# ------------------------------------------------------------------ exhaustive
def exhaustive_topk(ctx: Context, per_network: bool = True, hint_first_rows: bool = False) -> SearchResult:
    """Every network in full, its k best each, merged; one job. Spark's own
    counterpart of a first-rows hint is the fused sort and limit: with
    ``hint_first_rows`` it is applied once, over all networks."""
    k = ctx.query.k
    parts = [ctx.trees(n) for n in ctx.nets]
    if per_network and not hint_first_rows:
        parts = [ordered(p, k) for p in parts]
    if not parts or k == 0:
        return SearchResult(ranked(_frame(ctx.spark, []), k), {"networks": len(ctx.nets), "evaluated": 0})
    if ctx.query.m > 2:
        parts = [with_tree(n, p) for n, p in zip(ctx.nets, parts)]
    union = parts[0]
    for p in parts[1:]:
        union = union.unionByName(p)
    return SearchResult(ranked(one_tree_once(union) if ctx.query.m > 2 else union, k), {"networks": len(ctx.nets), "evaluated": len(parts), "skipped": 0})


# -------------------------------------------------------------------- skipping
def skip_topk(ctx: Context, order: str = "size", tie_mode: str = "deterministic", wave: int = 1) -> SearchResult:
    """Networks by size (or by bound); one is skipped when its best possible score
    cannot reach the k-th found. ``wave`` networks are run as one job."""
    _monotone(ctx.combine)
    k = ctx.query.k
    bound = {n.canon: ctx.max_possible(n) for n in ctx.nets}
    todo = sorted(ctx.nets, key=lambda n: (n.size, -bound[n.canon], n.canon) if order == "size" else (-bound[n.canon], n.size, n.canon))
    best: list = []
    done = skipped = 0
    trace = []
    while todo and k:
        kth = best[k - 1]["key"] if len(best) >= k else EXHAUSTED
        now = []
        while todo and len(now) < wave:
            net = todo.pop(0)
            b = bound[net.canon]
            if b == EXHAUSTED or (len(best) >= k and (b < kth or (tie_mode == "inclusive" and b <= kth))):
                skipped += 1
                trace.append(("skip", net.canon, b, kth))
            else:
                now.append(net)
                trace.append(("run", net.canon, b, kth))
        if not now:
            continue
        best = ctx.merged(best, ctx.best([(net, ctx.trees(net).where(F.col("key") >= F.lit(kth))) for net in now], k), k)
        done += len(now)
    return SearchResult(ranked(_frame(ctx.spark, best), k), {"networks": len(ctx.nets), "evaluated": done, "skipped": skipped}, trace)


# ---------------------------------------------------------------------- prefix
class Prefix:
    """State of one network: how many blocks of each scored set are read."""

    def __init__(self, ctx: Context, net: Network):
        self.ctx, self.net = ctx, net
        self.sets = [ctx.sets[net.nodes[i][0]] for i in net.scored]
        self.read = [0] * len(self.sets)
        self.turn = 0
        self.extra = ctx.free_extra(net)
        self.hopeless = ctx.query.semantics == "and" and ctx.max_possible(net) == EXHAUSTED

    def heads(self) -> list[int | None]:
        return [s.blocks[r][1] if r < len(s.blocks) else None for s, r in zip(self.sets, self.read)]

    def bound(self) -> int:
        if self.hopeless:
            return EXHAUSTED
        tops = [s.top for s in self.sets]
        if not any(self.read):
            return max_possible(self.net, self.ctx.tops, self.ctx.combine, self.extra)
        heads = [None if h is None else h + self.extra for h in self.heads()]
        return future_bound(self.net, heads, tops, self.ctx.combine)[0]

    def choose(self, policy: str, rnd: random.Random) -> int:
        open_ = [i for i, h in enumerate(self.heads()) if h is not None]
        if policy == "promising":
            return future_bound(self.net, self.heads(), [s.top for s in self.sets], self.ctx.combine)[1]
        if policy == "random":
            return rnd.choice(open_)
        while self.turn % len(self.sets) not in open_:  # round robin
            self.turn += 1
        self.turn += 1
        return (self.turn - 1) % len(self.sets)

    def advance(self, policy: str, rnd: random.Random) -> tuple[DataFrame | None, int, int]:
        """The next delta (a new block of one set with the prefixes of the others;
        at first the top block of each), how many parameter combinations it stands
        for and how many more were rejected, since they lack a word. There is no
        delta where all were rejected: nothing is joined then."""
        if not any(self.read):
            self.read = [1] * len(self.sets)
            slices = {i: Slice(0, 0) for i in self.net.scored}
        else:
            at = self.choose(policy, rnd)
            slices = {i: Slice(0, r - 1) for i, r in zip(self.net.scored, self.read)}
            slices[self.net.scored[at]] = Slice(self.read[at], self.read[at])
            self.read[at] += 1
        asked, covering = combinations(self.net, self.ctx.sets, slices, self.ctx.query.full)
        if self.ctx.query.semantics != "and" or self.ctx.options.and_scope != "nonfree":
            return self.ctx.trees(self.net, slices), asked, 0
        return (self.ctx.trees(self.net, slices) if covering else None), covering, asked - covering

    def depth(self) -> list[tuple[int, int]]:
        return [(sum(n for n, _ in s.blocks[:r]), s.size) for s, r in zip(self.sets, self.read)]


class SearchHandle:
    """A resumable prefix search over one or more networks.

    Deltas are kept (persisted) with what they hold beyond the answers already
    given, so ``next`` goes on where the last page ended."""

    def __init__(self, ctx: Context, nets: list[Network] | None = None, policy: str = "promising", tie_mode: str = "deterministic", wave: int = 4, seed: int = 0, keep_deltas: bool = False, initial: str = "lazy", turns: bool = False):
        _monotone(ctx.combine)
        self.ctx, self.policy, self.tie_mode, self.wave = ctx, policy, tie_mode, wave
        self.states = [Prefix(ctx, n) for n in (ctx.nets if nets is None else nets)]
        self.rnd = random.Random(seed)
        self.queue: list = []
        self.limit = 0
        self.deltas: list[tuple[Network, DataFrame]] = []
        self.turns = turns  # round robin over the networks as well, not only over a network's sets
        self.keep = keep_deltas
        self.initial = initial  # "all": every network's top blocks first; "lazy": a network once its bound asks for it
        self.width = 1
        self.given = 0
        self.turn = 0
        self.trace: list = []
        self.counters = {"networks": len(self.states), "parameterized_queries": 0, "rejected": 0, "jobs": 0, "cursors": sum(len(s.sets) for s in self.states)}

    def close(self) -> None:
        """Release the kept deltas; the tuple sets belong to the context."""
        for _, df in self.deltas:
            df.unpersist()
        self.deltas = []

    def bound(self) -> int:
        return max((s.bound() for s in self.states), default=EXHAUSTED)

    def ready(self) -> int:
        """How many queue entries no unseen tree can precede."""
        b = self.bound()
        if self.tie_mode == "inclusive":
            return sum(r["key"] >= b for r in self.queue)
        return sum(r["key"] > b for r in self.queue)

    def _pick(self, want: int) -> list[Prefix]:
        live = [s for s in self.states if s.bound() > EXHAUSTED]
        if not live:
            return []
        if self.turns and len(live) > 1 and all(any(s.read) for s in live):
            self.turn += 1
            return [live[self.turn % len(live)]]
        fresh = [s for s in live if not any(s.read)]
        if fresh and (self.initial == "all" or self.turns):  # one job for all
            return fresh
        live.sort(key=lambda s: (-s.bound(), s.net.canon))
        kth = self.queue[want - 1]["key"] if len(self.queue) >= want else EXHAUSTED
        width, self.width = self.width, min(self.wave, 2 * self.width)
        return [s for s in live[:width] if s is live[0] or s.bound() >= kth]

    def step(self, want: int) -> bool:
        picked = self._pick(want)
        if not picked:
            return False
        kth = self.queue[want - 1]["key"] if len(self.queue) >= want else None
        parts = []
        for s in picked:
            delta, queries, rejected = s.advance(self.policy, self.rnd)
            self.counters["parameterized_queries"] += queries
            self.counters["rejected"] += rejected
            if delta is None:
                continue
            if self.keep:
                delta = delta.persist(StorageLevel.MEMORY_AND_DISK)
                self.deltas.append((s.net, delta))
            elif kth is not None:
                delta = delta.where(F.col("key") >= F.lit(kth))
            parts.append((s.net, delta))
        if parts:
            self.counters["jobs"] += 1
            self.queue = self.ctx.merged(self.queue, self.ctx.best(parts, want), None if self.keep else max(want, self.limit))
        self.trace.append((tuple(s.net.canon for s in picked), tuple(s.bound() for s in self.states), self.bound(), min(self.ready(), want)))
        return True

    def next(self, k: int) -> DataFrame:
        """The next k answers: rank, score, size, cn, tids."""
        want = self.given + k
        if self.given and want > self.limit and self.keep and self.deltas:
            self.queue = self.ctx.merged([], self.ctx.best(self.deltas, want), None)
        self.limit = max(self.limit, want)
        while self.ready() < want and self.step(want):
            pass
        rows = self.queue[:want]
        out = ranked(_frame(self.ctx.spark, rows), want, self.given)
        self.given = min(want, len(rows)) if len(rows) < want else want
        read, size = (sum(x) for x in zip(*(d for s in self.states for d in s.depth()))) if self.states and any(s.sets for s in self.states) else (0, 0)
        self.counters |= {"tuples_read": read, "tuples": size}
        return out


def prefix_topk_single(ctx: Context, net: Network, policy: str = "promising", tie_mode: str = "deterministic") -> SearchResult:
    """The k best trees of one network."""
    h = SearchHandle(ctx, [net], policy, tie_mode)
    rows = h.next(ctx.query.k)
    return SearchResult(rows, h.counters, h.trace)


def single_each_topk(ctx: Context, policy: str = "promising", tie_mode: str = "deterministic") -> SearchResult:
    """Baseline: each network to its own k best, then merged."""
    best: list = []
    total: dict = {"networks": len(ctx.nets), "parameterized_queries": 0, "rejected": 0, "jobs": 0, "tuples_read": 0, "tuples": 0, "cursors": 0}
    trace = []
    for net in ctx.nets:
        h = SearchHandle(ctx, [net], policy, tie_mode)
        h.next(ctx.query.k)
        best = ctx.merged(best, h.queue[: ctx.query.k], ctx.query.k)
        for c in total:
            total[c] += h.counters.get(c, 0) if c != "networks" else 0
        trace += h.trace
    return SearchResult(ranked(_frame(ctx.spark, best), ctx.query.k), total, trace)


def prefix_topk_global(ctx: Context, policy: str = "promising", tie_mode: str = "deterministic", wave: int = 4) -> SearchResult:
    """All networks together: the one with the largest bound goes on."""
    h = SearchHandle(ctx, None, policy, tie_mode, wave)
    rows = h.next(ctx.query.k)
    return SearchResult(rows, h.counters, h.trace)


# -------------------------------------------------------------------- adaptive
def adaptive_topk(ctx: Context, c: float = CHOICE, estimator: str = "mask", job_rows: int = JOB_ROWS, **options) -> SearchResult:
    """Prefix reading when many results are expected, skipping when few are: more
    than ``c`` times k, and more than one job joins while the next one starts."""
    expected = E.total(ctx.catalog, ctx.nets, ctx.sets, ctx.query, estimator)
    many = expected > max(c * ctx.query.k, job_rows)
    out = prefix_topk_global(ctx, **options) if many else skip_topk(ctx, **options)
    out.counters |= {"expected": expected, "choice": "prefix" if many else "skip"}
    return out


def adaptive_per_network_topk(ctx: Context, c: float = CHOICE) -> SearchResult:
    """The choice made for every network by itself."""
    best: list = []
    choices = {}
    for net in ctx.nets:
        if E.total(ctx.catalog, [net], ctx.sets, ctx.query, "mask") > c * ctx.query.k:
            h = SearchHandle(ctx, [net])
            h.next(ctx.query.k)
            new, choices[net.canon] = h.queue[: ctx.query.k], "prefix"
        else:
            new, choices[net.canon] = ordered(ctx.trees(net), ctx.query.k).collect(), "full"
        best = ctx.merged(best, new, ctx.query.k)
    return SearchResult(ranked(_frame(ctx.spark, best), ctx.query.k), {"choices": choices, "networks": len(ctx.nets)})


STRATEGIES = {
    "exhaustive": exhaustive_topk,
    "skip": skip_topk,
    "single": single_each_topk,
    "single_sym": lambda ctx: single_each_topk(ctx, policy="round_robin"),
    "global": prefix_topk_global,
    "global_sym": lambda ctx: prefix_topk_global(ctx, policy="round_robin"),
    "adaptive": adaptive_topk,
}


def timed(strategy, ctx: Context, **options) -> tuple[SearchResult, float]:
    """Seconds of making the networks and running them; the tuple sets, common to
    all strategies, are there already. ``counters["plan_seconds"]`` is the share
    of the networks."""
    began = time.perf_counter()
    nets = generate_networks(ctx.catalog, ctx.sets, ctx.query.m, ctx.query.most) if ctx.sets else []
    planned = time.perf_counter() - began
    out = strategy(replace(ctx, nets=nets), **options)
    out.rows.collect()
    seconds = time.perf_counter() - began
    out.counters["plan_seconds"] = planned
    return out, seconds
