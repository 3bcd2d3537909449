"""The experiments' workloads on the given tables, and the sweeps over them."""

from __future__ import annotations

import statistics
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import engine
from .catalog import BIBLIO, COMPLAINTS, PRESETS, TPCH, Catalog
from .functions.text import tokenize
from .operators.search import STRATEGIES, Context, exhaustive_topk, timed
from .plans import estimate as E
from .plans.networks import generate_networks
from .query import KeywordQuery

RELS = ("part", "customer")
WORDS = ("red", "building", "ring", "promo", "high")


def q_or(k: int = 10, most: int = 4, m: int = 2) -> KeywordQuery:
    return KeywordQuery(WORDS[:m], k, "or", most)


def q_and(k: int = 10, most: int = 4, m: int = 2) -> KeywordQuery:
    return KeywordQuery(WORDS[:m], k, "and", most)


def q_suppliers(numbers=(21, 24), k: int = 10, most: int = 5) -> KeywordQuery:
    return KeywordQuery(tuple(f"{n:09d}" for n in numbers), k, "and", most)


def q_notes(semantics: str = "or", k: int = 10, most: int = 3) -> KeywordQuery:
    return KeywordQuery(("thble", "ring"), k, semantics, most)


def context(spark: SparkSession, sf_dir: str, preset: str, query: KeywordQuery, rels=None, **options) -> Context:
    return engine.prepare(spark, PRESETS[preset].bind(spark, sf_dir), query, rels, **options)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """[red building], OR, adaptive, on the order schema."""
    from .operators.search import adaptive_topk

    return adaptive_topk(context(spark, sf_dir, "tpch", q_or(), RELS)).rows


def vocabulary(catalog: Catalog, rels, seed: int = 1) -> list[str]:
    """All words of some relations, in an order drawn by hash."""
    words = None
    for r in rels:
        for a in catalog.relations[r].text:
            part = catalog.frame(r).select(F.explode(tokenize(a)).alias("w"))
            words = part if words is None else words.unionByName(part)
    return [x.w for x in words.distinct().orderBy(F.xxhash64("w", F.lit(seed)), "w").limit(1000).collect()]


def random_queries(catalog: Catalog, rels, count: int, m: int = 2, **options) -> list[KeywordQuery]:
    words = vocabulary(catalog, rels)
    return [KeywordQuery(tuple(dict.fromkeys(words[(m * i + j) % len(words)] for j in range(m))), **options) for i in range(count)]


def sweep(spark: SparkSession, catalog: Catalog, queries: list[KeywordQuery], rels=None, strategies=("exhaustive", "skip", "global", "adaptive")) -> list[dict]:
    """A row per query and strategy: seconds (networks and execution; tuple sets
    apart), counters and the number of answers."""
    out = []
    for q in queries:
        ctx = engine.prepare(spark, catalog, q, rels)
        for name in strategies:
            result, seconds = timed(STRATEGIES[name], ctx)
            out.append({"terms": " ".join(q.terms), "semantics": q.semantics, "m": q.m, "k": q.k, "most": q.most, "strategy": name, "seconds": seconds, **{c: v for c, v in result.counters.items() if not isinstance(v, dict)}})
    return out


def summary(rows: list[dict], by: tuple[str, ...]) -> list[dict]:
    """Mean, median and 95th percentile of seconds by some columns."""
    groups: dict[tuple, list[float]] = {}
    for r in rows:
        groups.setdefault(tuple(r[b] for b in by), []).append(r["seconds"])
    return [dict(zip(by, key)) | {"n": len(v), "mean": statistics.fmean(v), "p50": statistics.median(v), "p95": sorted(v)[min(len(v) - 1, int(0.95 * len(v)))]} for key, v in groups.items()]


def over(q: KeywordQuery, **changes) -> list[KeywordQuery]:
    """The query with one option swept: over(q, k=[1, 10, 50])."""
    (name, values), = changes.items()
    return [replace(q, **{name: v}) for v in values]


def workload(spark: SparkSession, sf_dir: str, name: str, count: int = 5) -> list[dict]:
    """W1 to W11 by name; each is a list of measured rows."""
    tpch, biblio = TPCH.bind(spark, sf_dir), BIBLIO.bind(spark, sf_dir)
    if name == "W0":
        notes = COMPLAINTS.bind(spark, sf_dir)
        return sweep(spark, notes, [q_notes("or"), q_notes("and")])
    if name == "W1":
        return sweep(spark, tpch, over(q_or(), most=range(1, 7)), RELS, tuple(STRATEGIES))
    if name == "W2":
        return sweep(spark, tpch, over(q_or(most=5), k=[1, 10, 20, 50]), RELS)
    if name == "W3":
        return sweep(spark, tpch, [q_or(most=4, m=m) for m in (2, 3, 4, 5)], RELS, ("exhaustive", "skip", "global", "global_sym", "adaptive"))
    if name == "W4":
        return by_result_size(spark, tpch, random_queries(tpch, RELS, count, most=4), RELS)
    if name in ("W5", "W6", "W7"):
        qs = {"W5": over(q_suppliers(), most=[3, 4, 5, 6]), "W6": over(q_suppliers(), k=[1, 10, 50]), "W7": [q_suppliers(range(21, 21 + m)) for m in (2, 3)]}[name]
        return sweep(spark, biblio, qs, ("supplier",), ("skip", "global", "adaptive"))
    if name == "W8":
        return by_result_size(spark, biblio, [q_suppliers((21 + i, 24 + i)) for i in range(count)], ("supplier",))
    if name == "W9":
        ctx = context(spark, sf_dir, "tpch", q_or(most=5), RELS)
        return [r.asDict() for r in estimator_report(ctx).collect()]
    if name == "W10":
        from .plans.networks import count_networks

        return [{"m": m, "most": most, "single": count_networks(TPCH, [*RELS, "supplier"], m, most), "by_subset": count_networks(TPCH, [*RELS, "supplier"], m, most, True)} for m in (2, 3, 4) for most in (3, 4)]
    if name == "W11":
        from .operators.search import prefix_topk_global

        out = []
        for q in (q_or(most=5), q_or(most=4, m=3)):
            ctx = engine.prepare(spark, tpch, q, RELS, first_block=16)
            for policy in ("promising", "round_robin", "random"):
                result = prefix_topk_global(ctx, policy, wave=1)
                out.append({"m": q.m, "policy": policy, **result.counters})
        return out
    raise ValueError(name)


def by_result_size(spark: SparkSession, catalog: Catalog, queries, rels) -> list[dict]:
    """Measured rows with the power of ten of the query's exact result count."""
    out = []
    for q in queries:
        ctx = engine.prepare(spark, catalog, q, rels)
        total = sum(int(E.count_exact(catalog, n, ctx.sets, q).first()["trees"]) for n in ctx.nets)
        for name in ("skip", "global"):
            result, seconds = timed(STRATEGIES[name], ctx)
            out.append({"terms": " ".join(q.terms), "strategy": name, "results": total, "decade": len(str(total)) - 1 if total else -1, "seconds": seconds, **result.counters})
    return out


def estimator_report(ctx: Context) -> DataFrame:
    """cn, est, act, ratio, qerror of every network."""
    rows = E.relation_rows(ctx.catalog)
    union = None
    for n in ctx.nets:
        est = float(E.estimate(ctx.catalog, n, ctx.sets, ctx.query, rows))
        part = E.count_exact(ctx.catalog, n, ctx.sets, ctx.query).select("cn", F.lit(est).alias("est"), F.col("trees").cast("double").alias("act"))
        union = part if union is None else union.unionByName(part)
    ratio = F.when(F.col("act") > 0, F.col("est") / F.col("act"))
    return union.select("cn", F.round("est", 3).alias("est"), "act", F.round(ratio, 4).alias("ratio"), F.round(F.greatest(ratio, 1 / ratio), 4).alias("qerror"))


def rank_overlap(ctx: Context, other, k: int) -> DataFrame:
    """How many of the k best trees two rankings share."""
    mine = exhaustive_topk(ctx).rows.where(F.col("rank") <= k)
    theirs = exhaustive_topk(replace(ctx, combine=other)).rows.where(F.col("rank") <= k)
    both = mine.select("tids").intersect(theirs.select("tids"))
    return both.agg(F.count("*").alias("shared")).select(F.lit(k).alias("k"), "shared", F.round(F.col("shared") / k, 6).alias("overlap"))


__all__ = ["context", "estimator_report", "flagship", "generate_networks", "sweep", "summary", "workload"]
