"""The front door: bind a catalog, ask for words, page through answers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .catalog import Catalog
from .functions.combine import Combine, SumOverSize
from .operators.joins import Options
from .operators.search import STRATEGIES, Context, SearchHandle, SearchResult
from .operators.tuple_sets import tuple_sets
from .plans.networks import generate_networks
from .query import KeywordQuery, parse


def prepare(spark: SparkSession, catalog: Catalog, query: KeywordQuery, rels=None, index=None, combine: Combine | None = None, options: Options | None = None, scorer: str = "eq1", **blocks) -> Context:
    """Tuple sets and networks of a query; ``rels`` limits where words are sought."""
    sets = tuple_sets(catalog, query, index, rels, scorer, **blocks)
    nets = generate_networks(catalog, sets, query.m, query.most) if sets else []
    return Context(spark, catalog, query, sets, nets, combine or SumOverSize(), options or Options())


def search(spark: SparkSession, catalog: Catalog, text: str | KeywordQuery, strategy: str = "adaptive", rels=None, index=None, **options) -> SearchResult:
    query = text if isinstance(text, KeywordQuery) else parse(text, **{k: options.pop(k) for k in ("k", "semantics", "most") if k in options})
    return STRATEGIES[strategy](prepare(spark, catalog, query, rels, index, **options))


def open_search(spark: SparkSession, catalog: Catalog, query: KeywordQuery, rels=None, index=None, **options) -> SearchHandle:
    """A handle whose ``next(k)`` goes on where the last page ended."""
    return SearchHandle(prepare(spark, catalog, query, rels, index), keep_deltas=True, **options)


def explain(ctx: Context) -> DataFrame:
    """The plan of a query: its networks with size, best possible score, sets."""
    rows = [(n.canon, n.size, len(n.scored), float(ctx.max_possible(n)) if ctx.max_possible(n) > -(1 << 61) else None) for n in ctx.nets]
    return ctx.spark.createDataFrame(rows, "cn string, size int, scored int, bound double")


def details(catalog: Catalog, answers: DataFrame, rel: str) -> DataFrame:
    """Late join: the rows of one relation behind k answers."""
    ids = answers.select("rank", F.explode(F.split("tids", r"\|")).alias("t")).where(F.col("t").startswith(f"{rel}:"))
    ids = ids.select("rank", F.substring_index("t", ":", -1).cast("bigint").alias("tid"))
    return catalog.frame(rel).join(F.broadcast(ids), "tid")
