"""The small worked database: products, complaints about them, injected scores."""

from __future__ import annotations

from pyspark.sql import SparkSession

from .catalog import Catalog, ForeignKey, Relation
from .operators.search import Context, SearchHandle
from .operators.tuple_sets import summarize
from .plans.networks import generate_networks
from .query import KeywordQuery

SHOP = Catalog("shop", {"complaint": Relation("complaint", lambda d: ""), "product": Relation("product", lambda d: ""), "person": Relation("person", lambda d: "")}, (
    ForeignKey("cp", "product", ("p_id",), "complaint", ("prod",)),
    ForeignKey("cu", "person", ("u_id",), "complaint", ("cust",)),
))
# Complaint (tid, product, person, score in millionths, mask) and product (tid, score, mask).
COMPLAINTS = ((1, 1, 1, 330_000, 2), (2, 2, 2, 330_000, 2), (3, 2, 3, 1_330_000, 3))
PRODUCTS = ((1, 1_000_000, 1), (2, 1_000_000, 2))


def shop(spark: SparkSession, query: KeywordQuery, rows_per_block: int = 1) -> Context:
    """The database with its tuple sets, read tuple by tuple unless said otherwise."""
    frames = {
        "complaint": spark.createDataFrame([x[:3] for x in COMPLAINTS], "tid bigint, prod bigint, cust bigint"),
        "product": spark.createDataFrame([(x[0], x[0]) for x in PRODUCTS], "tid bigint, p_id bigint"),
        "person": spark.createDataFrame([(x[2], x[2]) for x in COMPLAINTS], "tid bigint, u_id bigint"),
    }
    catalog = SHOP.over(frames)
    scores = {"complaint": [(x[0], x[3], x[4]) for x in COMPLAINTS], "product": list(PRODUCTS)}
    sets = {r: summarize(r, spark.createDataFrame(v, "tid bigint, score_u bigint, kwmask bigint"), catalog, rows_per_block=rows_per_block) for r, v in scores.items()}
    return Context(spark, catalog, query, sets, generate_networks(catalog, sets, query.m, query.most))


def trace_of_example(spark: SparkSession) -> list[tuple[int, str, int]]:
    """The worked schedule, OR, three answers, trees of two: after the initial
    round and after each step, which network was to go on and how many
    parameterized queries had been issued. C1: complaint, C2: product, C3: both."""
    ctx = shop(spark, KeywordQuery(("one", "two"), 3, "or", 2))
    names = {"complaint*": "C1", "product*": "C2"}
    h = SearchHandle(ctx, tie_mode="inclusive", wave=1, initial="all")
    out = [(1, "C2", 0)]
    h.step(3)
    out = [(1, "C2", h.counters["parameterized_queries"])]
    step = 1
    while h.ready() < 3:
        before = h._pick(3)[0].net.canon
        h.step(3)
        step += 1
        out.append((step, names.get(before, "C3"), h.counters["parameterized_queries"]))
    return out
