"""Every registered query with its SQL, one entry each."""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import ansi
from . import workloads as W
from .catalog import ANSI, COMPLAINTS, PRESETS, TPCH, BIBLIO, Catalog
from .functions.combine import UNIT, InverseSize, shown
from .functions.text import ENDINGS, analyze, tokenize
from .operators import prior, search
from .operators.joins import Options, join_network, ordered, results, tid_text
from .operators.search import Context, ranked
from .operators.tuple_sets import scored, search_column
from .plans import estimate as E
from .plans.networks import Network, count_networks, generate_networks, generate_networks_by_subset
from .query import KeywordQuery
from .sources import files
from .sources import index as ix

_QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
_SQL: dict[str, str] = {}


def queries():
    return dict(_QUERIES)


def oracle_sql():
    return dict(_SQL)


def add(name: str, sql: str | None = None):
    def put(fn):
        _QUERIES[name] = fn
        if sql is not None:
            _SQL[name] = sql
        return fn
    return put


def T(spark: SparkSession, d: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{d}/{name}.parquet")


def values(rows, names: str) -> str:
    def lit(x):
        return f"'{x}'" if isinstance(x, str) else repr(x)
    return f"SELECT * FROM (VALUES {', '.join('(' + ', '.join(map(lit, r)) + ')' for r in rows)}) AS v({names})"


TOK = lambda c: ansi.TOKENS.format(c)
QOR, QAND = W.q_or(), W.q_and()
RELS = W.RELS
NETS = generate_networks(TPCH, RELS, 2, 4)
MIX = next(n for n in NETS if n.size == 4)


# ------------------------------------------------------------------ index, sets
def _postings_sql(table: str, key: str, attrs, rel: str) -> str:
    part = " UNION ALL ".join(f"SELECT CAST({key} AS BIGINT) AS tid, '{a}' AS attr, CAST(length({a}) AS INTEGER) AS dl, unnest({TOK(a)}) AS term FROM {table}" for a in attrs)
    return f"SELECT '{rel}' AS rel, attr, tid, term, CAST(count(*) AS INTEGER) AS tf, dl FROM ({part}) x GROUP BY attr, tid, dl, term"


def _bound(spark, d, name="tpch") -> Catalog:
    return PRESETS[name].bind(spark, d)


PARTS = ("p_name", "p_brand", "p_type")


@add("idx_postings_part", _postings_sql("part", "p_partkey", PARTS, "part"))
def _(s, d):
    return ix.postings(_bound(s, d).frame("part"), "part", PARTS)


@add("idx_term_stats", "SELECT rel, attr, term, count(*) AS df FROM (" + " UNION ALL ".join((_postings_sql("part", "p_partkey", PARTS, "part"), _postings_sql("customer", "c_custkey", ("c_mktsegment",), "customer"), _postings_sql("documents", "doc_id", ("text",), "documents"))) + ") z GROUP BY ALL")
def _(s, d):
    c = _bound(s, d)
    docs = _bound(s, d, "docs")
    return ix.term_stats(ix.postings(c.frame("part"), "part", PARTS).unionByName(ix.postings(c.frame("customer"), "customer", ("c_mktsegment",))).unionByName(ix.postings(docs.frame("documents"), "documents", ("text",))))


@add("idx_attr_stats", " UNION ALL ".join(f"SELECT '{t}' AS rel, '{a}' AS attr, count(*) AS n, avg(length({a})) AS avdl FROM {t}" for t, a in (("part", "p_name"), ("part", "p_brand"), ("part", "p_type"), ("customer", "c_mktsegment"), ("documents", "text"))))
def _(s, d):
    c = _bound(s, d)
    rows = ix.attr_stats(c.frame("part"), "part", PARTS).unionByName(ix.attr_stats(c.frame("customer"), "customer", ("c_mktsegment",))).unionByName(ix.attr_stats(T(s, d, "documents"), "documents", ("text",)))
    return rows.select("rel", "attr", "n", (F.col("chars") / F.col("cells")).alias("avdl"))


@add("idx_tuple_level", f"SELECT CAST(p_partkey AS BIGINT) AS tid, term, CAST(count(*) AS INTEGER) AS tf, dl FROM (SELECT p_partkey, CAST(length(v) AS INTEGER) AS dl, unnest({TOK('v')}) AS term FROM (SELECT p_partkey, concat_ws(' ', p_name, p_brand, p_type) AS v FROM part) a) b GROUP BY ALL")
def _(s, d):
    return ix.postings(_bound(s, d).frame("part"), "part", PARTS, "tuple").select("tid", "term", "tf", "dl")


def _set_sql(catalog: Catalog, rel: str, q: KeywordQuery) -> str:
    return "WITH " + ", ".join([*ansi.relation_ctes(catalog), *ansi.set_ctes(catalog, (rel,), q)]) + f" SELECT tid, score_u, kwmask FROM s_{rel}"


@add("ts_part_or", _set_sql(TPCH, "part", QOR))
def _(s, d):
    return scored(_bound(s, d), "part", QOR)


QDOC = KeywordQuery(("thble", "erble"))


@add("ts_docs_eq1", _set_sql(PRESETS["docs"], "documents", QDOC))
def _(s, d):
    return scored(_bound(s, d, "docs"), "documents", QDOC)


@add("ts_part_indexed", _set_sql(TPCH, "part", QOR))
def _(s, d):
    return ix.build_index(_bound(s, d), files.scratch(s), ("part", "customer")).scored("part", QOR)


STOP = ("the", "of", "and", "is", "in", "to", "a", "that")


@add("ts_stopwords", f"SELECT term, count(*) AS df FROM (SELECT DISTINCT doc_id, unnest({TOK('text')}) AS term FROM documents) x WHERE term NOT IN {STOP} GROUP BY term")
def _(s, d):
    return T(s, d, "documents").select("doc_id", F.explode(F.array_distinct(analyze("text", STOP))).alias("term")).groupBy("term").agg(F.count("*").alias("df"))


_STEM = f"CASE WHEN length(term) >= 5 THEN regexp_replace(term, '{ENDINGS}', '') ELSE term END"


@add("ts_stem_light", f"SELECT term, count(*) AS df FROM (SELECT DISTINCT doc_id, {_STEM} AS term FROM (SELECT doc_id, unnest({TOK('text')}) AS term FROM documents) x) y GROUP BY term")
def _(s, d):
    return T(s, d, "documents").select("doc_id", F.explode(F.array_distinct(analyze("text", None, "light"))).alias("term")).groupBy("term").agg(F.count("*").alias("df"))


@add("col_search_docs_topk", "WITH " + ", ".join([*ansi.relation_ctes(PRESETS["docs"]), *ansi.set_ctes(PRESETS["docs"], ("documents",), QDOC)]) + " SELECT tid, score_u / CAST(1000000 AS DOUBLE) AS score, kwmask FROM s_documents ORDER BY score_u DESC, tid LIMIT 10")
def _(s, d):
    return search_column(T(s, d, "documents"), "doc_id", "text", QDOC.terms, 10)


STRIP = "<[^>]*>"
_PAGES = Catalog("pages", {"pages": __import__("kwtrees.catalog", fromlist=["Relation"]).Relation("pages", lambda x: f"SELECT CAST(page_id AS BIGINT) AS tid, regexp_replace(html, '{STRIP}', ' '{', ' + chr(39) + 'g' + chr(39) if x.name == 'ansi' else ''}) AS body FROM {x.table('pages')}", ("body",), (), ("pages",))}, ())
QPAGE = KeywordQuery(("the", "que"))


@add("col_search_pages", "WITH " + ", ".join([*ansi.relation_ctes(_PAGES), *ansi.set_ctes(_PAGES, ("pages",), QPAGE)]) + " SELECT tid, score_u / CAST(1000000 AS DOUBLE) AS score, kwmask FROM s_pages ORDER BY score_u DESC, tid LIMIT 10")
def _(s, d):
    return search_column(_PAGES.bind(s, d).frame("pages").withColumnRenamed("tid", "page"), "page", "body", QPAGE.terms, 10)


def _rank_sql(rounds: int) -> str:
    refs = BIBLIO.relations["part_refs"].sql(ANSI)
    out = f"WITH e AS (SELECT part_from AS src, part_to AS dst FROM ({refs}) r), deg AS (SELECT src, count(*) AS deg FROM e GROUP BY src), nodes AS (SELECT DISTINCT node FROM (SELECT src AS node FROM e UNION ALL SELECT dst FROM e) x), r0 AS (SELECT node, CAST(1 AS DOUBLE) AS weight FROM nodes)"
    for i in range(rounds):
        out += f", g{i} AS (SELECT dst, sum(CAST(round(weight / deg, 12) AS DECIMAL(38,12))) AS got FROM e JOIN deg USING (src) JOIN r{i} ON node = src GROUP BY dst), r{i + 1} AS (SELECT node, CAST(0.15000000000000002 AS DOUBLE) + CAST(0.85 AS DOUBLE) * coalesce(CAST(got AS DOUBLE), 0) AS weight FROM nodes LEFT JOIN g{i} ON node = dst)"
    return out + f" SELECT node AS part, round(weight, 6) AS weight FROM r{rounds}"


def _edges(s, d) -> DataFrame:
    return _bound(s, d, "biblio").frame("part_refs").select(F.col("part_from").alias("src"), F.col("part_to").alias("dst"))


@add("link_rank_parts", _rank_sql(5))
def _(s, d):
    return prior.link_rank(_edges(s, d)).select(F.col("node").alias("part"), F.round("weight", 6).alias("weight"))


# ----------------------------------------------------------------------- scores
def _ctx(s, d, q: KeywordQuery = QOR, preset="tpch", rels=RELS, **o) -> Context:
    return W.context(s, d, preset, q, rels, **o)


def _mix(s, d, q=QOR, **o) -> tuple[Context, Network]:
    c = _ctx(s, d, q, **o)
    return c, next(n for n in c.nets if n.canon == MIX.canon)


_SHOWN = f"CAST(key // {UNIT} AS DOUBLE) / CAST(1000000 AS DOUBLE) AS score"


def _trees(q: KeywordQuery, nets=(MIX,), **o) -> str:
    return ansi.trees_sql(TPCH, list(nets), RELS, q, f"SELECT {_SHOWN}, size, cn, tids FROM trees", **o)


@add("score_eq2", _trees(QOR))
def _(s, d):
    c, n = _mix(s, d)
    return c.trees(n).select(shown("key").alias("score"), "size", "cn", "tids")


@add("score_inverse_size", _trees(QAND, key=str(1_000_000 * (UNIT // 4))))
def _(s, d):
    c, n = _mix(s, d, QAND)
    return results(n, join_network(c.catalog, n, c.sets, QAND), InverseSize()).select(shown("key").alias("score"), "size", "cn", "tids")


@add("score_and_filter", _trees(QAND))
def _(s, d):
    c, n = _mix(s, d, QAND)
    return c.trees(n).select(shown("key").alias("score"), "size", "cn", "tids")


QFULL = KeywordQuery(("red", "high"), 10, "or", 4)
_FULL_RELS = ("part", "orders")
_FULL = next(n for n in generate_networks(TPCH, _FULL_RELS, 2, 3) if n.size == 3 and {r for r, _ in n.nodes} == {"part", "lineitem", "orders"})
_HALF = Network(tuple((r, "" if r == "orders" else m) for r, m in _FULL.nodes), _FULL.links)


@add("score_full_scope", ansi.trees_sql(TPCH, [_HALF], _FULL_RELS, QFULL, f"SELECT {_SHOWN}, size, cn, tids FROM trees", full_scope=("orders",)))
def _(s, d):
    c = _ctx(s, d, QFULL, rels=_FULL_RELS, options=Options(score_scope="full"))
    return c.trees(_HALF).select(shown("key").alias("score"), "size", "cn", "tids")


def _graph_sql(op: str) -> str:
    names = [r for r, _ in MIX.nodes]
    node = " + ".join("coalesce(w.weight, CAST(1 AS DOUBLE))" if r == "part" else "CAST(1 AS DOUBLE)" for r in names)
    at = {r: i for i, r in enumerate(names)}
    joined = ansi.network_sql(TPCH, MIX, QAND)
    source = joined[joined.index(" FROM ") + 6 :]
    tids = " || ".join(f"'{r}:' || CAST(n{i}.tid AS VARCHAR) || '|'" for i, r in enumerate(names))
    edges = []
    degrees = []
    for k, x in enumerate(MIX.links):
        fk = TPCH.edge(x.edge)
        degrees.append(f"d{k} AS (SELECT {fk.fk_cols[0]} AS k, count(*) AS c FROM r_{fk.fk_rel} GROUP BY 1)")
        edges.append(f"log2(CAST(1 AS DOUBLE) + (SELECT c FROM d{k} WHERE k = n{x.a}.{fk.pk_cols[0]}))")
    value = {"add": "CAST(1 AS DOUBLE) + ({n}) / 4.0 + CAST(1 AS DOUBLE) / (CAST(1 AS DOUBLE) + ({e}))", "mul": "CAST(1 AS DOUBLE) * (({n}) / 4.0) * (CAST(1 AS DOUBLE) / (CAST(1 AS DOUBLE) + ({e})))"}[op].format(n=node, e=" + ".join(edges))
    source, where = source.split(" WHERE ", 1)
    ranks = _rank_sql(3)
    head = ranks[: ranks.rindex(" SELECT ")]
    return head + ", " + ", ".join([*ansi.relation_ctes(TPCH), *ansi.set_ctes(TPCH, RELS, QAND), *degrees]) + f" SELECT '{MIX.canon}' AS cn, {tids} AS tids, round({value}, 6) AS score FROM {source} LEFT JOIN r3 w ON w.node = n{at['part']}.tid WHERE {where}"


def _graph(op: str):
    def run(s, d):
        c, n = _mix(s, d, QAND)
        return prior.graph_trees(c.catalog, n, c.sets, QAND, prior.GraphProximity(op), {"part": prior.link_rank(_edges(s, d), 3)}).withColumn("score", F.round("score", 6))
    return run


def _last_join(sql: str) -> str:
    """The weight's join goes with the last comma source; name it explicitly."""
    head, tail = sql.rsplit(" LEFT JOIN r3 w ON ", 1)
    on, where = tail.split(" WHERE ", 1)
    at = head.rindex(" FROM ")
    return f"{head[:at]} FROM {' CROSS JOIN '.join(head[at + 6 :].split(', '))} LEFT JOIN r3 w ON {on} WHERE {where}"


for _op in ("add", "mul"):
    add(f"score_graph_{_op}", _last_join(_graph_sql(_op)))(_graph(_op))


# --------------------------------------------------------------------- networks
# Networks of at most 3, 4, 5 and 6 sets by the relations that hold a word and the most
# scored sets, by the growing rules.
_COUNTS = {
    ("part", 2): (1, 1, 3, 3), ("customer", 2): (2, 2, 3, 4), ("supplier", 2): (2, 2, 5, 6), ("nation", 2): (2, 2, 2, 3),
    ("part,customer", 2): (3, 4, 8, 11), ("part,supplier", 2): (4, 4, 11, 13), ("customer,supplier", 2): (5, 6, 11, 16), ("customer,nation", 2): (5, 6, 8, 10), ("part,customer,supplier", 2): (7, 9, 19, 27),
    ("part", 3): (1, 1, 3, 3), ("customer", 3): (2, 3, 4, 6), ("supplier", 3): (2, 3, 6, 8),
    ("part,customer", 3): (3, 5, 9, 16), ("part,supplier", 3): (4, 5, 15, 21), ("customer,supplier", 3): (5, 10, 15, 31), ("part,customer,supplier", 3): (7, 13, 28, 58),
}
_SWEPT = [("part", 2), ("part,customer", 2), ("part,customer", 3), ("part,supplier", 2), ("customer,nation", 2), ("part,customer,supplier", 2), ("part,customer,supplier", 3)]
QSWEPT = KeywordQuery(("red", "building", "000000003", "nation"))
_SWEPT_RELS = ("part", "customer", "supplier", "nation")


def _found(catalog: Catalog, rels, q: KeywordQuery) -> dict[str, dict[int, int]]:
    """Of the relations that hold a word, the tuples by keyword mask."""
    sets = {r: scored(catalog, r, q) for r in rels}
    return {r: {x.kwmask: x["count"] for x in rows.groupBy("kwmask").count().collect()} for r, rows in sets.items() if rows is not None}


def _found_sql(catalog: Catalog, rels, q: KeywordQuery, more=()) -> str:
    sizes = " UNION ALL ".join(f"SELECT '{r}' AS rel, {i} AS place, count(*) AS n FROM s_{r}" for i, r in enumerate(rels))
    return "WITH " + ", ".join([*ansi.relation_ctes(catalog), *ansi.set_ctes(catalog, rels, q), f"sizes AS ({sizes})", *more]) + " "


def _found_list(catalog: Catalog, rels, q: KeywordQuery):
    """Networks of the relations that hold a word, with the combinations of their tuples."""
    def run(s, d):
        found = {r: sum(x.values()) for r, x in _found(catalog.bind(s, d), rels, q).items()}
        return s.createDataFrame([(n.canon, n.size, math.prod(found[n.nodes[i][0]] for i in n.scored)) for n in generate_networks(catalog, found, q.m, q.most)], "cn string, size int, combinations bigint")
    return run


def _found_list_sql(catalog: Catalog, rels, q: KeywordQuery, nets) -> str:
    size = lambda r: f"(SELECT n FROM sizes WHERE rel = '{r}')"
    rows = " UNION ALL ".join(f"SELECT '{cn}' AS cn, {n} AS size, {' * '.join(size(r) for r in rels for _ in range(cn.count(r + '*')))} AS combinations" for cn, n in nets)
    return _found_sql(catalog, rels, q) + f"SELECT * FROM ({rows}) x WHERE combinations > 0"


# Derived by hand from the growing rules.
_NOTES_NETS = [("notes*", 1), ("part*", 1), ("notes*(>nppart*)", 2), ("customer(<ncnotes*,<ncnotes*)", 3), ("notes*(>nppart(<npnotes*))", 3)]
add("cn_list_complaints", _found_list_sql(COMPLAINTS, ("notes", "part"), W.q_notes(), _NOTES_NETS))(_found_list(COMPLAINTS, ("notes", "part"), W.q_notes()))
_TPCH_NETS = [("part*", 1), ("customer*", 1), ("customer*(>cnnation(<cncustomer*))", 3), ("customer*(<ocorders(<lolineitem(>lppart*)))", 4)]
add("cn_list_tpch", _found_list_sql(TPCH, RELS, QOR, _TPCH_NETS))(_found_list(TPCH, RELS, QOR))


@add("cn_counts_by_m", _found_sql(TPCH, _SWEPT_RELS, QSWEPT, (
    f"swept AS ({values([(r, m, most) for r, m in _SWEPT for most in (3, 4, 5, 6)], 'rels, m, most')})",
    f"counts AS ({values([(r, m, most, n) for (r, m), ns in _COUNTS.items() for most, n in zip((3, 4, 5, 6), ns)], 'found, m, most, networks')})",
    "found AS (SELECT rels, string_agg(rel, ',' ORDER BY place) FILTER (WHERE n > 0) AS found, CAST(sum(n) AS BIGINT) AS tuples FROM (SELECT DISTINCT rels FROM swept) r JOIN sizes ON list_contains(string_split(rels, ','), rel) GROUP BY rels)",
)) + "SELECT rels, x.m, x.most, coalesce(networks, 0) AS networks, tuples FROM swept x JOIN found USING (rels) LEFT JOIN counts c ON c.found = found.found AND c.m = x.m AND c.most = x.most")
def _(s, d):
    """Networks over those of some relations that hold a word of the query, and how
    many tuples do, by the most scored sets and the most sets."""
    found = _found(_bound(s, d), _SWEPT_RELS, QSWEPT)
    out = []
    for r, m in _SWEPT:
        rels = [x for x in r.split(",") if x in found]
        out += [(r, m, most, count_networks(TPCH, rels, m, most), sum(sum(found[x].values()) for x in rels)) for most in (3, 4, 5, 6)]
    return s.createDataFrame(out, "rels string, m int, most int, networks int, tuples bigint")


# Words that several relations hold: numbers of brands, nations and priorities.
QSUBSETS = KeywordQuery(("3", "medium", "2", "red"))
_SUBSET_RELS = ("part", "orders", "nation")
_SUBSET_CASES = ((2, 3), (2, 4), (3, 3), (3, 4), (4, 3))


def _subset_counts_sql() -> str:
    """All networks that any subsets could give, by the sets they need; those count
    whose sets are there."""
    need = Counter()
    for m, most in _SUBSET_CASES:
        every = [(r, x) for r in _SUBSET_RELS for x in range(1, 1 << m)]
        for kind, nets in (("single", generate_networks(TPCH, _SUBSET_RELS, m, most)), ("by_subset", generate_networks_by_subset(TPCH, every, m, most))):
            need.update((m, most, kind, ",".join(sorted({"".join(n.nodes[i]) for i in n.scored}))) for n in nets)
    masks = " UNION ALL ".join(f"SELECT '{r}' AS rel, kwmask FROM s_{r}" for r in _SUBSET_RELS)
    sets = "SELECT DISTINCT m, rel || '*' AS name FROM masks WHERE kwmask > 0 UNION SELECT m, rel || '*' || CAST(kwmask AS VARCHAR) FROM masks WHERE kwmask > 0"
    return _found_sql(TPCH, _SUBSET_RELS, QSUBSETS, (
        f"masks AS (SELECT m, rel, kwmask & ((1 << m) - 1) AS kwmask FROM (SELECT DISTINCT rel, kwmask FROM ({masks}) y) x, (VALUES (2), (3), (4)) v(m))",
        f"there AS (SELECT m, list(name) AS names FROM ({sets}) z GROUP BY m)",
        f"need AS ({values([(*key, n) for key, n in need.items()], 'm, most, kind, sets, n')})",
        f"cases AS ({values(_SUBSET_CASES, 'm, most')})",
    )) + "SELECT c.m, c.most, CAST(coalesce(sum(n) FILTER (WHERE kind = 'single'), 0) AS INTEGER) AS single, CAST(coalesce(sum(n) FILTER (WHERE kind = 'by_subset'), 0) AS INTEGER) AS by_subset FROM cases c LEFT JOIN there t ON t.m = c.m LEFT JOIN need x ON x.m = c.m AND x.most = c.most AND list_has_all(t.names, string_split(x.sets, ',')) GROUP BY c.m, c.most"


@add("cn_subset_counts", _subset_counts_sql())
def _(s, d):
    """Networks of the query's first m words: over the relations that hold one, and
    over the subsets of the words that their tuples hold."""
    found = _found(_bound(s, d), _SUBSET_RELS, QSUBSETS)
    out = []
    for m, most in _SUBSET_CASES:
        sets = sorted({(r, mask & ((1 << m) - 1)) for r, masks in found.items() for mask in masks if mask & ((1 << m) - 1)})
        out.append((m, most, count_networks(TPCH, sorted({r for r, _ in sets}), m, most), len(generate_networks_by_subset(TPCH, sets, m, most))))
    return s.createDataFrame(out, "m int, most int, single int, by_subset int")


# -------------------------------------------------------------------- execution
for _sem, _q in (("or", QOR), ("and", QAND)):
    for _name, _strategy in search.STRATEGIES.items():
        add(f"topk_{_name}_{_sem}", ansi.topk_sql(TPCH, NETS, RELS, _q))(lambda s, d, f=_strategy, q=_q: f(_ctx(s, d, q)).rows)


@add("topk_next_page", ansi.topk_sql(TPCH, NETS, RELS, QOR, 10))
def _(s, d):
    c = _ctx(s, d, first_block=16)
    h = search.SearchHandle(c, keep_deltas=True)
    h.next(10)
    return h.next(10)


@add("topk_adaptive_per_cn", ansi.topk_sql(TPCH, NETS, RELS, QOR))
def _(s, d):
    return search.adaptive_per_network_topk(_ctx(s, d)).rows


@add("topk_leaf_prune", ansi.topk_sql(PRESETS["events"], generate_networks(PRESETS["events"], ("customer", "events"), 2, 2), ("customer", "events"), KeywordQuery(("purchase", "building"), 10, "or", 2)))
def _(s, d):
    q = KeywordQuery(("purchase", "building"), 10, "or", 2)
    return search.exhaustive_topk(_ctx(s, d, q, "events", None, options=Options(leaf_prune=10))).rows


@add("topk_semi_reduced", ansi.topk_sql(TPCH, NETS, RELS, QOR))
def _(s, d):
    return search.exhaustive_topk(_ctx(s, d, options=Options(reduce=True))).rows


def _prior_sql() -> str:
    nets = generate_networks_by_subset(TPCH, [("part", 1), ("customer", 2)], 2, 4)
    union = " UNION ALL ".join(ansi.network_sql(TPCH, n, QAND, key=str(1_000_000 * (UNIT // n.size))) for n in nets)
    body = f"SELECT * FROM ({ansi.RANKED.format(unit=UNIT, source='SELECT * FROM trees')}) w WHERE rank <= 1000"
    return "WITH " + ", ".join([*ansi.relation_ctes(TPCH), *ansi.set_ctes(TPCH, RELS, QAND), f"trees AS ({union})"]) + " " + body


@add("topk_prior_system", _prior_sql())
def _(s, d):
    return prior.prior_exhaustive(_ctx(s, d, QAND), 1000).rows


def _preset_topk(name: str, preset: str, q: KeywordQuery, rels, strategy="adaptive"):
    nets = generate_networks(PRESETS[preset], rels, q.m, q.most)
    add(name, ansi.topk_sql(PRESETS[preset], nets, rels, q))(lambda s, d: search.STRATEGIES[strategy](_ctx(s, d, q, preset, rels)).rows)


_preset_topk("topk_biblio_and_m5", "biblio", W.q_suppliers(), ("supplier",))
_preset_topk("topk_biblio_skip_m5", "biblio", W.q_suppliers(), ("supplier",), "skip")
_preset_topk("topk_notes_or", "complaints", W.q_notes(), ("notes", "part"))
_preset_topk("topk_notes_and", "complaints", W.q_notes("and"), ("notes", "part"))
_preset_topk("topk_conv_self", "conv", KeywordQuery(("thble", "ionnt"), 10, "or", 3), ("turns",), "global")
_preset_topk("topk_events_customer", "events", KeywordQuery(("purchase", "building"), 10, "and", 2), ("customer", "events"))
_preset_topk("topk_doc_labels", "docs", KeywordQuery(("thble", "good"), 10, "and", 2), ("documents", "labels"))
_preset_topk("topk_three_words", "tpch", KeywordQuery(("red", "building", "promo"), 10, "or", 3), RELS, "global")


@add("topk_trace_ex4", values([(1, "C2", 3), (2, "C3", 4)], "step, head, queries"))
def _(s, d):
    from .examples import trace_of_example

    return s.createDataFrame(trace_of_example(s), "step int, head string, queries int")


# ------------------------------------------------------------------- estimation
def _rows(s, d, q, mode):
    c = _ctx(s, d, q)
    n = E.relation_rows(c.catalog)
    return s.createDataFrame([(x.canon, round(float(E.estimate(c.catalog, x, c.sets, q, n, mode)), 3)) for x in c.nets], "cn string, estimate double")


def _est_sql(factor) -> str:
    parts = []
    for n in NETS:
        num = " * ".join([f"CAST((SELECT count(*) FROM {'s' if m else 'r'}_{r}) AS DOUBLE)" for r, m in n.nodes])
        den = " * ".join(["CAST(1 AS DOUBLE)", *(f"(SELECT count(*) FROM r_{n.nodes[x.a][0]})" for x in n.links), str(1 + len(n.automorphisms))])
        parts.append(f"SELECT '{n.canon}' AS cn, round({num} / ({den}) * ({factor(n)}), 3) AS estimate")
    return "WITH " + ", ".join([*ansi.relation_ctes(TPCH), *ansi.set_ctes(TPCH, RELS, QOR)]) + " " + " UNION ALL ".join(parts)


def _share(r: str, cond: str) -> str:
    return f"(SELECT CAST(sum(CASE WHEN {cond} THEN 1 ELSE 0 END) AS DOUBLE) / count(*) FROM s_{r})"


def _disjoint(n: Network) -> str:
    rels = [n.nodes[i][0] for i in n.scored]
    if len(rels) < 2:
        return "0"
    a, b = rels
    return f"{_share(a, 'kwmask & 1 > 0')} * {_share(b, 'kwmask & 2 > 0')} + {_share(a, 'kwmask & 2 > 0')} * {_share(b, 'kwmask & 1 > 0')}"


def _by_mask(n: Network) -> str:
    rels = [n.nodes[i][0] for i in n.scored]
    if len(rels) < 2:
        return _share(rels[0], "kwmask = 3")
    a, b = rels
    return " + ".join(f"{_share(a, f'kwmask = {x}')} * {_share(b, f'kwmask = {y}')}" for x in (1, 2, 3) for y in (1, 2, 3) if x | y == 3)


add("est_or", _est_sql(lambda n: "1"))(lambda s, d: _rows(s, d, QOR, "mask"))
add("est_and_disjoint", _est_sql(_disjoint))(lambda s, d: _rows(s, d, QAND, "disjoint"))
add("est_and_mask", _est_sql(_by_mask))(lambda s, d: _rows(s, d, QAND, "mask"))


@add("est_exact_counts", ansi.trees_sql(TPCH, NETS, RELS, QOR, "SELECT cn, CAST(count(*) AS BIGINT) AS trees FROM trees GROUP BY cn"))
def _(s, d):
    c = _ctx(s, d)
    out = None
    for n in c.nets:
        part = E.count_exact(c.catalog, n, c.sets, QOR)
        out = part if out is None else out.unionByName(part)
    return out.select("cn", F.col("trees").cast("bigint").alias("trees"))


def _quality_sql() -> str:
    est = _est_sql(lambda n: "1")
    cut = est.index(" SELECT '")
    trees = " UNION ALL ".join(ansi.network_sql(TPCH, n, QOR) for n in NETS)
    return f"{est[:cut]}, est AS ({est[cut:]}), trees AS ({trees}), act AS (SELECT cn, CAST(count(*) AS DOUBLE) AS act FROM trees GROUP BY cn) SELECT cn, estimate AS est, act, round(estimate / act, 4) AS ratio, round(greatest(estimate / act, act / estimate), 4) AS qerror FROM est JOIN act USING (cn)"


@add("est_quality", _quality_sql())
def _(s, d):
    return W.estimator_report(_ctx(s, d))


@add("est_sampled")  # depends on the engine's hash: rows only
def _(s, d):
    c = _ctx(s, d)
    return s.createDataFrame([(n.canon, E.estimate_sampled(c.catalog, n, c.sets, QOR)) for n in c.nets], "cn string, estimate double")


# --------------------------------------------------------------------- measures
@add("meas_cn_pruned", values([(4, 4)], "networks, remaining"))
def _(s, d):
    c = _ctx(s, d)
    return s.createDataFrame([(len(c.nets), len(E.prune_empty(c.catalog, c.nets, c.sets)))], "networks int, remaining int")


@add("meas_param_queries")  # counters of a run: rows only
def _(s, d):
    out = []
    for policy in ("promising", "round_robin", "random"):
        r = search.prefix_topk_global(_ctx(s, d, first_block=16), policy, wave=1)
        out.append((policy, r.counters["parameterized_queries"], r.counters["jobs"], r.counters["tuples_read"], r.counters["tuples"], r.counters["cursors"]))
    return s.createDataFrame(out, "policy string, parameterized_queries bigint, jobs int, tuples_read bigint, tuples bigint, cursors int")


@add("meas_adaptive_choice", values([("and", "prefix"), ("or", "prefix")], "semantics, choice"))
def _(s, d):
    """By the constant alone, without the floor of one job's worth of results."""
    return s.createDataFrame([(q.semantics, search.adaptive_topk(_ctx(s, d, q), job_rows=0).counters["choice"]) for q in (QAND, QOR)], "semantics string, choice string")


@add("meas_adaptive_choice_jobs", ansi.trees_sql(TPCH, NETS, RELS, QOR, f"SELECT 'or' AS semantics, CASE WHEN count(*) > {search.JOB_ROWS} THEN 'prefix' ELSE 'skip' END AS choice FROM trees"))
def _(s, d):
    """With the floor, against the exact number of results."""
    return s.createDataFrame([("or", search.adaptive_topk(_ctx(s, d)).counters["choice"])], "semantics string, choice string")


def _rejected_sql() -> str:
    every, whole = (" UNION ALL ".join(ansi.network_sql(TPCH, n, q) for n in NETS) for q in (QOR, QAND))
    return "WITH " + ", ".join([*ansi.relation_ctes(TPCH), *ansi.set_ctes(TPCH, RELS, QOR), f"o AS ({every})", f"a AS ({whole})"]) + " SELECT cn, joined, coalesce(kept, 0) AS kept, joined - coalesce(kept, 0) AS rejected FROM (SELECT cn, count(*) AS joined FROM o GROUP BY cn) x LEFT JOIN (SELECT cn, count(*) AS kept FROM a GROUP BY cn) y USING (cn)"


@add("meas_and_rejected", _rejected_sql())
def _(s, d):
    """Trees that the test for all words rejects, by network."""
    c = _ctx(s, d)
    out = None
    for n in c.nets:
        part = join_network(c.catalog, n, c.sets, QOR).agg(F.count("*").alias("joined"), F.count_if(F.col("mask") == QOR.full).alias("kept")).select(F.lit(n.canon).alias("cn"), "joined", "kept", (F.col("joined") - F.col("kept")).alias("rejected"))
        out = part if out is None else out.unionByName(part)
    return out.where("joined > 0")


@add("prior_all_results", "WITH " + ", ".join([*ansi.relation_ctes(TPCH), *ansi.set_ctes(TPCH, RELS, QAND)]) + " SELECT CAST(key // {u} AS DOUBLE) / CAST(1000000 AS DOUBLE) AS score, size, cn, tids FROM ({t}) z".format(u=UNIT, t=" UNION ALL ".join(ansi.network_sql(TPCH, n, QAND, key=str(1_000_000 * (UNIT // n.size))) for n in generate_networks_by_subset(TPCH, [("part", 1), ("customer", 2)], 2, 4))))
def _(s, d):
    """The earlier system's answers, all of them."""
    return prior.prior_results(_ctx(s, d, QAND))[0].select(shown("key").alias("score"), "size", "cn", "tids")


# Queries whose answers span several networks and scores: document words on the
# complaints schema, and three words on a cycle of keys, where the same tuples can be
# joined in two ways.
QNOTES = {sem: KeywordQuery(("thble", "ring"), 10, sem, 3) for sem in ("or", "and")}
QCYCLE = {sem: KeywordQuery(("000000003", "building", "high"), 25, sem, 4) for sem in ("or", "and")}
_CYCLE_RELS = ("supplier", "customer", "orders")
_CYCLE_NETS = generate_networks(TPCH, _CYCLE_RELS, 3, 4)
for _name, _strategy in search.STRATEGIES.items():
    for _sem in ("or", "and"):
        add(f"topk_notes_{_name}_{_sem}", ansi.topk_sql(COMPLAINTS, generate_networks(COMPLAINTS, ("notes", "part"), 2, 3), ("notes", "part"), QNOTES[_sem]))(lambda s, d, f=_strategy, q=QNOTES[_sem]: f(_ctx(s, d, q, "complaints", ("notes", "part"))).rows)
    if "single" not in _name:  # each network to its own end: every long one is walked in full
        add(f"topk_cycle_{_name}", ansi.topk_sql(TPCH, _CYCLE_NETS, _CYCLE_RELS, QCYCLE["and"]))(lambda s, d, f=_strategy: f(_ctx(s, d, QCYCLE["and"], "tpch", _CYCLE_RELS)).rows)


def _overlap_sql() -> str:
    one, two = (" UNION ALL ".join(ansi.network_sql(TPCH, n, QAND, key=k and str(1_000_000 * (UNIT // n.size))) for n in NETS) for k in (None, "inverse"))
    top = lambda t: f"(SELECT tids FROM {t} ORDER BY key DESC, size, cn, tids LIMIT 10)"
    return "WITH " + ", ".join([*ansi.relation_ctes(TPCH), *ansi.set_ctes(TPCH, RELS, QAND), f"a AS ({one})", f"b AS ({two})"]) + f" SELECT 10 AS k, count(*) AS shared, round(count(*) / 10.0, 6) AS overlap FROM (SELECT * FROM {top('a')} x INTERSECT SELECT * FROM {top('b')} y) z"


@add("meas_rank_overlap", _overlap_sql())
def _(s, d):
    return W.rank_overlap(_ctx(s, d, QAND), InverseSize(), 10)


from . import surface_ops  # noqa: E402,F401  registers the operators around the methods
