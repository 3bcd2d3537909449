"""The operators around the methods: scans, filters, joins, aggregates, windows,
sets, functions, streams and user functions, each with its SQL."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from . import ansi
from . import streaming as st
from .catalog import BIBLIO, PRESETS, TPCH
from .catalog import ANSI
from .functions.combine import UNIT
from .functions.text import stem_vocabulary, stem_word, tokenize
from .operators.joins import Options, join_network, ordered
from .operators.search import exhaustive_topk
from .operators.tuple_sets import scored
from .sources import files
from .sources import index as ix
from .surface import MIX, NETS, PARTS, QAND, QOR, RELS, TOK, T, _bound, _ctx, _mix, add

# ------------------------------------------------------------- sources and sinks
_PART = "SELECT p_partkey, p_name, p_brand, p_type, p_size, p_retailprice FROM part"
_COLS = ("p_partkey", "p_name", "p_brand", "p_type", "p_size", "p_retailprice")
add("scan_parquet", _PART)(lambda s, d: T(s, d, "part").select(*_COLS))
for _kind in ("csv", "json", "orc"):
    add(f"scan_{_kind}_roundtrip", _PART)(lambda s, d, k=_kind: files.roundtrip(T(s, d, "part").select(*_COLS), k))


@add("scan_index_roundtrip", "SELECT 'part' AS rel, attr, tid, term, CAST(count(*) AS INTEGER) AS tf, dl FROM (PARTS) x WHERE term IN ('red', 'promo') GROUP BY attr, tid, dl, term".replace("PARTS", " UNION ALL ".join(f"SELECT CAST(p_partkey AS BIGINT) AS tid, '{a}' AS attr, CAST(length({a}) AS INTEGER) AS dl, unnest({TOK(a)}) AS term FROM part" for a in PARTS)))
def _(s, d):
    return ix.build_index(_bound(s, d), files.scratch(s), ("part",)).lookup(("red", "promo")).select("rel", "attr", "tid", "term", "tf", "dl")


# --------------------------------------------------------------------- filters
@add("filter_keyword_contains", f"SELECT doc_id FROM documents WHERE list_contains({TOK('text')}, 'thble')")
def _(s, d):
    return T(s, d, "documents").where(F.array_contains(tokenize("text"), "thble")).select("doc_id")


@add("filter_structured_plus_keyword", f"SELECT o_orderkey, o_orderpriority FROM orders WHERE o_orderdate >= TIMESTAMP '1997-01-01' AND o_orderdate < TIMESTAMP '1998-01-01' AND list_contains({TOK('o_orderpriority')}, 'high')")
def _(s, d):
    day = F.col("o_orderdate").cast("date")
    return T(s, d, "orders").where((day >= F.lit("1997-01-01").cast("date")) & (day < F.lit("1998-01-01").cast("date")) & F.array_contains(tokenize("o_orderpriority"), "high")).select("o_orderkey", "o_orderpriority")


add("filter_in_list", "SELECT p_partkey, p_brand FROM part WHERE p_brand IN ('Brand#11', 'Brand#23', 'Brand#35')")(lambda s, d: T(s, d, "part").where(F.col("p_brand").isin("Brand#11", "Brand#23", "Brand#35")).select("p_partkey", "p_brand"))
add("filter_null_safe", "SELECT o_orderkey FROM orders WHERE nullif(o_orderstatus, 'P') IS NOT DISTINCT FROM NULL")(lambda s, d: T(s, d, "orders").where(F.nullif("o_orderstatus", F.lit("P")).eqNullSafe(F.lit(None).cast("string"))).select("o_orderkey"))

# ----------------------------------------------------------------------- joins
_SETS = "WITH " + ", ".join([*ansi.relation_ctes(TPCH), *ansi.set_ctes(TPCH, RELS, QOR)]) + " "


@add("join_cn_hash", _SETS + "SELECT x.cn, count(*) AS trees FROM (" + ansi.network_sql(TPCH, MIX, QOR) + ") x GROUP BY x.cn")
def _(s, d):
    c, n = _mix(s, d)
    return join_network(c.catalog, n, c.sets, QOR).agg(F.count("*").alias("trees")).select(F.lit(n.canon).alias("cn"), "trees")


def _scored_lines(s, d, hint):
    part = scored(_bound(s, d), "part", QOR)
    lines = T(s, d, "lineitem").select("l_orderkey", "l_partkey")
    return lines.join(hint(part), F.col("l_partkey") == F.col("tid")).groupBy("l_orderkey").agg(F.count("*").alias("n"), F.sum("score_u").alias("score_u"))


_LINES = _SETS + "SELECT l_orderkey, count(*) AS n, CAST(sum(score_u) AS BIGINT) AS score_u FROM lineitem JOIN s_part ON tid = l_partkey GROUP BY l_orderkey"
add("join_broadcast_ts", _LINES)(lambda s, d: _scored_lines(s, d, F.broadcast))
add("join_sort_merge", _LINES)(lambda s, d: _scored_lines(s, d, lambda x: x.hint("merge")))
add("join_shuffle_hash", _LINES)(lambda s, d: _scored_lines(s, d, lambda x: x.hint("shuffle_hash")))


@add("join_semi_reduce", _SETS + "SELECT DISTINCT l_orderkey FROM lineitem WHERE l_partkey IN (SELECT tid FROM s_part)")
def _(s, d):
    return T(s, d, "lineitem").join(scored(_bound(s, d), "part", QOR), F.col("l_partkey") == F.col("tid"), "left_semi").select("l_orderkey").distinct()


@add("join_anti_complement", _SETS + "SELECT p_partkey FROM part WHERE p_partkey NOT IN (SELECT tid FROM s_part)")
def _(s, d):
    return T(s, d, "part").join(scored(_bound(s, d), "part", QOR), F.col("p_partkey") == F.col("tid"), "left_anti").select("p_partkey")


_PAIR = next(n for n in NETS if n.size == 3)


@add("join_theta_distinct", _SETS + "SELECT count(*) AS pairs FROM (" + ansi.network_sql(TPCH, _PAIR, QOR) + ") x")
def _(s, d):
    c = _ctx(s, d)
    return join_network(c.catalog, next(n for n in c.nets if n.canon == _PAIR.canon), c.sets, QOR).agg(F.count("*").alias("pairs"))


@add("join_left_outer_unmatched", "SELECT c_custkey, count(o_orderkey) AS orders FROM customer LEFT JOIN orders ON o_custkey = c_custkey AND o_orderpriority = '1-URGENT' GROUP BY c_custkey")
def _(s, d):
    o = T(s, d, "orders").where("o_orderpriority = '1-URGENT'").select("o_custkey", "o_orderkey")
    return T(s, d, "customer").select("c_custkey").join(o, F.col("o_custkey") == F.col("c_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("orders"))


@add("join_range_dates", "SELECT l_orderkey, count(*) AS late FROM orders JOIN lineitem ON l_orderkey = o_orderkey AND l_shipdate > o_orderdate + INTERVAL 60 DAY GROUP BY l_orderkey")
def _(s, d):
    # equality on the key, the range as a residual condition
    o, li = T(s, d, "orders").select("o_orderkey", "o_orderdate"), T(s, d, "lineitem").select("l_orderkey", "l_shipdate")
    return o.join(li, (F.col("l_orderkey") == F.col("o_orderkey")) & (F.col("l_shipdate") > F.col("o_orderdate") + F.expr("INTERVAL 60 DAYS"))).groupBy("l_orderkey").agg(F.count("*").alias("late"))


@add("join_asof_event", "SELECT event_id, max(p.ts) AS last_ts FROM events e LEFT JOIN (SELECT user_id AS u, ts FROM events WHERE event_type = 'purchase') p ON u = user_id AND p.ts < e.ts WHERE event_type = 'click' GROUP BY event_id")
def _(s, d):
    # as-of join by one sort per user: the last purchase before each click
    w = Window.partitionBy("user_id").orderBy("ts", "rank").rowsBetween(Window.unboundedPreceding, -1)
    e = T(s, d, "events").where(F.col("event_type").isin("click", "purchase")).withColumn("rank", (F.col("event_type") == "purchase").cast("int"))
    return e.withColumn("last_ts", F.max(F.when(F.col("event_type") == "purchase", F.col("ts"))).over(w)).where("event_type = 'click'").select("event_id", "last_ts")


# ------------------------------------------------------------------ aggregation
_POST = "post AS (SELECT doc_id, source, unnest(" + TOK("text") + ") AS term FROM documents)"


def _post(s, d):
    return T(s, d, "documents").select("doc_id", "source", "lang", F.explode(tokenize("text")).alias("term"))


add("agg_tf", f"WITH {_POST} SELECT doc_id, term, count(*) AS tf FROM post WHERE term IN ('thble', 'erble', 'the') GROUP BY ALL")(lambda s, d: _post(s, d).where(F.col("term").isin("thble", "erble", "the")).groupBy("doc_id", "term").agg(F.count("*").alias("tf")))
add("agg_df_distinct", f"WITH {_POST} SELECT term, count(DISTINCT doc_id) AS df FROM post GROUP BY term HAVING count(DISTINCT doc_id) > 20")(lambda s, d: _post(s, d).groupBy("term").agg(F.count_distinct("doc_id").alias("df")).where("df > 20"))
add("agg_mask_bit_or", f"WITH {_POST} SELECT doc_id, bit_or(CASE term WHEN 'thble' THEN 1 WHEN 'erble' THEN 2 ELSE 0 END) AS mask FROM post GROUP BY doc_id")(lambda s, d: _post(s, d).groupBy("doc_id").agg(F.bit_or(F.when(F.col("term") == "thble", 1).when(F.col("term") == "erble", 2).otherwise(0)).alias("mask")))
add("agg_approx_df")(lambda s, d: _post(s, d).groupBy("source").agg(F.approx_count_distinct("term").alias("terms")))  # a sketch: rows only
_HITS = "SELECT {cols}, count(*) AS hits FROM (SELECT lang, source, doc_id FROM documents WHERE list_contains({tok}, 'the')) x GROUP BY {by}"


def _hits(s, d):
    return T(s, d, "documents").where(F.array_contains(tokenize("text"), "the")).select("lang", "source", "doc_id")


add("agg_rollup_hits", _HITS.format(tok=TOK("text"), cols="lang, source", by="ROLLUP (lang, source)"))(lambda s, d: _hits(s, d).rollup("lang", "source").agg(F.count("*").alias("hits")))
add("agg_cube_hits", _HITS.format(tok=TOK("text"), cols="lang, source", by="CUBE (lang, source)"))(lambda s, d: _hits(s, d).cube("lang", "source").agg(F.count("*").alias("hits")))
add("agg_grouping_sets_hits", _HITS.format(tok=TOK("text"), cols="lang, source", by="GROUPING SETS ((lang), (source), ())"))(lambda s, d: _hits(s, d).groupingSets([["lang"], ["source"], []], "lang", "source").agg(F.count("*").alias("hits")))
add("agg_pivot_terms", f"WITH {_POST} SELECT source, count(*) FILTER (term = 'the') AS the, count(*) FILTER (term = 'que') AS que FROM post GROUP BY source")(lambda s, d: _post(s, d).groupBy("source").pivot("term", ["the", "que"]).agg(F.count("doc_id")).select("source", F.coalesce("the", F.lit(0)).alias("the"), F.coalesce("que", F.lit(0)).alias("que")))
add("agg_percentile_score", _SETS + "SELECT quantile_cont(score_u, 0.5) AS p50, quantile_cont(score_u, 0.9) AS p90 FROM s_part")(lambda s, d: scored(_bound(s, d), "part", QOR).agg(F.percentile("score_u", 0.5).alias("p50"), F.percentile("score_u", 0.9).alias("p90")))

# --------------------------------------------------------------------- windows
_TREES = "WITH " + ", ".join([*ansi.relation_ctes(TPCH), *ansi.set_ctes(TPCH, RELS, QOR), "trees AS (" + " UNION ALL ".join(ansi.network_sql(TPCH, n, QOR) for n in NETS if n.size < 4) + ")"]) + " "


def _small_trees(s, d):
    c = _ctx(s, d)
    out = None
    for n in c.nets:
        if n.size < 4:
            out = c.trees(n) if out is None else out.unionByName(c.trees(n))
    return out


@add("win_rank_in_network", _TREES + "SELECT cn, tids, r FROM (SELECT cn, tids, CAST(row_number() OVER (PARTITION BY cn ORDER BY key DESC, tids) AS INTEGER) AS r FROM trees) x WHERE r <= 5")
def _(s, d):
    # each network's five first, twins joined to their five best partners only: no sort of all trees
    c = _ctx(s, d, options=Options(leaf_prune=5))
    out = None
    for n in c.nets:
        if n.size < 4:
            best = ordered(c.trees(n), 5)
            out = best if out is None else out.unionByName(best)
    return out.withColumn("r", F.row_number().over(Window.partitionBy("cn").orderBy(F.desc("key"), "tids"))).where("r <= 5").select("cn", "tids", "r")


@add("win_dense_rank_score", _SETS + "SELECT tid, CAST(dense_rank() OVER (ORDER BY score_u DESC) AS INTEGER) AS r FROM s_part")
def _(s, d):
    # ranks of the few distinct scores, joined back: no single-task sort of all rows
    rows = scored(_bound(s, d), "part", QOR)
    ranks = rows.select("score_u").distinct().withColumn("r", F.dense_rank().over(Window.orderBy(F.desc("score_u"))))
    return rows.join(F.broadcast(ranks), "score_u").select("tid", "r")


@add("win_running_bound", _SETS + "SELECT score_u, n, max(score_u) OVER (ORDER BY score_u DESC ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING) AS bound FROM (SELECT score_u, count(*) AS n FROM s_part GROUP BY score_u) x")
def _(s, d):
    hist = scored(_bound(s, d), "part", QOR).groupBy("score_u").agg(F.count("*").alias("n"))
    return hist.withColumn("bound", F.max("score_u").over(Window.orderBy(F.desc("score_u")).rowsBetween(1, Window.unboundedFollowing)))


add("win_lead_part_refs", f"SELECT tid, part_from, part_to FROM ({BIBLIO.relations['part_refs'].sql(ANSI)}) r")(lambda s, d: _bound(s, d, "biblio").frame("part_refs").select("tid", "part_from", "part_to"))
add("win_ntile_blocks", _SETS + "SELECT kwmask, tid, CAST(ntile(4) OVER (PARTITION BY kwmask ORDER BY score_u DESC, tid) AS INTEGER) AS block FROM s_part")(lambda s, d: scored(_bound(s, d), "part", QOR).select("kwmask", "tid", F.ntile(4).over(Window.partitionBy("kwmask").orderBy(F.desc("score_u"), "tid")).alias("block")))

# --------------------------------------------------------------- sorts and sets
add("sort_total", _SETS + "SELECT tid, score_u FROM s_customer ORDER BY score_u DESC, tid")(lambda s, d: scored(_bound(s, d), "customer", QOR).orderBy(F.desc("score_u"), "tid").select("tid", "score_u"))


def _both(s, d):
    c = _bound(s, d)
    return scored(c, "part", QOR).withColumn("rel", F.lit("part")).unionByName(scored(c, "customer", QOR).withColumn("rel", F.lit("customer")))


_BOTH = "(SELECT 'part' AS rel, tid, score_u FROM s_part UNION ALL SELECT 'customer', tid, score_u FROM s_customer) u"
add("topk_per_relation", _SETS + f"SELECT rel, tid, score_u FROM (SELECT *, row_number() OVER (PARTITION BY rel ORDER BY score_u DESC, tid) AS r FROM {_BOTH}) x WHERE r <= 7")(lambda s, d: _both(s, d).withColumn("r", F.row_number().over(Window.partitionBy("rel").orderBy(F.desc("score_u"), "tid"))).where("r <= 7").select("rel", "tid", "score_u"))
add("limit_offset_page", _SETS + f"SELECT rel, tid, score_u FROM {_BOTH} ORDER BY score_u DESC, rel, tid LIMIT 10 OFFSET 20")(lambda s, d: _both(s, d).orderBy(F.desc("score_u"), "rel", "tid").offset(20).limit(10).select("rel", "tid", "score_u"))
add("set_union_networks", _TREES + "SELECT cn, count(*) AS trees FROM trees GROUP BY cn")(lambda s, d: _small_trees(s, d).groupBy("cn").agg(F.count("*").alias("trees")))
_HAS = "SELECT doc_id FROM documents WHERE list_contains({tok}, '{w}')"


def _has(s, d, w):
    return T(s, d, "documents").where(F.array_contains(tokenize("text"), w)).select("doc_id")


add("set_intersect_and", _HAS.format(tok=TOK("text"), w="thble") + " INTERSECT " + _HAS.format(tok=TOK("text"), w="erble"))(lambda s, d: _has(s, d, "thble").intersect(_has(s, d, "erble")))
add("set_except_free", "SELECT doc_id FROM documents EXCEPT ALL " + _HAS.format(tok=TOK("text"), w="the"))(lambda s, d: T(s, d, "documents").select("doc_id").exceptAll(_has(s, d, "the")))

# -------------------------------------------------------------------- functions
add("fn_tokens", f"SELECT p_partkey, array_to_string({TOK('p_name')}, ' ') AS tokens, len({TOK('p_name')}) AS n FROM part")(lambda s, d: T(s, d, "part").select("p_partkey", F.array_join(tokenize("p_name"), " ").alias("tokens"), F.size(tokenize("p_name")).cast("bigint").alias("n")))
add("fn_array_overlap", f"SELECT p_partkey FROM part WHERE list_has_any({TOK('p_name')}, ['red', 'ring'])")(lambda s, d: T(s, d, "part").where(F.arrays_overlap(tokenize("p_name"), F.array(F.lit("red"), F.lit("ring")))).select("p_partkey"))
add("fn_map_scores", _SETS + f"SELECT tid, list_aggregate(list_sort(list(rel || '=' || CAST(score_u AS VARCHAR))), 'string_agg', ';') AS scores FROM {_BOTH} GROUP BY tid")(lambda s, d: _both(s, d).groupBy("tid").agg(F.map_from_entries(F.collect_list(F.struct("rel", "score_u"))).alias("m")).select("tid", F.array_join(F.array_sort(F.transform(F.map_entries("m"), lambda e: F.concat(e["key"], F.lit("="), e["value"].cast("string")))), ";").alias("scores")))
add("fn_json_props", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events")(lambda s, d: T(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k")))
add("fn_html_strip", "SELECT page_id, length(regexp_replace(html, '<[^>]*>', '', 'g')) AS n FROM pages")(lambda s, d: T(s, d, "pages").select("page_id", F.char_length(F.regexp_replace("html", "<[^>]*>", "")).cast("bigint").alias("n")))
add("fn_date_parts", "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m, CAST(dayofweek(o_orderdate) + 1 AS INTEGER) AS dow FROM orders")(lambda s, d: T(s, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.dayofweek("o_orderdate").alias("dow")))
add("fn_math_eq1", "SELECT p_partkey, round((1 + ln(1 + ln(CAST(p_size AS DOUBLE)))) / (CAST(0.8 AS DOUBLE) + CAST(0.2 AS DOUBLE) * length(p_name) / 12.0) * ln(2001.0 / p_size), 6) AS v FROM part WHERE p_size >= 1")(lambda s, d: T(s, d, "part").where("p_size >= 1").select("p_partkey", F.round((1 + F.log(1 + F.log(F.col("p_size").cast("double")))) / (0.8 + 0.2 * F.char_length("p_name") / 12.0) * F.log(2001.0 / F.col("p_size")), 6).alias("v")))
add("fn_url_host", "SELECT page_id, regexp_extract(url, '://([^/?#]*)', 1) AS host FROM pages")(lambda s, d: T(s, d, "pages").select("page_id", F.regexp_extract("url", "://([^/?#]*)", 1).alias("host")))

# ---------------------------------------------------------------------- streams
_WORDS = ("purchase", "error")
_EV = "SELECT * FROM events WHERE event_type IN ('purchase', 'error')"
add("stream_tumbling_hits", f"SELECT strftime(time_bucket(INTERVAL 1 DAY, ts), '%Y-%m-%d') AS day, event_type, count(*) AS hits FROM ({_EV}) e GROUP BY 1, 2")(lambda s, d: st.drain(st.tumbling(st.stream_table(s, d, "events"), _WORDS), "complete").select(F.date_format("start", "yyyy-MM-dd").alias("day"), "event_type", "hits"))
add("stream_sliding_hits", f"SELECT strftime(day, '%Y-%m-%d') AS day, count(*) AS hits FROM (SELECT unnest([time_bucket(INTERVAL 1 DAY, ts), time_bucket(INTERVAL 1 DAY, ts) - INTERVAL 1 DAY]) AS day FROM ({_EV}) e) x GROUP BY 1")(lambda s, d: st.drain(st.sliding(st.stream_table(s, d, "events"), _WORDS), "complete").select(F.date_format("start", "yyyy-MM-dd").alias("day"), "hits"))
_SESS = f"WITH e AS ({_EV}), g AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) <= INTERVAL 1 HOUR THEN 0 ELSE 1 END AS fresh FROM e), k AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS sess FROM g) SELECT user_id, count(*) AS hits FROM k GROUP BY user_id, sess"
add("stream_session_hits", _SESS)(lambda s, d: st.drain(st.sessions(st.stream_table(s, d, "events"), _WORDS), "complete").select("user_id", "hits"))
add("stream_dedup_watermark", "SELECT DISTINCT user_id, event_type FROM events")(lambda s, d: st.drain(st.first_seen(st.stream_table(s, d, "events"))))
add("stream_late_drop")(lambda s, d: st.drain(st.late_drop(st.stream_table(s, d, "events"))))  # what is late depends on the batches: rows only
add("stream_standing_query", f"SELECT user_id, count(*) AS hits FROM ({_EV}) e GROUP BY user_id ORDER BY hits DESC, user_id LIMIT 10")(lambda s, d: st.standing_topk(st.stream_table(s, d, "events"), _WORDS, 10))


@add("stream_index_append", f"SELECT event_id AS tid, term, CAST(count(*) AS INTEGER) AS tf FROM (SELECT event_id, unnest({TOK('event_type')}) AS term FROM events) x WHERE term = 'purchase' GROUP BY ALL")
def _(s, d):
    h = ix.IndexHandle(files.scratch(s), s, 8)
    st.index_stream(s, d, h, "events", "events", "event_id", ("event_type",))
    return h.lookup(("purchase",)).select("tid", "term", "tf")


# --------------------------------------------------------------- user functions
@add("udf_stem")  # the stemmer is Python: held against its rules in tests
def _(s, d):
    return stem_vocabulary(T(s, d, "part").select(F.explode(tokenize("p_name")).alias("term")))


@add("udaf_topk_merge", _SETS + f"SELECT rel, list_aggregate(list_slice(list_sort(list(score_u), 'DESC'), 1, 3), 'string_agg', ',') AS top FROM {_BOTH} GROUP BY rel")
def _(s, d):
    from pyspark.sql.functions import PandasUDFType, pandas_udf

    @pandas_udf("string", PandasUDFType.GROUPED_AGG)
    def top3(x):
        return ",".join(str(v) for v in sorted(x, reverse=True)[:3])

    # each task first keeps its own best three, so a group's input is bounded by the tasks
    few = _both(s, d).withColumn("p", F.spark_partition_id()).withColumn("r", F.row_number().over(Window.partitionBy("rel", "p").orderBy(F.desc("score_u"), "tid"))).where("r <= 3")
    return few.groupBy("rel").agg(top3("score_u").alias("top"))


@add("udtf_tokens", "SELECT p_partkey, CAST(i - 1 AS INTEGER) AS position, w[i] AS term FROM (SELECT p_partkey, w, unnest(range(1, len(w) + 1)) AS i FROM (SELECT p_partkey, {t} AS w FROM part) a) b".replace("{t}", TOK("p_name")))
def _(s, d):
    @F.udtf(returnType="position int, term string")
    class Tokens:
        def eval(self, text: str):
            import re

            for i, w in enumerate(re.findall(r"[^\W_]+", (text or "").lower())):
                yield i, w

    s.udtf.register("kwtrees_tokens", Tokens)
    return s.sql("SELECT p_partkey, t.position, t.term FROM {part} p, LATERAL kwtrees_tokens(p.p_name) t", part=T(s, d, "part"))


@add("sql_keyword_views", ansi.topk_sql(TPCH, [n for n in NETS if n.size == 1], RELS, QOR))
def _(s, d):
    """Tuple sets as views, searched by SQL alone with named parameters."""
    c = _ctx(s, d)
    for r, ts in c.sets.items():
        ts.frame.createOrReplaceTempView(f"kwtrees_set_{r}")
    trees = " UNION ALL ".join(f"SELECT score_u * {UNIT} AS key, 1 AS size, '{r}*' AS cn, concat('{r}:', tid, '|') AS tids FROM kwtrees_set_{r}" for r in c.sets)
    return s.sql(f"SELECT row_number() OVER (ORDER BY key DESC, size, cn, tids) AS rank, CAST(key div {UNIT} AS DOUBLE) / CAST(1000000 AS DOUBLE) AS score, size, cn, tids FROM (SELECT * FROM ({trees}) ORDER BY key DESC, size, cn, tids LIMIT :k)", args={"k": QOR.k})


__all__ = ["QAND", "PRESETS", "exhaustive_topk", "stem_word"]
