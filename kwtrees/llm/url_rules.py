"""Association rules over URL tokens. DataFrame and SQL functions and Spark's own
FP-growth only.

Labelled URLs are turned into token sets (host labels, registered part, all path
parts with their places, file ending, query keys, scheme). FP-growth finds the
frequent combinations; those that imply the label *blocked* with enough confidence
and support are kept, unless a part of the combination alone is as sure. A URL is
matched through an inverted index: each rule waits at its rarest token.

A fixed list of (host, path) rules comes first: a rule fits its host and all
subdomains where the path starts with the rule's; the longest wins. The query's
miner learns from all URLs, blocked where the list blocks and not blocked where it
allows or says nothing: confidence is measured against every page that a
combination would block, so that a mined rule cannot sweep up what nobody labelled.

Defined cases: a null URL or one without "://" has empty host and path, no
token and no rule, and is allowed; repeated URLs are labelled and matched once
and each row gets the verdict; no labels, or none of one kind, mean no mined rule.
"""

from __future__ import annotations

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common as C

# Fixed values: (verdict, host, path).
RULES = (
    ("block", "com", "/en/"),
    ("allow", "example.com", "/en/7"),
    ("allow", "net", "/de/"),
    ("block", "example.net", "/de/8"),
    ("block", "org", "/es/"),
)
MIN_SUPPORT = 0.002
MIN_CONFIDENCE = 0.95
#: Rules (a few hundred bytes each) up to which their index may be broadcast.
BROADCAST_RULES = 20_000
_BLOCKED = "!blocked"
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_of(url: Column) -> Column:
    raw = F.regexp_extract(F.coalesce(url, F.lit("")), r"^(?s).*?://([^/?#]*)", 1)
    return F.translate(raw, _UPPER, _LOWER)


def path_of(url: Column) -> Column:
    return F.regexp_extract(F.coalesce(url, F.lit("")), r"^(?s).*?://[^/?#]*([^?#]*)", 1)


def listed(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """The longest fitting rule (host and path written together) and its verdict."""
    rule = verdict = F.lit(None).cast("string")
    for kind, h, p in sorted(rules, key=lambda r: len(r[1] + r[2])):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        rule, verdict = F.when(fits, h + p).otherwise(rule), F.when(fits, kind).otherwise(verdict)
    return rule, verdict


def tokens(url: Column) -> Column:
    """The distinct tokens of a URL; numbers in the path are one token."""
    url = F.coalesce(url, F.lit(""))
    labels = F.filter(F.split(host_of(url), r"\.", -1), lambda x: x != "")
    parts = F.filter(F.split(path_of(url), "/", -1), lambda x: x != "")
    ending = F.regexp_extract(path_of(url), r"\.([A-Za-z0-9]{1,8})$", 1)
    query = F.split(F.regexp_extract(url, r"\?([^#]*)", 1), "&", -1)
    number = lambda x: F.regexp_replace(x, "[0-9]+", "9")
    found = F.concat(
        F.transform(labels, lambda x: F.concat(F.lit("host:"), x)),
        F.when(F.size(labels) > 1, F.array(F.concat(F.lit("site:"), F.array_join(F.slice(labels, -2, 2), ".")))).otherwise(F.array().cast("array<string>")),
        F.transform(parts, lambda x, i: F.concat(F.lit("path"), i.cast("string"), F.lit(":"), number(x))),
        F.when(ending != "", F.array(F.concat(F.lit("ending:"), F.lower(ending)))).otherwise(F.array().cast("array<string>")),
        F.transform(F.filter(query, lambda x: x != ""), lambda x: F.concat(F.lit("key:"), F.substring_index(x, "=", 1))),
        F.array(F.concat(F.lit("scheme:"), F.substring_index(url, "://", 1))))
    return F.when(F.instr(url, "://") > 0, F.array_distinct(found)).otherwise(F.array().cast("array<string>"))


def mine(labelled: DataFrame, min_support: float = MIN_SUPPORT, min_confidence: float = MIN_CONFIDENCE) -> DataFrame:
    """labelled: url, blocked (boolean). Rules: rule_id, tokens, anchor,
    confidence, support."""
    # a URL counts once; if its labels differ, as not blocked
    rows = labelled.where(F.col("url").isNotNull() & F.col("blocked").isNotNull()).groupBy("url").agg(F.min("blocked").alias("blocked"))
    items = rows.select(F.concat(tokens(F.col("url")), F.when(F.col("blocked"), F.array(F.lit(_BLOCKED))).otherwise(F.array().cast("array<string>"))).alias("items"))
    model = FPGrowth(itemsCol="items", minSupport=min_support, minConfidence=min_confidence).fit(items)
    single = model.freqItemsets.where(F.size("items") == 1).select(F.col("items")[0].alias("token"), F.col("freq"))
    found = model.associationRules.where((F.size("consequent") == 1) & (F.col("consequent")[0] == _BLOCKED))
    found = C.materialize(found.select(F.array_sort("antecedent").alias("tokens"), "confidence", "support"), "url-rules")
    parts = found.select("tokens", "confidence", "support", F.explode("tokens").alias("token"))
    wider = parts.alias("wide")
    narrow = parts.alias("narrow")
    beaten = wider.join(narrow, (F.col("wide.token") == F.col("narrow.token")) & (F.size("narrow.tokens") < F.size("wide.tokens")) & (F.col("narrow.confidence") >= F.col("wide.confidence"))
                        & (F.size(F.array_except("narrow.tokens", "wide.tokens")) == 0)).select(F.col("wide.tokens").alias("tokens")).distinct()
    best = parts.join(beaten, "tokens", "left_anti").join(single, "token").groupBy("tokens", "confidence", "support").agg(F.min_by("token", F.struct("freq", "token")).alias("anchor"))
    return best.select(F.array_join("tokens", "&").alias("rule_id"), "tokens", "anchor", "confidence", "support")


def match(urls: DataFrame, rules: DataFrame) -> DataFrame:
    """The distinct urls that some rule fits, with the surest rule: url, mined,
    confidence."""
    rules = C.materialize(rules, "url-index")
    index = F.broadcast(rules) if rules.count() <= BROADCAST_RULES else rules
    distinct = urls.select("url").where(F.col("url").isNotNull()).distinct().withColumn("own", tokens(F.col("url")))
    hits = distinct.select("url", "own", F.explode("own").alias("anchor")).join(index, "anchor").where(F.size(F.array_except("tokens", "own")) == 0)
    return hits.groupBy("url").agg(F.max_by("rule_id", F.struct("confidence", "support", "rule_id")).alias("mined"), F.max("confidence").alias("confidence"))


def judge(pages: DataFrame, labelled: DataFrame, rules=RULES, **limits) -> DataFrame:
    """page_id, host, path, rule, verdict, mined (the association rule that
    fits, if any) and its confidence, for every row of pages."""
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"))
    hits = match(rows, mine(labelled, **limits)).withColumnRenamed("url", "hit_url")
    # null URLs are told apart by their row, so that they do not meet in one task
    by = F.coalesce("url", F.concat(F.lit("\0"), F.coalesce(F.col("page_id").cast("string"), F.lit(""))))
    rows = rows.withColumn("by", by).join(hits, F.col("by") == F.col("hit_url"), "left").withColumns({"host": host_of(F.col("url")), "path": path_of(F.col("url"))})
    rule, verdict = listed(F.col("host"), F.col("path"), rules)
    verdict = F.coalesce(verdict, F.when(F.col("mined").isNotNull(), "block").otherwise("allow"))
    return rows.select("page_id", "host", "path", rule.alias("rule"), verdict.alias("verdict"), "mined", "confidence")


def listed_labels(pages: DataFrame, rules=RULES) -> DataFrame:
    """All URLs as labels: url, blocked (where the fixed list blocks)."""
    url = F.col("url").cast("string")
    _, verdict = listed(host_of(url), path_of(url), rules)
    return pages.select(url.alias("url"), F.coalesce(verdict == "block", F.lit(False)).alias("blocked")).where("url is not null")


def op10_url_rules(spark, sf_dir) -> DataFrame:
    pages = C.table(spark, sf_dir, "pages")
    return judge(pages, listed_labels(pages)).select("page_id", "host", "path", "rule", "verdict")
