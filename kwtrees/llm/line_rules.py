"""Quality rules, with cross-document line frequency. DataFrame functions only.

Lines are normalised (lower case, numbers alike, white space collapsed) and hashed; for every host the distinct documents that hold a line are
counted, where copies of one text are one document. Lines above the limit are
boilerplate; a document is rejected if little is left without them.

Defined cases: null text has no words and fails the base rules; a null host is a
host of its own; repeated rows each get the verdict of their text; white space
alone has no line; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common as C

#: A line that more documents of one host hold is boilerplate.
MAX_DOCS = 50
#: A document must keep this share of its lines' words, and so many words.
MIN_SHARE_PERCENT = 50
MIN_LEFT = 10
_BLANK = " \t\n\x0b\f\r"


def measured(docs: DataFrame, host: str = "source") -> DataFrame:
    """doc_id, host, text hash, the base rules' counts and the distinct lines."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"),
                       F.coalesce(F.col(host).cast("string"), F.lit("\0")).alias("host"))
    rows = rows.select("doc_id", "host", "text", F.xxhash64("text").alias("text_hash"),
                       F.array_remove(F.split("text", r"[\x20\x09-\x0D]+", -1), "").alias("words"),
                       F.filter(F.split("text", "\n", -1), lambda x: F.btrim(x, F.lit(_BLANK)) != "").alias("lines"))
    windows = F.slice(F.transform("words", lambda x, i: F.xxhash64(x, *(F.get("words", i + k) for k in range(1, 5)))), F.lit(1), F.greatest(F.size("words") - 4, F.lit(0)))
    squeezed = lambda x: F.regexp_replace(F.regexp_replace(F.lower(F.btrim(x, F.lit(_BLANK))), "[0-9]+", "0"), r"[\x20\x09-\x0D]+", " ")
    rows = rows.select(
        "doc_id", "host", "text_hash", F.size("words").cast("long").alias("n_words"),
        F.length(F.array_join("words", "")).cast("long").alias("word_chars"),
        F.regexp_count("text", F.lit("[#*$%&|<>]")).cast("long").alias("n_symbols"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        windows.alias("windows"), F.transform("lines", squeezed).alias("lines"))
    rows = rows.withColumn("sorted", F.when(F.size(F.array_distinct("windows")) < F.size("windows"), F.array_sort(F.transform("windows", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))).otherwise(F.array().cast("array<struct<h:bigint,i:int>>")))
    twin = lambda x, i: (F.get("sorted", i - 1)["h"] == x["h"]) | (F.get("sorted", i + 1)["h"] == x["h"])
    rows = rows.withColumn("found", F.array_sort(F.filter(F.transform("sorted", lambda x, i: F.when(twin(x, i), x["i"])), lambda x: x.isNotNull())))
    cover = F.aggregate("found", F.struct(F.lit(0).cast("long").alias("n"), F.lit(-5).alias("last")),
                        lambda a, x: F.struct((a["n"] + F.least(F.lit(5), x - a["last"])).alias("n"), x.alias("last")), lambda a: a["n"])
    return rows.select("doc_id", "host", "text_hash", "n_words", "word_chars", "n_symbols", "n_dup_lines", cover.alias("n_repeat_words"),
                       F.array_distinct(F.transform("lines", lambda x: F.struct(F.xxhash64(x).alias("line"), (F.length(x) - F.length(F.replace(x, F.lit(" "), F.lit(""))) + 1).alias("words")))).alias("lines"))


def _lines(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", "host", "text_hash", F.explode("lines").alias("l")).select("doc_id", "host", "text_hash", "l.line", "l.words")


def frequent_lines(docs: DataFrame, max_docs: int = MAX_DOCS) -> DataFrame:
    """host, line and n_docs of the lines that more than ``max_docs`` distinct
    texts of a host hold. Each text is counted once per line before any shuffle."""
    return _lines(docs).groupBy("host", "line").agg(F.count_distinct("text_hash").alias("n_docs")).where(F.col("n_docs") > max_docs)


def verdicts(docs: DataFrame, host: str = "source", max_docs: int = MAX_DOCS) -> DataFrame:
    """One row per row of docs: doc_id, the base rules' counts, base_failed,
    line_words, removed_words, depleted and kept."""
    rows = C.materialize(measured(docs, host), "line-rules")  # the texts are read once
    gone = _lines(rows).join(frequent_lines(rows, max_docs), ["host", "line"]).groupBy("doc_id", "host", "text_hash", "line").agg(F.max("words").alias("words"))
    gone = gone.groupBy("doc_id", "host", "text_hash").agg(F.sum("words").alias("removed_words"))
    gone = gone.select(F.col("doc_id").alias("g_id"), F.col("host").alias("g_host"), F.col("text_hash").alias("g_hash"), "removed_words")
    slim = rows.withColumn("line_words", F.aggregate("lines", F.lit(0).cast("long"), lambda a, x: a + x["words"])).drop("lines")
    both = slim.join(gone, F.col("doc_id").eqNullSafe(F.col("g_id")) & (F.col("host") == F.col("g_host")) & (F.col("text_hash") == F.col("g_hash")), "left").drop("g_id", "g_host", "g_hash")
    both = both.withColumn("removed_words", F.coalesce("removed_words", F.lit(0)))
    left = F.col("line_words") - F.col("removed_words")
    both = both.withColumn("base_failed", (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words")))
    both = both.withColumn("depleted", (F.col("removed_words") > 0) & ((100 * left < MIN_SHARE_PERCENT * F.col("line_words")) | (left < MIN_LEFT)))
    return both.withColumn("kept", ~F.col("base_failed") & ~F.col("depleted"))


def op4_line_rules(spark, sf_dir) -> DataFrame:
    return verdicts(C.table(spark, sf_dir, "documents")).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


SQL = f"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS text, coalesce(source, chr(1)) AS host,
             regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w,
             list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]')) AS lines
           FROM documents),
grams AS (SELECT doc_id, i, w[i:i+4] AS g FROM (SELECT doc_id, w, unnest(range(1, len(w) - 3)) AS i FROM d)),
twice AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) AS n FROM grams) WHERE n > 1),
rep AS (SELECT doc_id, count(DISTINCT i + k) AS n FROM twice, range(5) r(k) GROUP BY doc_id),
norm AS (SELECT doc_id, host, text, list_distinct(list_transform(lines, lambda x: regexp_replace(regexp_replace(lower(regexp_replace(x, '^[\\x20\\x09-\\x0D]+|[\\x20\\x09-\\x0D]+$', '', 'g')), '[0-9]+', '0', 'g'), '[\\x20\\x09-\\x0D]+', ' ', 'g'))) AS ls FROM d),
l AS (SELECT doc_id, host, text, unnest(ls) AS line FROM norm),
freq AS (SELECT host, line FROM l GROUP BY host, line HAVING count(DISTINCT text) > {MAX_DOCS}),
gone AS (SELECT doc_id, sum(len(string_split(line, ' '))) AS n FROM l JOIN freq USING (host, line) GROUP BY doc_id),
tot AS (SELECT doc_id, sum(len(string_split(line, ' '))) AS n FROM l GROUP BY doc_id),
m AS (SELECT d.doc_id, len(w)::BIGINT AS n_words, length(regexp_replace(text, '[\\x20\\x09-\\x0D]', '', 'g'))::BIGINT AS word_chars,
        length(regexp_replace(text, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols,
        (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines, coalesce(rep.n, 0)::BIGINT AS n_repeat_words,
        coalesce(gone.n, 0) AS removed, coalesce(tot.n, 0) AS line_words
      FROM d LEFT JOIN rep ON rep.doc_id = d.doc_id LEFT JOIN gone ON gone.doc_id = d.doc_id LEFT JOIN tot ON tot.doc_id = d.doc_id)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
  (n_words < 10 OR 100 * n_repeat_words > 20 * n_words) AS base_failed,
  NOT (n_words < 10 OR 100 * n_repeat_words > 20 * n_words)
    AND NOT (removed > 0 AND (100 * (line_words - removed) < {MIN_SHARE_PERCENT} * line_words OR line_words - removed < {MIN_LEFT})) AS kept
FROM m
"""
