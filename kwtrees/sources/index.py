"""Inverted index: postings in parquet, clustered by a hash bucket of the term.

A query reads the buckets of its words only. Statistics are kept as mergeable
sums, so appending a batch never rewrites postings and scores, which are computed
at query time, are never stale."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..catalog import Catalog
from ..functions.score import attr_score, micro
from ..functions.text import analyze
from ..query import KeywordQuery

BUCKETS = 64


def bucket_of(term, buckets: int):
    return F.pmod(F.xxhash64(term), F.lit(buckets)).cast("int")


def postings(df: DataFrame, rel: str, attrs: tuple[str, ...], granularity: str = "attribute", stopwords=None, stemmer: str = "none") -> DataFrame:
    """rel, attr, tid, term, tf, dl. ``granularity="tuple"`` makes one entry per
    tuple: its attributes are read as one text."""
    if granularity == "tuple":
        parts = [df.select("tid", F.lit("*").alias("attr"), F.concat_ws(" ", *attrs).alias("v"))]
    else:
        parts = [df.select("tid", F.lit(a).alias("attr"), F.col(a).alias("v")) for a in attrs]
    rows = parts[0]
    for p in parts[1:]:
        rows = rows.unionByName(p)
    rows = rows.select("tid", "attr", F.char_length("v").alias("dl"), F.explode(analyze("v", stopwords, stemmer)).alias("term"))
    return rows.groupBy("attr", "tid", "dl", "term").agg(F.count("*").cast("int").alias("tf")).select(F.lit(rel).alias("rel"), "attr", "tid", "term", "tf", "dl")


def attr_stats(df: DataFrame, rel: str, attrs: tuple[str, ...], granularity: str = "attribute") -> DataFrame:
    """rel, attr, n (tuples), chars and cells: sums that merge; avdl = chars / cells."""
    texts = {"*": F.concat_ws(" ", *attrs)} if granularity == "tuple" else {a: F.col(a) for a in attrs}
    got = df.agg(F.count("*").alias("n"), *(x for i, c in enumerate(texts.values()) for x in (F.coalesce(F.sum(F.char_length(c)), F.lit(0)).alias(f"c{i}"), F.count(c).alias(f"k{i}"))))
    cells = F.array(*(F.struct(F.lit(a).alias("attr"), F.col(f"c{i}").alias("chars"), F.col(f"k{i}").alias("cells")) for i, a in enumerate(texts)))
    return got.select(F.lit(rel).alias("rel"), "n", F.explode(cells).alias("x")).select("rel", "x.attr", "n", "x.chars", "x.cells")


def term_stats(rows: DataFrame) -> DataFrame:
    """rel, attr, term, df: postings are one per tuple and term already."""
    return rows.groupBy("rel", "attr", "term").agg(F.count("*").alias("df"))


@dataclass
class IndexHandle:
    path: str
    spark: SparkSession
    buckets: int = BUCKETS

    def postings(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/postings")

    def stats(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/stats").groupBy("rel", "attr").agg(F.sum("n").alias("n"), F.sum("chars").alias("chars"), F.sum("cells").alias("cells"))

    def lookup(self, terms: tuple[str, ...]) -> DataFrame:
        """Postings of some words: bucket directories are pruned, then the term
        filter is pushed into the scan."""
        numbers = [r.b for r in self.spark.createDataFrame([(t,) for t in terms], "t string").select(bucket_of(F.col("t"), self.buckets).alias("b")).distinct().collect()]
        return self.postings().where(F.col("bucket").isin(numbers) & F.col("term").isin(list(terms)))

    def scored(self, rel: str, query: KeywordQuery, scorer: str = "eq1") -> DataFrame | None:
        """tid, score_u, kwmask of a relation's matching tuples."""
        stats = {r.attr: r for r in self.stats().where(F.col("rel") == rel).collect()}
        if not stats or not query.terms:
            return None
        hits = self.lookup(query.terms).where(F.col("rel") == rel)
        df = {(r.attr, r.term): r.df for r in hits.groupBy("attr", "term").agg(F.count("*").alias("df")).collect()}
        if not df:
            return None
        score = F.lit(0.0)
        for (attr, term), n in sorted(df.items()):
            s = stats[attr]
            score = F.when((F.col("attr") == attr) & (F.col("term") == term), attr_score(F.col("tf"), F.col("dl"), s.chars / s.cells, s.n, n, scorer=scorer)).otherwise(score)
        bit = F.lit(0)
        for j, t in enumerate(query.terms):
            bit = F.when(F.col("term") == t, F.lit(1 << j)).otherwise(bit)
        return hits.select("tid", score.alias("s"), bit.cast("bigint").alias("b")).groupBy("tid").agg(micro(F.sum("s")).alias("score_u"), F.bit_or("b").alias("kwmask"))

    def append(self, rel: str, rows: DataFrame, attrs: tuple[str, ...], **analyzer) -> None:
        """Index new tuples of a relation; statistics are added, not rewritten."""
        _write(postings(rows, rel, attrs, **analyzer), self.path, self.buckets)
        attr_stats(rows, rel, attrs, analyzer.get("granularity", "attribute")).write.mode("append").parquet(f"{self.path}/stats")


def _write(rows: DataFrame, path: str, buckets: int) -> None:
    rows = rows.withColumn("bucket", bucket_of(F.col("term"), buckets))
    # a frequent word's list is spread over several tasks by its tuples
    rows = rows.repartition("bucket", F.pmod(F.col("tid"), F.lit(8))).sortWithinPartitions("bucket", "term", "rel", "attr", "tid")
    rows.write.mode("append").partitionBy("bucket").parquet(f"{path}/postings")


def build_index(catalog: Catalog, path: str, rels=None, buckets: int = BUCKETS, **analyzer) -> IndexHandle:
    """Index the text attributes of a bound catalog's relations."""
    spark = next(iter(catalog.frames.values())).sparkSession
    out = IndexHandle(path, spark, buckets)
    for rel in rels or catalog.relations:
        if catalog.relations[rel].text:
            out.append(rel, catalog.frame(rel), catalog.relations[rel].text, **analyzer)
    return out
