"""Text analysis as native column expressions."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

TOKEN = r"[\p{L}\p{N}]+"
#: Light stemmer: the endings it takes off words of five letters or more.
ENDINGS = "(ing|ed|es|s|ly)$"


def tokenize(col: Column | str) -> Column:
    """Lower-cased runs of letters and digits; null text has none."""
    col = F.col(col) if isinstance(col, str) else col
    return F.coalesce(F.regexp_extract_all(F.lower(col), F.lit(TOKEN), F.lit(0)), F.array().cast("array<string>"))


def stop_words(spark: SparkSession, language: str = "english") -> list[str]:
    from pyspark.ml.feature import StopWordsRemover

    spark.sparkContext  # the list is kept on the JVM side
    return StopWordsRemover.loadDefaultStopWords(language)


def light_stem(word: Column) -> Column:
    return F.when(F.length(word) >= 5, F.regexp_replace(word, ENDINGS, "")).otherwise(word)


def analyze(col: Column | str, stopwords: Iterable[str] | None = None, stemmer: str = "none") -> Column:
    """Tokens without stop words, stemmed (``none`` or ``light``; for ``porter``
    see ``stem_vocabulary``)."""
    out = tokenize(col)
    if stopwords:
        words = list(stopwords)
        out = F.filter(out, lambda x: ~x.isin(words))
    if stemmer == "light":
        out = F.transform(out, light_stem)
    elif stemmer != "none":
        raise ValueError(f"unknown stemmer {stemmer}")
    return out


def stem_word(word: str) -> str:
    """A step-wise English suffix stripper after Porter's published rules for
    plurals, past and progressive forms and final y."""
    def vowels(stem: str) -> bool:
        return any(c in "aeiou" or (c == "y" and i > 0) for i, c in enumerate(stem))

    w = word
    if len(w) <= 2:
        return w
    for end, new in (("sses", "ss"), ("ies", "i"), ("ss", "ss"), ("s", "")):
        if w.endswith(end):
            w = w[: len(w) - len(end)] + new
            break
    cut = False
    for end in ("eed", "ed", "ing"):
        if w.endswith(end):
            stem = w[: len(w) - len(end)]
            if end == "eed":
                w = stem + "ee" if vowels(stem) else w
            elif vowels(stem):
                w, cut = stem, True
            break
    if cut:
        if w.endswith(("at", "bl", "iz")):
            w += "e"
        elif len(w) > 1 and w[-1] == w[-2] and w[-1] not in "aeioulsz":
            w = w[:-1]
    if w.endswith("y") and vowels(w[:-1]):
        w = w[:-1] + "i"
    return w


def stem_vocabulary(terms: DataFrame) -> DataFrame:
    """term, stem: the stemmer runs once per distinct word, in Arrow batches."""
    from pyspark.sql.functions import PandasUDFType, pandas_udf

    @pandas_udf("string", PandasUDFType.SCALAR)
    def stem(words):
        return words.map(stem_word, na_action="ignore")

    return terms.select("term").distinct().withColumn("stem", stem("term"))
