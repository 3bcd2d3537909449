"""Attribute scores. The default normalises the damped term frequency by
document length and weighs it by inverse document frequency; lengths are in
characters, averages per attribute, counts per relation."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

SLOPE = 0.2
MICRO = 1_000_000


def attr_score(tf: Column, dl: Column, avdl, n, df, s: float = SLOPE, scorer: str = "eq1", link_weight: Column | None = None, mix: float = 0.0) -> Column:
    """Score of one word in one attribute; 0 where the word is absent. With
    ``link_weight`` a static weight is mixed in by share ``mix``."""
    lit = lambda x: x if isinstance(x, Column) else F.lit(float(x))
    avdl, n, df = lit(avdl), lit(n), lit(df)
    idf = F.log((n + 1.0) / df)
    if scorer == "eq1":
        value = (1.0 + F.log(1.0 + F.log(tf.cast("double")))) / ((1.0 - s) + s * dl / avdl) * idf
    elif scorer == "bm25":
        value = idf * tf * 2.2 / (tf + 1.2 * (0.25 + 0.75 * dl / avdl))
    elif scorer == "tfidf":
        value = tf * idf
    else:
        raise ValueError(f"unknown scorer {scorer}")
    if link_weight is not None:
        value = (1.0 - mix) * value + mix * link_weight
    return F.when(tf > 0, value).otherwise(F.lit(0.0))


def micro(score: Column) -> Column:
    """Scores are rounded once to millionths, so sums are exact and ties real."""
    return F.round(score * MICRO).cast("bigint")
