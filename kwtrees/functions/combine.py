"""Tree scores. A combine turns the scores of a tree's tuples into its key, an
integer in units of 1/(UNIT * 10**6), so that ordering and bounds are exact.
A tuple-monotone one can bound trees it has not seen."""

from __future__ import annotations

import math
import random
from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Divisible by every tree size up to 10.
UNIT = 2520


class Combine:
    monotone = True

    def key(self, scores: Sequence[Column], size: int, rels: Sequence[str]) -> Column:
        raise NotImplementedError

    def bound(self, scores: Sequence[int], size: int, rels: Sequence[str]) -> int:
        """The same for numbers on the driver."""
        raise NotImplementedError


def _sum(xs):
    out = None
    for x in xs:
        out = x if out is None else out + x
    return F.lit(0).cast("bigint") if out is None else out


@dataclass(frozen=True)
class SumOverSize(Combine):
    """Sum of the attribute scores over the number of tuples, free ones too."""

    def weight(self, size: int) -> int:
        return UNIT // size

    def key(self, scores, size, rels):
        return _sum(scores) * F.lit(self.weight(size)).cast("bigint")

    def bound(self, scores, size, rels):
        return sum(scores) * self.weight(size)


@dataclass(frozen=True)
class SumOverLogSize(SumOverSize):
    """A milder penalty for size."""

    def weight(self, size):
        return int(UNIT / (1.0 + math.log(size)))


@dataclass(frozen=True)
class MaxOverSize(Combine):
    def key(self, scores, size, rels):
        top = F.greatest(*scores) if len(scores) > 1 else scores[0]
        return top * F.lit(UNIT // size).cast("bigint")

    def bound(self, scores, size, rels):
        return max(scores) * (UNIT // size)


@dataclass(frozen=True)
class WeightedSum(Combine):
    """Integer weights by relation; 1 where none is given."""

    weights: tuple[tuple[str, int], ...] = ()

    def key(self, scores, size, rels):
        w = dict(self.weights)
        return _sum([s * F.lit(w.get(r, 1)).cast("bigint") for s, r in zip(scores, rels)]) * F.lit(UNIT // size).cast("bigint")

    def bound(self, scores, size, rels):
        w = dict(self.weights)
        return sum(s * w.get(r, 1) for s, r in zip(scores, rels)) * (UNIT // size)


@dataclass(frozen=True)
class InverseSize(Combine):
    """Baseline: one over the size, whatever the words' scores."""

    def key(self, scores, size, rels):
        return F.lit(1_000_000 * (UNIT // size)).cast("bigint")

    def bound(self, scores, size, rels):
        return 1_000_000 * (UNIT // size)


@dataclass(frozen=True)
class MinusMax(Combine):
    """Not tuple-monotone; exists to be rejected."""

    def key(self, scores, size, rels):
        return -F.greatest(*scores) if len(scores) > 1 else -scores[0]

    def bound(self, scores, size, rels):
        return -max(scores)


def check_monotone(combine: Combine, trials: int = 500, seed: int = 7) -> bool:
    """Whether raising tuple scores never lowered a random tree's score."""
    rnd = random.Random(seed)
    for _ in range(trials):
        n = rnd.randint(1, 5)
        low = [rnd.randint(0, 5_000_000) for _ in range(n)]
        high = [x + rnd.choice((0, rnd.randint(0, 1_000_000))) for x in low]
        size, rels = n + rnd.randint(0, 3), [f"r{i}" for i in range(n)]
        if combine.bound(low, size, rels) > combine.bound(high, size, rels):
            return False
    return True


def shown(key: Column | str) -> Column:
    """A key as a score: millionths rounded down, then a plain division."""
    key = F.col(key) if isinstance(key, str) else key
    return F.floor(key / UNIT).cast("double") / F.lit(1_000_000.0)
