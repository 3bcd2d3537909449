"""Keyword queries."""

from __future__ import annotations

import re
from dataclasses import dataclass

_WORD = re.compile(r"[^\W_]+")


@dataclass(frozen=True)
class KeywordQuery:
    """Words, number of answers, AND or OR, and the largest tree size."""

    terms: tuple[str, ...]
    k: int = 10
    semantics: str = "or"
    most: int = 4

    def __post_init__(self):
        if self.semantics not in ("or", "and"):
            raise ValueError("semantics is 'or' or 'and'")
        if len(self.terms) > 63:
            raise ValueError("at most 63 words")

    @property
    def m(self) -> int:
        return len(self.terms)

    @property
    def full(self) -> int:
        return (1 << self.m) - 1


def parse(text: str, **options) -> KeywordQuery:
    """The analyzer's tokens of a query text, repeated words dropped."""
    return KeywordQuery(tuple(dict.fromkeys(_WORD.findall(text.lower()))), **options)
