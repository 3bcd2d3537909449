"""Score bounds of networks, from set summaries alone."""

from __future__ import annotations

from ..functions.combine import Combine
from .networks import Network

EXHAUSTED = -(1 << 62)


def _rels(net: Network) -> list[str]:
    return [net.nodes[i][0] for i in net.scored]


def max_possible(net: Network, tops: dict[str, int], combine: Combine, extra: int = 0) -> int:
    """No tree of the network scores more. ``extra``: what free tuples may add."""
    rels = _rels(net)
    scores = [tops[r] for r in rels]
    if extra:
        scores[0] += extra
    return combine.bound(scores, net.size, rels)


def max_possible_and(net: Network, tops_by_mask: dict[str, dict[int, int]], full: int, combine: Combine) -> int:
    """Tighter, for AND: the best choice of masks that together cover all words."""
    rels = _rels(net)
    best: dict[tuple[int, ...], int] = {}
    states: dict[int, list[list[int]]] = {0: [[]]}
    for r in rels:
        following: dict[int, list[list[int]]] = {}
        for union, choices in states.items():
            for mask, top in tops_by_mask[r].items():
                for c in choices:
                    following.setdefault(union | mask, []).append([*c, top])
        states = {u: _front(cs) for u, cs in following.items()}
    return max((combine.bound(c, net.size, rels) for c in states.get(full, [])), default=EXHAUSTED)


def _front(choices: list[list[int]]) -> list[list[int]]:
    """Choices that no other one beats in every place."""
    out: list[list[int]] = []
    for c in sorted(set(map(tuple, choices)), reverse=True):
        if not any(all(x >= y for x, y in zip(o, c)) for o in out):
            out.append(list(c))
    return out


def future_bound(net: Network, heads: list[int | None], tops: list[int], combine: Combine) -> tuple[int, int]:
    """The bound on unseen trees and the scored node (by place) it comes from:
    the next unread tuple of a set with the best of the others. An exhausted set
    (None) has no next tuple."""
    rels = _rels(net)
    best, at = EXHAUSTED, -1
    for i, head in enumerate(heads):
        if head is not None:
            bound = combine.bound([head if j == i else t for j, t in enumerate(tops)], net.size, rels)
            if bound > best:
                best, at = bound, i
    return best, at
