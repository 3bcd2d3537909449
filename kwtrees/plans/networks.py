"""Candidate networks: the joins that can connect tuple sets into answers.

A network is an unrooted tree of *sets*: scored ones (tuples that hold a query
word) and free ones (whole relations that only connect). Networks are grown on
the driver, never touching data, and identified by a canonical form.
"""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass
from functools import cached_property
from itertools import combinations

from ..catalog import Catalog


@dataclass(frozen=True)
class Link:
    """Nodes ``a`` and ``b`` joined over a foreign key that ``b`` holds."""

    a: int
    b: int
    edge: str


@dataclass(frozen=True)
class Network:
    nodes: tuple[tuple[str, str], ...]  # relation, and "*" (scored), "" (free) or a keyword subset
    links: tuple[Link, ...]

    @property
    def size(self) -> int:
        return len(self.nodes)

    @cached_property
    def scored(self) -> tuple[int, ...]:
        return tuple(i for i, (_, mark) in enumerate(self.nodes) if mark)

    def around(self, i: int) -> Iterable[tuple[int, str, bool]]:
        """(neighbour, edge, whether i holds the key) of a node."""
        for x in self.links:
            if x.a == i:
                yield x.b, x.edge, False
            if x.b == i:
                yield x.a, x.edge, True

    def _form(self, i: int, come: int = -1) -> str:
        below = sorted(f"{'>' if holds else '<'}{edge}{self._form(j, i)}" for j, edge, holds in self.around(i) if j != come)
        return f"{self.nodes[i][0]}{self.nodes[i][1]}" + (f"({','.join(below)})" if below else "")

    @cached_property
    def canon(self) -> str:
        """One text for all drawings of the tree."""
        return min(self._form(i) for i in range(self.size))

    def canonical(self) -> "Network":
        """The network with its nodes in the order of its canonical form."""
        root = min(range(self.size), key=self._form)
        order: list[int] = []

        def visit(i: int, come: int) -> None:
            order.append(i)
            for _, j in sorted((f"{'>' if holds else '<'}{edge}{self._form(j, i)}", j) for j, edge, holds in self.around(i) if j != come):
                visit(j, i)

        visit(root, -1)
        to = {old: new for new, old in enumerate(order)}
        return Network(tuple(self.nodes[i] for i in order), tuple(sorted((Link(to[x.a], to[x.b], x.edge) for x in self.links), key=lambda x: (x.a, x.b))))

    @cached_property
    def automorphisms(self) -> tuple[tuple[int, ...], ...]:
        """All relabellings but the identity under which the tree is the same."""
        have = {(x.a, x.b, x.edge) for x in self.links}
        out: list[tuple[int, ...]] = []

        def extend(image: list[int]) -> None:
            i = len(image)
            if i == self.size:
                out.append(tuple(image))
                return
            for j in range(self.size):
                if j not in image and self.nodes[i] == self.nodes[j] and all((image[x.a] if x.a < i else j, image[x.b] if x.b < i else j, x.edge) in have for x in self.links if max(x.a, x.b) == i):
                    extend([*image, j])

        extend([])
        return tuple(p for p in out if p != tuple(range(self.size)))

    def grown(self, at: int, edge: str, holds: bool, node: tuple[str, str]) -> "Network":
        new = self.size
        return Network((*self.nodes, node), (*self.links, Link(new, at, edge) if holds else Link(at, new, edge)))

    def tree(self, tids: str) -> frozenset[str]:
        """What makes a tree the same one: its tuples and the keys that join them,
        whichever of them are read as scored. ``tids``: the ids in node order."""
        ids = tids.split("|")
        return frozenset([f"{ids[x.a]}<{x.edge}<{ids[x.b]}" for x in self.links] or ids[:1])

    def leaves(self) -> list[int]:
        return [i for i in range(self.size) if sum(1 for _ in self.around(i)) <= 1]


def repeats_parent(net: Network) -> bool:
    """Whether some tuple would have two parents over one foreign key: they would
    be the same tuple."""
    held = [(x.b, x.edge) for x in net.links]
    return len(held) != len(set(held))


def generate_networks(catalog: Catalog, nonempty: Iterable[str], m: int, most: int) -> list[Network]:
    """All networks of at most ``most`` sets, of which at most ``m`` are scored,
    without free leaves and without a doubled parent; smallest first."""
    marks = {r: ("*",) for r in nonempty}
    return _grow(catalog, marks, most, lambda net: len(net.scored) <= m, lambda net: len(net.scored) + sum(not net.nodes[i][1] for i in net.leaves() if net.size > 1) <= m)


def generate_networks_by_subset(catalog: Catalog, subset_sets: Iterable[tuple[str, int]], m: int, most: int) -> list[Network]:
    """Baseline: a set for every relation and keyword subset (bit mask); a network
    must cover all words, and none of its sets may be spared."""
    full = (1 << m) - 1
    marks: dict[str, list[str]] = {}
    for rel, mask in subset_sets:
        marks.setdefault(rel, []).append(f"*{mask}")

    def masks(net: Network) -> list[int]:
        return [int(net.nodes[i][1][1:]) for i in net.scored]

    def union(xs) -> int:
        out = 0
        for x in xs:
            out |= x
        return out

    def minimal(net: Network) -> bool:
        xs = masks(net)
        return len(xs) <= m and all(union(xs[:i] + xs[i + 1 :]) != union(xs) for i in range(len(xs)))

    found = _grow(catalog, marks, most, minimal, lambda net: len(net.scored) + sum(not net.nodes[i][1] for i in net.leaves() if net.size > 1) <= m)
    return [n for n in found if union(masks(n)) == full]


def _grow(catalog: Catalog, marks, most: int, allowed, promising) -> list[Network]:
    level = {n.canon: n for r in sorted(marks) for mark in marks[r] for n in [Network(((r, mark),), ())] if allowed(n)}
    found: dict[str, Network] = {}
    for size in range(1, most + 1):
        for canon, net in level.items():
            if all(net.nodes[i][1] for i in net.leaves()):
                found.setdefault(canon, net)
        if size == most:
            break
        following: dict[str, Network] = {}
        for net in level.values():
            for i, (rel, _) in enumerate(net.nodes):
                for f, other, holds in catalog.arcs(rel):
                    for mark in ("", *marks.get(other, ())):
                        new = net.grown(i, f.edge, holds, (other, mark))
                        if not repeats_parent(new) and allowed(new) and promising(new):
                            following.setdefault(new.canon, new)
        level = following
    return sorted((n.canonical() for n in found.values()), key=lambda n: (n.size, n.canon))


def count_networks(catalog: Catalog, nonempty: list[str], m: int, most: int, by_subset: bool = False) -> int:
    """How many networks a query needs; ``by_subset`` for the baseline, with all
    subsets of the words present in every relation."""
    if by_subset:
        masks = [sum(1 << b for b in c) for n in range(1, m + 1) for c in combinations(range(m), n)]
        return len(generate_networks_by_subset(catalog, [(r, x) for r in nonempty for x in masks], m, most))
    return len(generate_networks(catalog, nonempty, m, most))


def spanning_order(net: Network, start: int) -> list[tuple[int, int, Link]]:
    """(node, the joined node it hangs on, link), in an order in which every node
    has a joined neighbour."""
    seen, out, queue = {start}, [], [start]
    while queue:
        i = queue.pop(0)
        for x in net.links:
            j = x.b if x.a == i else x.a if x.b == i else -1
            if j >= 0 and j not in seen:
                seen.add(j)
                out.append((j, i, x))
                queue.append(j)
    return out
