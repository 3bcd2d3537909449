import pytest

from kwtrees.catalog import BIBLIO, COMPLAINTS, TPCH
from kwtrees.plans.networks import Link, Network, count_networks, generate_networks, repeats_parent


@pytest.mark.parametrize("catalog,rels,m,counts", [
    (BIBLIO, ("supplier",), 2, (1, 1, 2, 2)),
    (BIBLIO, ("supplier", "part"), 2, (5, 5, 16, 16)),
    (TPCH, ("part",), 2, (1, 1, 3, 3)),
    (TPCH, ("part", "customer"), 2, (3, 4, 8, 11)),
    (TPCH, ("part", "customer"), 3, (3, 5, 9, 16)),
    (TPCH, ("part", "customer", "supplier"), 3, (7, 13, 28, 58)),
])
def test_counts(catalog, rels, m, counts):
    assert tuple(count_networks(catalog, list(rels), m, most) for most in (3, 4, 5, 6)) == counts


def test_subset_baseline_explodes():
    rels = ["part", "customer", "supplier"]
    assert [count_networks(TPCH, rels, m, 3, True) for m in (2, 3, 4)] == [9, 39, 153]
    assert count_networks(TPCH, rels, 3, 4, True) == 71


def test_five_networks_of_the_worked_example():
    assert len(generate_networks(COMPLAINTS, ("notes", "part"), 2, 3)) == 5


def test_pruning_rules():
    nets = generate_networks(TPCH, ("part", "customer"), 2, 6)
    assert all(len(n.scored) <= 2 for n in nets)                       # no more scored sets than words
    assert all(n.nodes[i][1] for n in nets for i in n.leaves())         # no free leaf
    assert not any(repeats_parent(n) for n in nets)                     # no two parents over one key
    double = Network((("notes", ""), ("part", "*"), ("part", "*")), (Link(1, 0, "np"), Link(2, 0, "np")))
    assert repeats_parent(double)


def test_two_keys_to_one_parent_are_not_a_repeat():
    cites = Network((("part_refs", ""), ("part", "*"), ("part", "*")), (Link(1, 0, "rf"), Link(2, 0, "rt")))
    assert not repeats_parent(cites)
    assert cites.automorphisms == ()


def test_canonical_form_and_automorphisms():
    a = Network((("customer", "*"), ("nation", ""), ("customer", "*")), (Link(1, 0, "cn"), Link(1, 2, "cn")))
    b = Network((("nation", ""), ("customer", "*"), ("customer", "*")), (Link(0, 2, "cn"), Link(0, 1, "cn")))
    assert a.canon == b.canon and a.canonical() == b.canonical()
    assert len(a.automorphisms) == 1
