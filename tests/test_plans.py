"""Patterns, symmetry, plans and costs; no Spark."""

import random
from itertools import combinations, permutations

import pytest

from cutloom.plans.cost import GraphStats, last_level_share, plan_space, sharing_score, signature
from cutloom.plans.pattern import CATALOGUE, Pattern, connected_patterns
from cutloom.plans.planner import anchor_constraints, connected_orders, full_constraints, plan_inter, plan_intra, strict_image, whole_groups
from cutloom.plans.symmetry import automorphisms, edge_orbits, order_constraints, stabiliser

# automorphisms, edge orbit sizes, diameter
KNOWN = {
    "triangle": (6, [3], 1), "path4": (2, [1, 2], 3), "star3": (6, [3], 2), "square": (8, [4], 2), "tailed_triangle": (2, [1, 1, 2], 2), "diamond": (4, [1, 4], 2),
    "k4": (24, [6], 1), "pentagon": (10, [5], 2), "house": (2, [1, 1, 2, 2], 2), "bowtie": (8, [2, 4], 2), "k23": (12, [6], 2), "gem": (2, [1, 2, 2, 2], 2),
    "wheel4": (8, [4, 4], 2), "k5_minus_edge": (12, [3, 6], 2), "k5": (120, [10], 1), "double_square": (4, [1, 2, 4], 3), "prism": (12, [3, 6], 2),
}


@pytest.mark.parametrize("name", KNOWN)
def test_catalogue(name):
    p, (aut, orbits, diameter) = CATALOGUE[name], KNOWN[name]
    assert len(automorphisms(p)) == aut
    assert sorted(len(o) for o in edge_orbits(p)) == orbits
    assert p.diameter == diameter
    assert len(plan_inter(p, GraphStats()).groups) == len(orbits)


def test_plan_space():
    assert plan_space(CATALOGUE["triangle"]) == 8
    assert plan_space(CATALOGUE["diamond"]) == 1024
    assert plan_space(CATALOGUE["k4"]) == 4096


@pytest.mark.parametrize("text", ["01 23", "00", "01 12 23 34 45 56 67 78"])
def test_bad_patterns(text):
    with pytest.raises(ValueError):
        Pattern.parse(text)


def test_parse_labels():
    assert Pattern.parse("a-b, b-c, a-c").edges == CATALOGUE["triangle"].edges


def test_motifs():
    assert [len(connected_patterns(n)) for n in (2, 3, 4)] == [1, 2, 6]


def test_prefix_groups_of_the_worked_example():
    plan = plan_inter(CATALOGUE["diamond"], GraphStats())
    assert [len(level) for level in plan.prefix_levels()] == [1, 1, 1, 2]
    assert sorted(len(g.orders) for g in plan.groups) == [1, 4]
    assert sharing_score(CATALOGUE["diamond"], plan.orders) == 5


@pytest.mark.parametrize("name", ["diamond", "house", "gem", "prism"])
def test_images_are_strictly_equivalent(name):
    p = CATALOGUE[name]
    for orbit in edge_orbits(p):
        order = connected_orders(p, orbit[0])[0]
        for e in orbit:
            image = strict_image(p, order, e)
            assert signature(p, image) == signature(p, order) and set(image[:2]) == set(e)


def test_only_equivalent_edges_share_whole_orders():
    p = CATALOGUE["house"]
    orders = [connected_orders(p, e)[0] for e in p.edges]
    assert len(whole_groups(p, orders)) >= len(edge_orbits(p))


@pytest.mark.parametrize("name", ["triangle", "square", "diamond", "tailed_triangle"])
def test_heuristic_bound_and_order_of_searches(name):
    p, stats = CATALOGUE[name], GraphStats()
    best, greedy, ours = plan_inter(p, stats, "prefix", "exhaustive"), plan_inter(p, stats, "prefix", "greedy"), plan_inter(p, stats, "prefix")
    assert best.cost <= greedy.cost + 1e-6 and best.cost <= ours.cost + 1e-6
    orbit = plan_inter(p, stats)
    assert best.cost / orbit.cost >= last_level_share(p, orbit.orders, stats) - 1e-9
    assert ours.cost <= orbit.cost <= plan_inter(p, stats, "none").cost


def test_exhaustive_is_guarded():
    with pytest.raises(ValueError):
        plan_inter(CATALOGUE["k5_minus_edge"], GraphStats(), "prefix", "exhaustive", limit=10)


def _brute(p, adj, n):
    return [m for m in permutations(range(n), p.n) if all(m[b] in adj[m[a]] for a, b in p.edges)]


@pytest.mark.parametrize("name", ["triangle", "square", "diamond", "tailed_triangle", "k4", "house", "bowtie"])
def test_constraints_leave_one_row_per_subgraph(name):
    rng, p = random.Random(4), CATALOGUE[name]
    adj = {v: set() for v in range(8)}
    for a, b in combinations(range(8), 2):
        if rng.random() < 0.6:
            adj[a].add(b)
            adj[b].add(a)
    found = _brute(p, adj, 8)
    kept = [m for m in found if all(m[a] < m[b] for a, b in full_constraints(p))]
    assert len(kept) * len(automorphisms(p)) == len(found)
    for orbit in edge_orbits(p):
        order = connected_orders(p, orbit[0])[0]
        rules = anchor_constraints(p, order)
        group = stabiliser(p, orbit[0])
        assert len(group) * len(orbit) == len(automorphisms(p))
        assert sum(all(m[a] < m[b] for a, b in rules) for m in found) * len(group) == len(found)
    assert order_constraints((tuple(range(p.n)),)) == []


def test_intra_order_is_connected():
    for p in CATALOGUE.values():
        if p.n <= 5:
            assert plan_intra(p, GraphStats()) in connected_orders(p)
