"""Automorphisms of a pattern, orbits, and the order constraints that leave one row per subgraph."""

from __future__ import annotations

from functools import lru_cache

from .pattern import Pattern

Permutation = tuple[int, ...]


@lru_cache(maxsize=512)
def automorphisms(p: Pattern) -> tuple[Permutation, ...]:
    """All vertex permutations that keep the edges, grown vertex by vertex so that dead ends are cut early."""
    out: list[Permutation] = []

    def grow(image: tuple[int, ...]) -> None:
        v = len(image)
        if v == p.n:
            out.append(image)
            return
        for w in range(p.n):
            if w not in image and len(p.neighbours[w]) == len(p.neighbours[v]) and all(p.adjacent(u, v) == p.adjacent(image[u], w) for u in range(v)):
                grow((*image, w))

    grow(())
    return tuple(out)


def vertex_orbits(p: Pattern) -> list[tuple[int, ...]]:
    return sorted({tuple(sorted({a[v] for a in automorphisms(p)})) for v in range(p.n)})


def edge_image(a: Permutation, edge: tuple[int, int]) -> tuple[int, int]:
    x, y = a[edge[0]], a[edge[1]]
    return (x, y) if x < y else (y, x)


@lru_cache(maxsize=512)
def edge_orbits(p: Pattern) -> tuple[tuple[tuple[int, int], ...], ...]:
    """Classes of exchangeable edges, either way round; in the order of their first edges."""
    return tuple(sorted({tuple(sorted({edge_image(a, e) for a in automorphisms(p)})) for e in p.edges}))


def orbit_of(p: Pattern, edge: tuple[int, int]) -> tuple[tuple[int, int], ...]:
    return next(o for o in edge_orbits(p) if tuple(sorted(edge)) in o)


def stabiliser(p: Pattern, edge: tuple[int, int] | None = None) -> tuple[Permutation, ...]:
    """The automorphisms that keep an edge as a set; all of them without an edge."""
    return tuple(a for a in automorphisms(p) if edge is None or edge_image(a, edge) == tuple(sorted(edge)))


def order_constraints(group: tuple[Permutation, ...]) -> list[tuple[int, int]]:
    """Pairs (v, w), read x_v < x_w, that exactly one member of each class of images satisfies.

    A chain: v stays below the other members of its orbit, then is fixed, and the group shrinks.
    """
    out, left = [], group
    for v in range(len(group[0])):
        out += [(v, w) for w in sorted({a[v] for a in left} - {v})]
        left = tuple(a for a in left if a[v] == v)
    return out
