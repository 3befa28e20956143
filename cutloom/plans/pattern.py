"""Pattern graphs: small, connected, undirected; kept on the driver."""

from __future__ import annotations

import re
from dataclasses import dataclass
from functools import cached_property

MAX_VERTICES = 8


@dataclass(frozen=True)
class Pattern:
    """Vertices 0..n-1 and sorted edge tuples."""

    n: int
    edges: tuple[tuple[int, int], ...]
    name: str = ""

    @classmethod
    def from_edges(cls, edges, name: str = "") -> Pattern:
        """From pairs of any hashable, sortable labels; vertices are numbered by sorted label."""
        pairs = {tuple(sorted(e)) for e in edges}
        labels = {v: i for i, v in enumerate(sorted({v for e in pairs for v in e}))}
        own = cls(len(labels), tuple(sorted((labels[a], labels[b]) for a, b in pairs)), name)
        own.check()
        return own

    @classmethod
    def parse(cls, text: str, name: str = "") -> Pattern:
        """From "a-b, b-c" or, with one digit a vertex, "01 12 02"."""
        pairs = re.findall(r"(\w+)\s*-\s*(\w+)", text) or [(t[0], t[1]) for t in re.findall(r"\b\d\d\b", text)]
        return cls.from_edges(pairs, name)

    def check(self) -> None:
        if not 2 <= self.n <= MAX_VERTICES:
            raise ValueError(f"a pattern has 2 to {MAX_VERTICES} vertices, not {self.n}")
        if any(a == b for a, b in self.edges):
            raise ValueError("a pattern has no loops")
        if len(self.reach(0)) < self.n:
            raise ValueError("a pattern is connected: an instance of it crosses partitions only if an edge of it does")

    @cached_property
    def neighbours(self) -> tuple[frozenset[int], ...]:
        return tuple(frozenset(b if a == v else a for a, b in self.edges if v in (a, b)) for v in range(self.n))

    def adjacent(self, a: int, b: int) -> bool:
        return b in self.neighbours[a]

    def reach(self, v: int) -> dict[int, int]:
        """Distance of every vertex that can be reached from v."""
        dist, queue = {v: 0}, [v]
        for u in queue:
            for w in sorted(self.neighbours[u] - dist.keys()):
                dist[w] = dist[u] + 1
                queue.append(w)
        return dist

    def span(self, v: int) -> int:
        """Largest distance from v."""
        return max(self.reach(v).values())

    @property
    def diameter(self) -> int:
        return max(self.span(v) for v in range(self.n))


# The pattern catalogue, edges as pairs of digits.
_EDGES = {
    "triangle": "01 12 02",
    "path4": "01 12 23",
    "star3": "01 02 03",
    "square": "01 12 23 03",
    "tailed_triangle": "01 12 02 23",
    "diamond": "01 12 23 03 02",
    "k4": "01 02 03 12 13 23",
    "pentagon": "01 12 23 34 04",
    "house": "01 12 23 03 04 14",
    "bowtie": "01 02 12 03 04 34",
    "k23": "02 03 04 12 13 14",
    "gem": "01 02 03 04 12 23 34",
    "wheel4": "01 02 03 04 12 23 34 14",
    "k5_minus_edge": "02 03 04 12 13 14 23 24 34",
    "k5": "01 02 03 04 12 13 14 23 24 34",
    "double_square": "01 12 23 03 24 45 35",
    "prism": "01 12 02 34 45 35 03 14 25",
}
CATALOGUE: dict[str, Pattern] = {name: Pattern.parse(text, name) for name, text in _EDGES.items()}


def pattern(p: Pattern | str) -> Pattern:
    """A catalogue name, an edge text, or a pattern itself."""
    return p if isinstance(p, Pattern) else CATALOGUE[p] if p in CATALOGUE else Pattern.parse(p)


def connected_patterns(n: int) -> list[Pattern]:
    """All connected patterns of n vertices up to isomorphism (n <= 5), for motif counts."""
    from itertools import combinations, permutations

    pairs, seen, out = list(combinations(range(n), 2)), set(), []
    for k in range(n - 1, len(pairs) + 1):
        for edges in combinations(pairs, k):
            form = min(tuple(sorted(tuple(sorted((m[a], m[b]))) for a, b in edges)) for m in permutations(range(n)))
            p = Pattern(n, form)
            if form not in seen and len(p.reach(0)) == n:
                seen.add(form)
                out.append(Pattern(n, form, next((q.name for q in CATALOGUE.values() if q.n == n and min(tuple(sorted(tuple(sorted((m[a], m[b]))) for a, b in q.edges)) for m in permutations(range(n))) == form), f"p{n}_{len(out)}")))
    return out
