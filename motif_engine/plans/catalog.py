"""Motif patterns: all connected graphs of two to five nodes, families, and names for the well-known ones."""

from __future__ import annotations

from dataclasses import dataclass
from functools import cache
from itertools import combinations, permutations

Edge = tuple[int, int]


@dataclass(frozen=True)
class Motif:
    name: str
    n: int
    edges: frozenset[Edge]

    def adjacent(self, a: int, b: int) -> bool:
        return (min(a, b), max(a, b)) in self.edges

    def neighbours(self, a: int) -> list[int]:
        return [b for b in range(self.n) if b != a and self.adjacent(a, b)]

    def distances(self, root: int) -> list[int]:
        far, ring = {root: 0}, [root]
        while ring:
            ring = [b for a in ring for b in self.neighbours(a) if b not in far and not far.update({b: far[a] + 1})]
        return [far.get(a, -1) for a in range(self.n)]

    @property
    def connected(self) -> bool:
        return -1 not in self.distances(0)

    @property
    def diameter(self) -> int:
        return max(max(self.distances(a)) for a in range(self.n))

    def relabelled(self, to: tuple[int, ...]) -> frozenset[Edge]:
        return frozenset((min(to[a], to[b]), max(to[a], to[b])) for a, b in self.edges)

    def automorphisms(self) -> list[tuple[int, ...]]:
        return [p for p in permutations(range(self.n)) if self.relabelled(p) == self.edges]

    def canonical(self) -> tuple[Edge, ...]:
        return min(tuple(sorted(self.relabelled(p))) for p in permutations(range(self.n)))


def pattern(name: str, *pairs: Edge) -> Motif:
    return Motif(name, 1 + max(max(p) for p in pairs), frozenset((min(p), max(p)) for p in pairs))


def clique(i: int) -> Motif:
    return pattern({2: "edge", 3: "triangle"}.get(i, f"clique{i}"), *combinations(range(i), 2))


def cycle(i: int) -> Motif:
    return pattern("triangle" if i == 3 else f"cycle{i}", *[(a, (a + 1) % i) for a in range(i)])


def star(i: int) -> Motif:
    """A centre with i - 1 leaves."""
    return pattern({2: "edge", 3: "wedge"}.get(i, f"star{i}"), *[(0, a) for a in range(1, i)])


def path(i: int) -> Motif:
    return pattern({2: "edge", 3: "wedge"}.get(i, f"path{i}"), *[(a, a + 1) for a in range(i - 1)])


_NAMED = [
    clique(2), star(3), clique(3), clique(4), clique(5), cycle(4), cycle(5), star(4), star(5), path(4), path(5),
    pattern("tailed_triangle", (0, 1), (1, 2), (0, 2), (2, 3)),
    pattern("diamond", (0, 1), (0, 2), (0, 3), (1, 2), (1, 3)),
    pattern("tail2_triangle", (0, 1), (1, 2), (0, 2), (2, 3), (3, 4)),
    pattern("tailed_diamond", (0, 1), (0, 2), (0, 3), (1, 2), (1, 3), (2, 4)),
    pattern("bow_tie", (0, 1), (0, 2), (1, 2), (0, 3), (0, 4), (3, 4)),
    pattern("house", (0, 1), (1, 2), (2, 3), (0, 3), (0, 4), (1, 4)),
    pattern("bull", (0, 1), (0, 2), (1, 2), (0, 3), (1, 4)),
]


@cache
def motifs(max_nodes: int = 5) -> tuple[Motif, ...]:
    """All connected patterns, by size and number of edges; unnamed ones are called by size, edges and order."""
    names = {(m.n, m.canonical()): m for m in _NAMED}
    found: list[Motif] = []
    for n in range(2, max_nodes + 1):
        pairs, seen = list(combinations(range(n), 2)), {}
        for k in range(n - 1, len(pairs) + 1):
            for some in combinations(pairs, k):
                m = Motif("", n, frozenset(some))
                if m.connected:
                    seen.setdefault(m.canonical(), m)
        for i, key in enumerate(sorted(seen, key=lambda e: (len(e), e))):
            found.append(names.get((n, key), Motif(f"m{n}_{len(key)}_{i}", n, frozenset(key))))
    return tuple(found)


def motif(name: str) -> Motif:
    for m in (*_NAMED, *motifs(5)):
        if m.name == name:
            return m
    raise KeyError(name)


def quasi_cliques(n: int, least_degree: int = 3) -> list[Motif]:
    """Patterns of n nodes in which every node has at least ``least_degree`` neighbours."""
    return [m for m in motifs(n) if m.n == n and min(len(m.neighbours(a)) for a in range(n)) >= least_degree]


#: The seven patterns of the index example; the fifth and seventh are stand-ins for drawings that the text lacks.
INDEXED = ("edge", "wedge", "triangle", "tailed_triangle", "diamond", "tail2_triangle", "tailed_diamond")


def as_rows(found=None) -> list[tuple]:
    """(motif_id, name, h, n_edges, edges, diameter) for spark.createDataFrame."""
    return [(i, m.name, m.n, len(m.edges), [(a, b) for a, b in sorted(m.edges)], m.diameter) for i, m in enumerate(found or motifs())]


SCHEMA = "motif_id INT, name STRING, h INT, n_edges INT, edges ARRAY<STRUCT<a: INT, b: INT>>, diameter INT"
