"""Motif orbits, their layers, and growth plans: which joins make a rooted shape from its parent, each instance once."""

from __future__ import annotations

from collections.abc import Iterable, Sequence
from dataclasses import dataclass
from functools import cache
from itertools import combinations, permutations

from .catalog import Motif


@dataclass(frozen=True)
class Shape:
    """A rooted pattern: node 0 is the seed, nodes are numbered by falling closeness to it."""

    pattern: Motif

    @property
    def n(self) -> int:
        return self.pattern.n

    @property
    def layers(self) -> list[int]:
        return self.pattern.distances(0)

    @property
    def depth(self) -> int:
        return max(self.layers)

    @property
    def key(self) -> tuple:
        """Equal for shapes that differ in numbering only."""
        rest = range(1, self.n)
        return self.n, min(tuple(sorted(self.pattern.relabelled((0, *p)))) for p in permutations(rest))

    def within(self, layer: int) -> Shape:
        """The part at most ``layer`` steps from the seed."""
        keep = [a for a, d in enumerate(self.layers) if d <= layer]
        assert keep == list(range(len(keep)))
        return standard(Shape(Motif("", len(keep), frozenset(e for e in self.pattern.edges if e[1] < len(keep)))))

    def symmetries(self) -> list[tuple[int, ...]]:
        """Relabellings that keep the pattern and the seed."""
        return [p for p in self.pattern.automorphisms() if p[0] == 0]


@cache
def _standard(key: tuple) -> Shape:
    n, edges = key
    shape = Shape(Motif("", n, frozenset(edges)))
    order = sorted(range(n), key=lambda a: (shape.layers[a], a))
    to = tuple(order.index(a) for a in range(n))
    return Shape(Motif("", n, shape.pattern.relabelled(to)))


def standard(shape: Shape) -> Shape:
    """The same rooted pattern in one fixed numbering, layer by layer."""
    return _standard(shape.key)


@dataclass(frozen=True)
class Orbit:
    motif: Motif
    number: int
    seed: int
    size: int
    shape: Shape

    @property
    def depth(self) -> int:
        return self.shape.depth


@cache
def detect(m: Motif) -> tuple[Orbit, ...]:
    """One orbit for each class of exchangeable nodes, in order of depth, then of the smallest node."""
    classes: dict[int, set[int]] = {}
    maps = m.automorphisms()
    for a in range(m.n):
        classes.setdefault(min(p[a] for p in maps), set()).add(a)
    found = []
    for a, members in classes.items():
        order = sorted(range(m.n), key=lambda b: (m.distances(a)[b], b))
        to = tuple(order.index(b) for b in range(m.n))
        found.append((m.distances(a), a, len(members), standard(Shape(Motif("", m.n, m.relabelled(to))))))
    found.sort(key=lambda f: (max(f[0]), f[1]))
    return tuple(Orbit(m, i, seed, size, shape) for i, (_, seed, size, shape) in enumerate(found))


def swaps(m: Motif) -> set[frozenset[int]]:
    """Pairs of nodes that one edge-preserving map exchanges; the orbit definition asks for exactly these."""
    return {frozenset((a, b)) for p in m.automorphisms() for a in range(m.n) for b in range(m.n) if p[a] == b and p[b] == a}


def topmost(m: Motif) -> Orbit:
    """The orbit nearest to the top of the lattice: fewest layers."""
    return detect(m)[0]


@dataclass(frozen=True)
class Step:
    """Adding pattern node ``new``: reach it from ``source``; it must (not) touch these nodes, and come after those in id order."""

    new: int
    source: int
    touch: tuple[int, ...]
    avoid: tuple[int, ...]
    above: tuple[int, ...]


def _orders(parts: list[tuple[int, ...]]) -> list[tuple[int, int]]:
    """Order constraints (small, large) that leave one labelling of each class under a group of relabellings."""
    out, group = [], [p for p in parts]
    while len(group) > 1:
        moved = min(a for a in range(len(group[0])) if any(p[a] != a for p in group))
        out += [(moved, b) for b in sorted({p[moved] for p in group}) if b != moved]
        group = [p for p in group if p[moved] == moved]
    return out


def whole_plan(m: Motif) -> tuple[Motif, list[Step]]:
    """A numbering in which each node touches an earlier one, densest first, and steps that find each instance once."""
    order = [max(range(m.n), key=lambda a: len(m.neighbours(a)))]
    while len(order) < m.n:
        order.append(max((a for a in range(m.n) if a not in order and any(m.adjacent(a, b) for b in order)), key=lambda a: (sum(m.adjacent(a, b) for b in order), len(m.neighbours(a)))))
    to = tuple(order.index(a) for a in range(m.n))
    numbered = Motif(m.name, m.n, m.relabelled(to))
    less = _orders(numbered.automorphisms())
    return numbered, [_step(numbered, a, less) for a in range(1, m.n)]


def _step(m: Motif, new: int, less: Iterable[tuple[int, int]], sources: Iterable[int] | None = None) -> Step:
    near = [b for b in range(new) if m.adjacent(b, new)]
    source = next(b for b in (sources if sources is not None else near) if b in near)
    return Step(new, source, tuple(b for b in near if b != source), tuple(b for b in range(new) if b not in near), tuple(a for a, b in less if b == new))


@dataclass(frozen=True)
class Growth:
    """One way in which a child hangs on its parent's stored numbering: steps for the new nodes, then the child's numbering."""

    steps: tuple[Step, ...]
    to_child: tuple[int, ...]


@cache
def growth(child: Shape) -> tuple[Shape, tuple[Growth, ...]]:
    """Parent (all but the last layer) and the growths that together find each instance of the child once.

    A parent instance is stored in one numbering; the child may hang on any of the numberings that the parent's
    symmetries allow, so each different way is a growth. Nodes of the new layer are reached from the nodes of the layer
    before by a cover of as few edges as possible; nodes that may be exchanged are ordered by id.
    """
    d, n = child.depth, child.n
    old = [a for a, x in enumerate(child.layers) if x < d]
    k = len(old)
    inner = Motif("", k, frozenset(e for e in child.pattern.edges if e[1] < k))
    parent = standard(Shape(inner)) if k > 1 else Shape(Motif("", 1, frozenset()))
    fits = [p for p in permutations(range(k)) if p[0] == 0 and inner.relabelled(p) == parent.pattern.edges] if k > 1 else [(0,)]
    found: dict[frozenset, Growth] = {}
    for p in fits:
        to = (*p, *range(k, n))
        numbered = child.pattern.relabelled(to)
        loose = min((tuple(sorted(Motif("", n, numbered).relabelled((*range(k), *q)))) for q in permutations(range(k, n))), default=())
        if frozenset(loose) in found:
            continue
        m = Motif("", n, frozenset(loose))
        fixed = [q for q in m.automorphisms() if q[:k] == tuple(range(k))]
        last = [a for a in range(k) if parent.layers[a] == d - 1]
        cover = _cover(m, last, range(k, n))
        steps = tuple(_step(m, a, _orders(fixed), [cover[a], *last]) for a in range(k, n))
        back = next(q for q in permutations(range(n)) if q[0] == 0 and m.relabelled(q) == child.pattern.edges)
        found[frozenset(loose)] = Growth(steps, back)
    return parent, tuple(found.values())


def _cover(m: Motif, last: list[int], new: Iterable[int]) -> dict[int, int]:
    """For each new node the node of the last layer it is reached from, using as few of those as possible."""
    new = list(new)
    for size in range(1, len(last) + 1):
        for some in combinations(last, size):
            if all(any(m.adjacent(a, b) for a in some) for b in new):
                return {b: next(a for a in some if m.adjacent(a, b)) for b in new}
    raise ValueError("a new node touches no node of the last layer")


def expansion_plan(child: Shape) -> list[tuple[int, int]]:
    """(node of the last layer, nodes it adds) for the first growth: the expansive nodes and their degrees."""
    _, ways = growth(child)
    used: dict[int, int] = {}
    for s in ways[0].steps:
        used[s.source] = used.get(s.source, 0) + 1
    return sorted(used.items())


@dataclass(frozen=True)
class LatticeNode:
    number: int
    shape: Shape
    parent: int | None
    before: int | None
    orbits: tuple[tuple[str, int], ...]


def lattice(found: Iterable[Motif]) -> list[LatticeNode]:
    """All shapes that the motifs' orbits pass through, parents first; siblings in order of edges, each naming the one before."""
    uses: dict[Shape, list[tuple[str, int]]] = {}
    for m in found:
        for o in detect(m):
            for layer in range(1, o.depth + 1):
                uses.setdefault(o.shape.within(layer), [])
            uses[o.shape.within(o.depth)].append((m.name, o.number))
    order = sorted(uses, key=lambda s: (s.depth, len(s.pattern.edges), s.n, s.key))
    number = {s: i for i, s in enumerate(order)}
    last: dict[int | None, int] = {}
    out = []
    for s in order:
        parent = number[s.within(s.depth - 1)] if s.depth > 1 else None
        out.append(LatticeNode(number[s], s, parent, last.get(parent), tuple(uses[s])))
        last[parent] = number[s]
    return out


def contains(shape: Shape, smaller: Shape) -> bool:
    """Whether ``smaller`` is a shape of the same depth that ``shape`` holds whole: seed on seed, layer on layer, induced."""
    if smaller.depth != shape.depth or smaller.n >= shape.n:
        return False
    a, b = shape.pattern, smaller.pattern
    for some in permutations(range(1, a.n), b.n - 1):
        at = (0, *some)
        if all(shape.layers[at[i]] == smaller.layers[i] for i in range(b.n)) and all(a.adjacent(at[i], at[j]) == b.adjacent(i, j) for i in range(b.n) for j in range(i)):
            return True
    return False


@cache
def widening(shape: Shape, sibling: Shape) -> tuple[tuple[Growth, ...], frozenset[int]]:
    """Ways to reach ``shape`` from the stored rows of a sibling that lacks one node of its last layer, and the nodes
    that a sibling may lack. No ways where the sibling is not contained or lacks more.

    An instance is met once for each of those nodes, so it is taken where the node added has the smallest id of them.
    """
    if sibling.n != shape.n - 1 or not contains(shape, sibling):
        return (), frozenset()
    a, b, s = shape.pattern, sibling.pattern, sibling.n
    found: dict[frozenset[int], Growth] = {}
    lacking = set()
    for some in permutations(range(1, a.n), s - 1):
        at = (0, *some)
        if any(shape.layers[at[i]] != sibling.layers[i] for i in range(s)) or any(a.adjacent(at[i], at[j]) != b.adjacent(i, j) for i in range(s) for j in range(i)):
            continue
        (left,) = set(range(a.n)) - set(at)
        lacking.add(left)
        near = [i for i in range(s) if a.adjacent(at[i], left)]
        step = Step(s, near[0], tuple(near[1:]), tuple(i for i in range(s) if i not in near), ())
        found.setdefault(frozenset(near), Growth((step,), (*at, left)))
    return tuple(found.values()), frozenset(lacking)


def choose_source(node: LatticeNode, counts: dict[int | None, int], nodes: Sequence[LatticeNode] = ()) -> int | None:
    """Of the parent and the sibling before, the stored shape with fewer rows; a sibling serves only if ``widening`` starts from it."""
    sibling = next((n for n in nodes if n.number == node.before), None)
    if sibling is None or not widening(node.shape, sibling.shape)[0] or counts.get(node.before, 1 << 62) >= counts.get(node.parent, 0):
        return node.parent
    return node.before
