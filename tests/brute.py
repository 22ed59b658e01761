"""Plain-Python versions for small graphs."""

from itertools import combinations, permutations

FX1 = [(1, 2), (1, 3), (2, 3), (1, 4), (2, 4), (4, 6), (4, 7), (6, 7), (6, 8), (7, 8), (6, 9), (8, 9)]
FX2 = [e for e in FX1 if e != (4, 7)]
FX3 = [(0, 3), (0, 4), (1, 4), (1, 5), (3, 5), (5, 6), (0, 7), (2, 7), (4, 7), (5, 7)]


def induced(edges, motif):
    links = {frozenset(e) for e in edges}
    nodes = sorted({a for e in edges for a in e})
    found = set()
    for some in combinations(nodes, motif.n):
        inner = {frozenset(p) for p in combinations(some, 2)} & links
        if len(inner) == len(motif.edges) and any({frozenset((p[a], p[b])) for a, b in motif.edges} == inner for p in permutations(some)):
            found.add(some)
    return found


def chain_distance(instances, s, t):
    """Shortest chain by search over the instances themselves."""
    if s == t:
        return 0
    ring = [m for m in instances if s in m]
    seen, d = set(ring), 1
    while ring:
        if any(t in m for m in ring):
            return d
        ring = [m for m in instances if m not in seen and any(set(m) & set(r) for r in ring)]
        seen |= set(ring)
        d += 1
    return None


def random_graph(n, m, seed):
    import random

    r = random.Random(seed)
    pairs = list(combinations(range(n), 2))
    return sorted(r.sample(pairs, m))
