"""Pairs searched level by level and with all of a small graph in every task."""

from collections import deque

import numpy as np

from motif_engine.operators import distance
from motif_engine.sources.io import both_ways


def far(near: dict[int, set[int]], s: int) -> dict[int, int]:
    dist, ring = {s: 0}, deque([s])
    while ring:
        a = ring.popleft()
        for b in near.get(a, ()):
            if b not in dist:
                dist[b] = dist[a] + 1
                ring.append(b)
    return dist


def made() -> tuple[list, list]:
    random = np.random.default_rng(3)
    edges = {(int(min(a, b)), int(max(a, b))) for a, b in random.integers(-40, 200, (260, 2)) if a != b}
    edges |= {(1000 + i, 1001 + i) for i in range(40)}  # a long path
    pairs = [(int(a), int(b)) for a, b in random.integers(-45, 205, (300, 2))] + [(1000, 1040), (1000, 1039), (1003, 5), (7, 7), (9999, 9999), (9999, 3), (1000, 1040)]
    return sorted(edges), pairs


def test_pairs_of_a_small_graph_need_no_steps(spark, monkeypatch):
    edges, wanted = made()
    near: dict[int, set[int]] = {}
    for a, b in edges:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    w, asked = both_ways(spark.createDataFrame(edges, "src long, dst long")), spark.createDataFrame([*wanted, (None, 3)], "s long, t long")
    steps = []
    put = distance.stored
    monkeypatch.setattr(distance, "stored", lambda df: steps.append(1) or put(df))
    rows = distance.pairs(w, asked).collect()
    assert len(steps) <= 1, "a small graph was searched by stored steps"
    assert sorted((r.s, r.t, r.dist, r.reachable) for r in rows if r.s is not None) == sorted(((s, t, far(near, s).get(t), t in far(near, s)) for s, t in wanted), key=lambda x: x[:2])
    assert [(r.t, r.dist, r.reachable) for r in rows if r.s is None] == [(3, None, False)]
    least = {(r.s, r.t): r.dist for r in distance.pairs(w, asked, 3).collect()}
    assert all(least[s, t] == (d if (d := far(near, s).get(t)) is not None and d <= 3 else None) for s, t in wanted)
    assert not any(r.reachable for r in distance.pairs(w.filter("false"), asked.filter("s <> t")).collect())


def test_pairs_of_a_large_graph_are_searched_by_steps(spark, monkeypatch):
    edges, wanted = made()
    edges, wanted = [(a, b) for a, b in edges if a < 1012], [(s, t) for s, t in wanted if max(s, t) < 1012]
    w, asked = both_ways(spark.createDataFrame(edges, "src long, dst long")), spark.createDataFrame(wanted, "s long, t long")
    key = lambda r: (r.s, r.t)
    held = sorted(distance.pairs(w, asked).collect(), key=key)
    monkeypatch.setattr(distance, "HELD", 0)
    assert sorted(distance.pairs(w, asked).collect(), key=key) == held
