"""Motifs searched by blocks of nodes against plain listing; each fails on the code before the change it names."""

from itertools import combinations, permutations
from random import Random

import pytest

from motif_engine.operators import adjacency, blocks, distance
from motif_engine.operators import enumerate as enum
from motif_engine.plans import catalog


@pytest.fixture(scope="module")
def graph(spark):
    """38 nodes over several blocks, ids below and above 0, with a clique of six."""
    random, ids = Random(4), [-300 + 17 * i for i in range(38)]
    pairs = {(a, b) for a, b in combinations(ids, 2) if random.random() < 0.1} | set(combinations(ids[10:16], 2))
    return pairs, spark.createDataFrame(sorted(pairs), "src long, dst long")


def listed(pairs, m):
    near = {}
    for a, b in pairs:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    forms = {frozenset(m.relabelled(p)) for p in permutations(range(m.n))}
    found = {frozenset(p) for p in pairs}
    for _ in range(m.n - 2):
        found = {s | {v} for s in found for x in s for v in near[x] if v not in s}
    return sorted(t for s in found if frozenset((i, j) for i, j in combinations(range(m.n), 2) if (t := sorted(s))[j] in near[t[i]]) in forms for t in [tuple(sorted(s))])


@pytest.mark.parametrize("name", ["triangle", "clique4", "clique5", "cycle5", "tail2_triangle", "tailed_diamond"])
def test_adjacency_lists_no_instances(graph, name, monkeypatch):
    pairs, edges = graph
    m = catalog.motif(name)
    want = {p for t in listed(pairs, m) for p in permutations(t, 2)}

    def refuse(*_, **__):
        raise AssertionError("instances were listed")

    monkeypatch.setattr(enum, "instances", refuse)
    rows = [(r.u, r.v) for r in adjacency.build(edges, m).collect()]
    assert want and len(rows) == len(set(rows)) and set(rows) == want
    # the same where sets of numbers stand for bits
    once = blocks.in_cliques(enum.oriented(edges), m.n, wide=1) if "clique" in name or m.n == 3 else blocks.in_instances(edges, m, wide=1)
    assert {(r.u, r.v) for r in once.collect()} == {(a, b) for a, b in want if a < b}


def test_five_cycles_join_no_open_paths(graph, monkeypatch):
    pairs, edges = graph
    monkeypatch.setattr(enum, "embeddings", lambda *_: pytest.fail("open paths were joined"))
    got = sorted(tuple(r.members) for r in enum.instances(edges, catalog.motif("cycle5")).collect())
    assert got and got == listed(pairs, catalog.motif("cycle5"))


def test_a_search_without_pairs_or_on_a_cut_graph_stores_no_graph(graph, monkeypatch):
    _, edges = graph
    w, sizes = adjacency.both_ways(edges), []

    def watch(df, step=distance.stored):
        sizes.append(df.columns)
        return step(df)

    monkeypatch.setattr(distance, "stored", watch)
    none = edges.sparkSession.createDataFrame([], "s long, t long")
    assert distance.pairs(w, none).isEmpty() and ["u", "v"] not in sizes
    some = edges.select(edges.src.alias("s"), edges.dst.alias("t")).limit(3)
    assert {r.dist for r in distance.pairs(distance.cut(w), some).collect()} == {1} and ["u", "v"] not in sizes
