"""Searches with the whole graph in every task give what the searches by stored steps give, and store no steps."""

import numpy as np
import pytest

from motif_engine.operators import distance, held
from motif_engine.sources.io import both_ways


@pytest.fixture
def made(spark):
    random = np.random.default_rng(5)
    edges = {(int(min(a, b)), int(max(a, b))) for a, b in random.integers(-30, 60, (160, 2)) if a != b}
    edges |= {(500 + i, 501 + i) for i in range(4)} | {(900, 901 + i) for i in range(150)}
    return both_ways(spark.createDataFrame(sorted(edges), "src long, dst long")), spark.createDataFrame([(i,) for i in range(-30, 70, 2)] + [(503,), (900,), (7777,), (None,)], "src long")


@pytest.fixture
def both(monkeypatch):
    """What is made with the graph in every task, without a stored step, and what is made by stored steps."""

    def run(make):
        with monkeypatch.context() as m:
            m.setattr(distance, "rings", None)
            m.setattr(distance, "stored", None)
            m.setattr(held, "LOOKUPS", 8)
            m.setattr(held, "SETS", 4)
            told = make()
            told = sorted(map(tuple, told.collect())) if hasattr(told, "collect") else told
        with monkeypatch.context() as m:
            m.setattr(distance, "HELD", 0)
            by_steps = make()
            by_steps = sorted(map(tuple, by_steps.collect())) if hasattr(by_steps, "collect") else by_steps
        assert told == by_steps
        return told

    return run


@pytest.mark.parametrize("most", [None, 2])
def test_ring_sizes(made, both, most):
    # F1
    w, sources = made
    assert len(both(lambda: distance.ring_sizes(w, sources, most))) > 50


@pytest.mark.parametrize("most", [None, 2])
def test_longest_distances(spark, made, both, most):
    # F3, F4
    w, _ = made
    assert len(both(lambda: distance.eccentricity(w, most))) > 200
    groups = spark.createDataFrame([(-77, 1), (-78, 1), (-78, 2), (500, 2), (504, 3), (900, 3), (5, 4)], "node long, comp long")
    assert both(lambda: distance.longest(w, most, groups)) > 1
    assert both(lambda: distance.longest(w.filter("false"), most, groups)) == 2
    assert both(lambda: distance.longest(w.filter("false"))) == 0


def test_levels_and_effort(spark, made, both):
    # F2
    w, sources = made
    assert len(both(lambda: distance.levels(w, sources.dropna()))) > 500
    asked = spark.createDataFrame([(i, j) for i in range(-30, 30, 4) for j in (i + 1, i + 7)] + [(500, 504), (500, 7777), (7777, 500), (7777, 7778), (900, 1000), (950, 1000), (3, 3), (3, 900)], "s long, t long")
    free = both(lambda: distance.effort(w, asked))
    assert len(free) == asked.count()
    # an adjacency in which only some plain steps are taken, so that some searches have a bound and others do not
    less = w.filter("pmod(u + v, 5) <> 0 OR u > 400")
    plain = distance.levels(w, asked.selectExpr("t AS src")).selectExpr("src AS t", "node", "dist")
    assert both(lambda: distance.effort(less, asked, plain, 1)) != free
