"""Worked examples, brute force on random graphs, closed forms."""

import pytest
from brute import FX1, FX2, FX3, chain_distance, induced, random_graph
from pyspark.sql import functions as F

from motif_engine.operators import adjacency, cluster, distance, fragments, links, orbit_index, ranking
from motif_engine.operators import baseline
from motif_engine.operators import enumerate as enum
from motif_engine.plans import catalog, orbits
from motif_engine.sources.io import both_ways, canonical, nodes_of, one_way

TRIANGLE = catalog.motif("triangle")


def frame(spark, edges):
    return canonical(spark.createDataFrame(edges, "src long, dst long"))


def got(df, *cols):
    return sorted(tuple(r[c] for c in cols) for r in df.collect())


def test_worked_example(spark):
    e = frame(spark, FX1)
    assert {tuple(r.members) for r in enum.triangles(e).collect()} == {(1, 2, 3), (1, 2, 4), (4, 6, 7), (6, 7, 8), (6, 8, 9)}
    w = adjacency.build(e, TRIANGLE)
    pairs = spark.createDataFrame([(3, 9), (3, 3), (1, 4)], "s long, t long")
    assert {(r.s, r.t): r.dist for r in distance.pairs(w, pairs).collect()} == {(3, 9): 4, (3, 3): 0, (1, 4): 1}
    assert distance.single_pair(w, 3, 9)[0] == 4
    plain = distance.levels(both_ways(e), spark.createDataFrame([(9,)], "src long")).select("node", "dist")
    assert distance.single_pair(w, 3, 9, plain, TRIANGLE.diameter)[0] == 4
    m = catalog.motif("tail2_triangle")
    seeds = spark.createDataFrame([(9,)], "id long")
    index = orbit_index.build(e, [m], 2)
    assert {tuple(r.members) for r in index.lookup(m, seeds).collect()} == {(1, 2, 4, 6, 9), (1, 4, 6, 8, 9), (2, 4, 6, 8, 9)}
    assert enum.instances(e, m).count() == 7


def test_bridged_example_and_online_gap(spark):
    e = frame(spark, FX2)
    w = adjacency.build(e, TRIANGLE)
    comp = fragments.components(e, w)
    assert got(fragments.bridges(e, comp), "src", "dst") == [(4, 6)]
    assert fragments.bridged_distance(e, w, spark.createDataFrame([(3, 9)], "s long, t long")).first().dist == 4
    assert len({r.comp for r in comp.collect()}) == 2
    tri = sorted(induced(FX3, TRIANGLE))
    assert fragments.bridged_distance_online(FX3, tri, 1, 3) == 3
    e3 = frame(spark, FX3)
    assert fragments.bridged_distance(e3, adjacency.build(e3, TRIANGLE), spark.createDataFrame([(1, 3)], "s long, t long")).first().dist == 2


@pytest.mark.parametrize("name", ["wedge", "triangle", "cycle4", "tailed_triangle", "diamond", "clique4", "tail2_triangle", "bow_tie", "house", "star4"])
def test_instances_equal_brute_force_without_repeats(spark, name):
    edges = random_graph(9, 17, len(name))
    m = catalog.motif(name)
    found = [tuple(r.members) for r in enum.instances(frame(spark, edges), m).collect()]
    assert len(found) == len(set(found))
    assert set(found) == induced(edges, m)


@pytest.mark.parametrize("name", ["wedge", "triangle", "tailed_triangle"])
def test_chain_length_is_distance_in_adjacency(spark, name):
    edges = random_graph(10, 14, 3)
    m = catalog.motif(name)
    e = frame(spark, edges)
    found = sorted(induced(edges, m))
    nodes = sorted({a for p in edges for a in p})
    far = {(r.src, r.node): r.dist for r in distance.all_pairs(adjacency.build(e, m)).collect()}
    for s in nodes:
        for t in nodes:
            if s != t:
                assert far.get((s, t)) == chain_distance(found, s, t)
    for o in orbits.detect(m):
        assert got(adjacency.from_orbit(e, o), "u", "v") == got(adjacency.build(e, m), "u", "v")
    pairs = spark.createDataFrame([(nodes[0], nodes[-1]), (nodes[1], nodes[2])], "s long, t long")
    for r in baseline.higher_order_distance(e, m, pairs).collect():
        assert r.dist == chain_distance(found, r.s, r.t)


def test_lookup_does_not_depend_on_depth(spark, tmp_path):
    e = frame(spark, random_graph(10, 18, 8))
    m = catalog.motif("tailed_diamond")
    whole = orbit_index.build(e, [m])
    want = got(whole.lookup(m), "seed", "orbit", "members")
    assert len(want) == len({tuple(map(str, x)) for x in want})
    sizes = []
    for k in (1, 2, 3):
        index = orbit_index.build(e, [m], k)
        index.save(str(tmp_path / f"k{k}"))
        assert got(index.load(spark, str(tmp_path / f"k{k}")).lookup(m), "seed", "orbit", "members") == want
        sizes.append(index.rows.count())
    assert sizes == sorted(sizes)


def test_edge_motif_and_bipartite(spark):
    e = frame(spark, [(0, 1), (1, 2), (2, 3), (3, 0), (5, 6)])
    w = adjacency.build(e, TRIANGLE)
    assert w.count() == 0 and fragments.bridges(e, fragments.components(e, w)).count() == e.count()
    assert got(one_way(adjacency.build(e, catalog.motif("edge"))), "src", "dst") == got(e, "src", "dst")
    assert got(fragments.components(frame(spark, []), w), "node") == []


def test_canonical_input(spark):
    raw = spark.createDataFrame([(2, 1), (1, 2), (3, 3), (None, 4), (1, 2)], "src long, dst long")
    assert got(canonical(raw), "src", "dst") == [(1, 2)]


def test_betweenness_closed_forms(spark):
    path = frame(spark, [(0, 1), (1, 2), (2, 3), (3, 4)])
    assert {r.node: r.score for r in ranking.betweenness(path).collect()} == {0: 0, 1: 3, 2: 4, 3: 3, 4: 0}
    star = frame(spark, [(0, i) for i in range(1, 6)])
    assert {r.node: r.score for r in ranking.betweenness(star).collect()}[0] == 10
    square = frame(spark, [(0, 1), (1, 2), (2, 3), (3, 0)])
    assert all(abs(r.score - 0.5) < 1e-12 for r in ranking.betweenness(square).collect())
    total = sum(r.score for r in ranking.betweenness(frame(spark, FX1)).collect())
    far = distance.all_pairs(both_ways(frame(spark, FX1))).filter("dist > 0").collect()
    assert abs(total - sum(r.dist - 1 for r in far) / 2) < 1e-9


def test_pagerank_sums_to_one_with_dangling_nodes(spark):
    e = frame(spark, FX1)
    nodes = nodes_of(e).union(spark.createDataFrame([(99,)], "id long"))
    for found in (ranking.pagerank(e, nodes), ranking.motif_pagerank(e, adjacency.build(e, TRIANGLE, counts=True), nodes)):
        assert abs(sum(r.score for r in found.collect()) - 1) < 1e-9


def test_links_small(spark):
    e = frame(spark, FX1)
    adj = both_ways(e)
    p = spark.createDataFrame([(3, 4), (1, 6), (3, 9)], "x long, y long")
    score = lambda df: {(r.x, r.y): round(r.score, 6) for r in df.collect()}
    assert score(links.common_neighbours(p, adj)) == {(3, 4): 2, (1, 6): 1, (3, 9): 0}
    inc = enum.incidence(enum.triangles(e))
    assert score(links.motif_katz(p, inc, 1)) == score(links.motif_common_neighbours(p, inc))
    assert score(links.inverse_distance(p, adjacency.build(e, TRIANGLE)))[(3, 9)] == 0.25
    f = links.motif_features(p, e, (3,), [catalog.motif("wedge"), TRIANGLE])
    assert {(r.x, r.y): r.features for r in f.collect()}[(3, 4)] == [2, 2]


def test_cluster_size_and_ties(spark):
    e = frame(spark, FX1)
    seeds = spark.createDataFrame([(3,), (9,)], "seed long")
    by = {}
    for r in cluster.motif_knn(both_ways(e), seeds, 3).collect():
        by.setdefault(r.seed, []).append(r.node)
    assert {s: len(c) for s, c in by.items()} == {3: 3, 9: 3}
    assert cluster.motif_knn(both_ways(e), seeds, 3, ties="all").count() >= 6


def test_no_python_or_cartesian_in_core_plans(spark, small):
    from motif_engine.sources import graphs

    df = adjacency.build(graphs.copart(spark, small), catalog.motif("diamond"))
    plan = df._jdf.queryExecution().toString()
    assert "Cartesian" not in plan and "EvalPython" not in plan
    assert "PushedFilters: [IsNotNull(l_quantity), LessThanOrEqual(l_quantity,10.0)" in plan


def test_searches_have_no_depth_of_their_own(spark):
    path = frame(spark, [(i, i + 1) for i in range(66)])
    far = distance.pairs(both_ways(path), spark.createDataFrame([(0, 66), (0, 99)], "s long, t long")).orderBy("t").collect()
    assert [(r.dist, r.reachable) for r in far] == [(66, True), (None, False)]
    near = distance.pairs(both_ways(path), spark.createDataFrame([(0, 7)], "s long, t long"), max_depth=5).first()
    assert not near.reachable


def test_edge_sharing_chains(spark):
    # two triangles that share an edge, and a third that shares only node 4 with them
    edges = frame(spark, [(1, 2), (1, 3), (2, 3), (2, 4), (3, 4), (4, 5), (4, 6), (5, 6)])
    found = distance.with_edges(enum.triangles(edges), edges)
    wanted = spark.createDataFrame([(1, 4), (1, 5), (4, 5), (2, 2), (2, 3)], "s long, t long")
    got_ = {(r.s, r.t): r.dist for r in distance.edge_sharing(found, wanted).collect()}
    assert got_ == {(1, 4): 2, (1, 5): None, (4, 5): 1, (2, 2): 0, (2, 3): 1}
    assert distance.count_paths(both_ways(edges), 1, 4) == 2 and distance.count_paths(both_ways(edges), 1, 99) == 0


def test_index_attachments_and_seed_switching(spark):
    tri = catalog.motif("triangle")
    edges = frame(spark, [(1, 2), (1, 3), (2, 3), (3, 4), (3, 5), (4, 5), (5, 6)])
    index = orbit_index.build(edges, [tri], 1)
    index.attach_distances()
    assert {(r.src, r.node): r.dist for r in index.distances.filter("src = 1").collect()} == {(1, 1): 0, (1, 2): 1, (1, 3): 1, (1, 4): 2, (1, 5): 2, (1, 6): 3}
    index.attach_distances(spark.createDataFrame([(6,)], "id long"))
    assert {r.src for r in index.distances.collect()} == {6}
    index.attach_components(tri)
    assert {r.node: r.comp for r in index.components.collect()} == {1: 1, 2: 1, 3: 1, 4: 1, 5: 1, 6: 6}
    assert [(r.src, r.dst) for r in index.bridges.collect()] == [(5, 6)]
    first = index.neighbours(tri, spark.createDataFrame([(1,)], "id long"))
    assert {r.node for r in first.collect()} == {2, 3}
    second = index.neighbours(tri, first.select(F.col("node").alias("id")).distinct())
    assert {r.node for r in second.collect()} == {1, 2, 3, 4, 5}


def test_source_choice_asks_for_containment():
    nodes = orbits.lattice([catalog.motif(n) for n in ("wedge", "triangle", "diamond", "clique4")])
    by = {n.number: n for n in nodes}
    few = {n.number: 1 for n in nodes} | {None: 10**6}
    for n in nodes:
        chosen = orbits.choose_source(n, few, nodes)
        assert chosen == n.parent or orbits.contains(n.shape, by[chosen].shape)
    triangle, clique = (orbits.detect(catalog.motif(n))[0].shape for n in ("triangle", "clique4"))
    wedge = next(o.shape for o in orbits.detect(catalog.motif("wedge")) if o.depth == 1)
    assert orbits.contains(clique, triangle) and not orbits.contains(clique, wedge) and not orbits.contains(triangle, clique)


def test_index_grown_from_siblings_equals_growth_from_the_seed(spark):
    found = [catalog.motif(n) for n in ("edge", "wedge", "triangle", "tailed_triangle", "cycle4", "clique4", "house")]
    alone = [(a + i, b + i) for i in range(100, 140, 4) for a, b in ((0, 1), (0, 2), (1, 2))]
    mixed = [(0, 1), (1, 2), (2, 3), (3, 0), (2, 4), (3, 4), (4, 5), (3, 6), (4, 6), (6, 7), (7, 8), (8, 9), (9, 6), (8, 10), (9, 10)]
    edges = alone + mixed
    e = frame(spark, edges)
    index = orbit_index.build(e, found)
    by = {n.number: n for n in index.nodes}
    assert sum(source is not None and source == by[n].before for n, source in index.sources.items()) >= 2
    for m in found[2:]:
        have = [(r.seed, tuple(r.members)) for r in index.lookup(m).collect()]
        assert sorted(have) == sorted((a, members) for members in induced(edges, m) for a in members)


def test_walk_cluster_and_enhanced_partition(spark):
    # two 4-cliques joined by one edge
    sides = [[(a, b) for a in nodes for b in nodes if a < b] for nodes in ((1, 2, 3, 4), (11, 12, 13, 14))]
    edges = frame(spark, sides[0] + sides[1] + [(4, 11)])
    tri = catalog.motif("triangle")
    seeds = spark.createDataFrame([(1,), (12,)], "seed long")
    swept = cluster.motif_ppr_sweep(edges, adjacency.build(edges, tri, counts=True), seeds).collect()
    assert {s: {r.node for r in swept if r.seed == s} for s in (1, 12)} == {1: {2, 3, 4}, 12: {11, 13, 14}}
    parts = {r.node: r.cluster for r in cluster.enhanced_partition(edges, adjacency.build(edges, tri)).collect()}
    assert len({parts[n] for n in (1, 2, 3)}) == 1 and len({parts[n] for n in (12, 13, 14)}) == 1 and parts[1] != parts[13]


def test_boosted_features(spark):
    rows = spark.createDataFrame([(i, i + 1000, [i % 2 * 5, i % 3], i % 2) for i in range(60)], "x long, y long, features array<bigint>, label int")
    scored = links.score_gbt(links.train_gbt(rows, rounds=3, depth=2), rows).join(rows.select("x", "label"), "x").collect()
    assert all((r.score > 0.5) == (r.label == 1) for r in scored)
