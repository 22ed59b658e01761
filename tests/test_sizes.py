"""What a query keeps on its way, not only what it returns: each of these fails on the code before the change it names."""

import pytest

from motif_engine.operators import distance
from motif_engine.sources.io import both_ways


@pytest.fixture
def kept(monkeypatch):
    """Rows of every step that is written to the shared folder."""
    rows = []

    def watch(module):
        for name in ("cut", "stored"):
            step = getattr(module, name, None)
            if step is not None:

                def seen(df, step=step):
                    out = step(df)
                    rows.append(out.count())
                    return out

                monkeypatch.setattr(module, name, seen)
        return rows

    return watch


def test_pairs_search_half_the_way_from_each_end(spark, kept):
    # two roots with 8 children of 8 children each; the roots' first children are joined, so 18, below 2, is 5 from 100 and from 110, below 101
    tree = lambda r: [(r, r + 1 + i) for i in range(8)] + [(r + 1 + i, r + 10 + 8 * i + j) for i in range(8) for j in range(8)]
    edges = spark.createDataFrame(tree(0) + tree(100) + [(1, 101), (900, 901)], "src long, dst long")
    adj, wanted = both_ways(edges), spark.createDataFrame([(0, 100), (18, 100), (18, 110), (0, 900), (0, 77777), (5, 5), (None, 1)], "s long, t long")
    got = {(r.s, r.t): r.dist for r in distance.pairs(adj, wanted).collect()}
    assert got == {(0, 100): 3, (18, 100): 5, (18, 110): 5, (0, 900): None, (0, 77777): None, (5, 5): 0, (None, 1): None}
    assert {(r.s, r.t): r.dist for r in distance.pairs(adj, wanted, 4).collect()}[(18, 110)] is None
    rows = kept(distance)
    assert distance.pairs(adj, wanted.filter("s = 18 AND t = 110")).first().dist == 5
    assert max(n for n in rows if n != adj.count()) < 40, "the ring of four steps holds 57 nodes"


def test_all_nodes_are_searched_in_blocks_of_64(spark, kept):
    # a path of 7 nodes from -3 with 18 leaves at each: 133 nodes, 17,689 pairs of them
    path, leaves = [(i, i + 1) for i in range(-3, 3)], [(i, 10_000 + 20 * i + j) for i in range(-3, 4) for j in range(18)]
    edges = spark.createDataFrame(path + leaves, "src long, dst long")
    w, nodes = both_ways(edges), spark.createDataFrame([(0,), (2,), (-3,), (10_005,), (-77,)], "src long")
    want = {}
    for r in distance.levels(w, nodes).filter("dist > 0").groupBy("src", "dist").count().collect():
        want[r.src, r.dist] = r["count"]
    assert {(r.src, r.dist): r.n for r in distance.ring_sizes(w, nodes).collect()} == want
    assert max(d for _, d in want) == 7 and not any(s == -77 for s, _ in want)
    rows = kept(distance)
    comp = spark.createDataFrame([(i, 0) for i in range(-3, 4)] + [(b, 0) for _, b in leaves] + [(-9, -9)], "node long, comp long")
    got = {r.comp: (r["size"], r.diameter) for r in distance.component_stats(w, comp).collect()}
    assert got == {0: (133, 8), -9: (1, 0)}
    assert max(rows) < 1000, "a row for each pair of a ring was kept"


def test_longest_distance_through_groups(spark):
    # two groups, joined by the edge 2-3 and with a tail 5-6-7 behind the second: 1-2, 2-3, 3-5, 5-6, 6-7
    comp = spark.createDataFrame([(1, 1), (2, 1), (3, 3), (4, 3), (5, 3), (6, 6), (7, 7)], "node long, comp long")
    bridge = spark.createDataFrame([(2, 3), (5, 6), (6, 7)], "src long, dst long")
    assert distance.longest(both_ways(bridge), None, comp) == 5
    assert distance.longest(both_ways(bridge.filter("false"))) == 0


def test_instance_graph_is_walked_without_its_links(spark, kept):
    # 40 triangles at node 0 have 1,560 links among them; one more hangs on at node 2
    from motif_engine.operators import baseline
    from motif_engine.plans import catalog

    edges = spark.createDataFrame([e for i in range(40) for e in ((0, 2 * i + 1), (0, 2 * i + 2), (2 * i + 1, 2 * i + 2))] + [(2, 200), (2, 201), (200, 201), (300, 301)], "src long, dst long")
    wanted = spark.createDataFrame([(1, 2), (1, 80), (1, 200), (300, 1), (7, 7)], "s long, t long")
    rows = kept(distance)
    got = {(r.s, r.t): r.dist for r in baseline.higher_order_distance(edges, catalog.motif("triangle"), wanted).collect()}
    assert got == {(1, 2): 1, (1, 80): 2, (1, 200): 2, (300, 1): None, (7, 7): 0}
    assert rows and max(rows) < 500, "links between instances were kept"


def test_nearest_vectors_are_compared_as_matrices(spark):
    from motif_engine.sources import graphs

    vectors = [(i, [1.0, float(i % 3)]) for i in range(9)] + [(9, [-1.0, 0.5])]
    found = graphs.knn(spark.createDataFrame(vectors, "vec_id long, embedding array<double>"), "vec_id", "embedding", 2, 4)
    want = {(a, b) for i in range(9) for a, b in [tuple(sorted((i, j))) for j in [x for x in range(9) if x % 3 == i % 3 and x != i][:2]]} | {(2, 9), (5, 9)}
    assert {(r.src, r.dst) for r in found.collect()} == want
    assert "FlatMapCoGroupsInPandas" in found._jdf.queryExecution().executedPlan().toString()


def test_pairs_share_rows_by_64(spark, kept):
    # 126 leaves on a path of 7 nodes, each asked with the leaf 18 further on
    path, leaves = [(i, i + 1) for i in range(6)], [(i, 1000 + 18 * i + j) for i in range(7) for j in range(18)]
    adj = both_ways(spark.createDataFrame(path + leaves, "src long, dst long"))
    wanted = spark.createDataFrame([(b, b + 18) for _, b in leaves if b < 1100] + [(1000, 1125), (5, 5)], "s long, t long")
    rows = kept(distance)
    got = {(r.s, r.t): r.dist for r in distance.pairs(adj, wanted).collect()}
    assert got == {(b, b + 18): 3 for _, b in leaves if b < 1100} | {(1000, 1125): 8, (5, 5): 0}
    assert max(rows[2:]) < 600, "a row for each end and node was kept"


def test_partition_of_the_rival_keeps_no_pairs_of_a_component(spark, kept):
    # a fan of 60 triangles at node 0 and one of 20 at node 500, joined by an edge, with a tail
    from motif_engine.operators import adjacency, cluster, fragments
    from motif_engine.plans import catalog
    from motif_engine.sources.io import nodes_of

    fan = lambda r, n: [e for i in range(n) for e in ((r, r + 2 * i + 1), (r, r + 2 * i + 2), (r + 2 * i + 1, r + 2 * i + 2))]
    edges = spark.createDataFrame(fan(0, 60) + fan(500, 20) + [(3, 505), (505, 900), (900, 901), (950, 951)], "src long, dst long")
    w = adjacency.build(edges, catalog.motif("triangle"))
    plain = cluster.label_propagation(fragments.enhance(edges, w, fragments.components(edges, w), "module_cliques"), nodes_of(edges))
    rows = kept(cluster)
    found = cluster.enhanced_partition(edges, w)
    assert {(r.node, r.cluster) for r in found.collect()} == {(r.node, r.cluster) for r in plain.collect()}
    assert max(rows) < 400, "pairs within a component were kept"
    seeds = spark.createDataFrame([(0,), (77,), (900,)], "seed long")
    every = {(r.seed, r.node) for r in cluster.partition_clusters(found, seeds).filter("pos <= 5").collect()}
    assert {(r.seed, r.node) for r in cluster.partition_clusters(found, seeds, 5).collect()} == every


def test_effort_of_all_pairs_is_that_of_each(spark, kept):
    # the searches of all pairs run together and count what single searches expand
    from motif_engine.operators import adjacency
    from motif_engine.plans import catalog

    edges = spark.createDataFrame([(i, i + 1) for i in range(12)] + [(i, i + 2) for i in range(6)] + [(20, 21), (20, 22), (21, 22)], "src long, dst long")
    w, adj = adjacency.build(edges, catalog.motif("triangle")), both_ways(edges)
    wanted = [(0, 6), (1, 3), (0, 20), (8, 1), (4, 4), (2, 99)]
    asked = spark.createDataFrame(wanted, "s long, t long")
    plain = distance.levels(adj, asked.selectExpr("t AS src")).selectExpr("src AS t", "node", "dist")
    far = {t: plain.filter(f"t = {t}").select("node", "dist") for _, t in wanted}
    assert {(r.s, r.t): r.expanded for r in distance.effort(w, asked).collect()} == {(a, b): distance.single_pair(w, a, b)[1] for a, b in wanted}
    assert {(r.s, r.t): r.expanded for r in distance.effort(w, asked, plain, 1).collect()} == {(a, b): distance.single_pair(w, a, b, far[b], 1)[1] for a, b in wanted}
