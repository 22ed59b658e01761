"""Queries over the derived graphs: one for each method, variant, baseline and measure."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import measures
from ..operators import adjacency, baseline, cluster, distance, fragments, links, orbit_index, ranking
from ..operators import enumerate as enum
from ..plans import catalog, orbits
from ..plans.lineage import cut
from ..sources import graphs, synthetic
from ..sources.io import both_ways, nodes_of, one_way, table

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
TRIANGLE = catalog.motif("triangle")


def query(name: str) -> Callable[[Query], Query]:
    def put(f: Query) -> Query:
        QUERIES[name] = f
        return f

    return put


def text(column: str = "members"):
    return F.array_join(F.transform(column, lambda x: x.cast("string")), ",")


def r6(column):
    return F.round(F.col(column) if isinstance(column, str) else column, 6)


def seeds_of(edges: DataFrame, name: str = "seed") -> DataFrame:
    """The query set of every search: the nodes whose id 20 divides."""
    return nodes_of(edges).filter(F.pmod("id", F.lit(20)) == 0).select(F.col("id").alias(name))


def seed_pairs(edges: DataFrame) -> DataFrame:
    """s, t: each seed with the node 20 further on, where there is one. Ids say nothing of nearness, so distances are mixed."""
    nodes = nodes_of(edges)
    return seeds_of(edges, "s").join(nodes.select((F.col("id") - 20).alias("s"), F.col("id").alias("t")), "s")


def link_pairs(edges: DataFrame) -> DataFrame:
    """x, y: each seed with all nodes two steps away, and the seed pairs."""
    adj = both_ways(edges)
    near = seeds_of(edges, "u").join(adj, "u").select(F.col("u").alias("x"), "v").join(adj.select(F.col("u").alias("v"), F.col("v").alias("y")), "v").select("x", "y").filter("x <> y").distinct()
    free = near.join(adj.select(F.col("u").alias("x"), F.col("v").alias("y")), ["x", "y"], "left_anti")
    return cut(free.union(seed_pairs(edges)).distinct())


def some_nodes(edges: DataFrame, n: int, name: str) -> DataFrame:
    return graphs.first_by_digest(nodes_of(edges), ["id"], n).select(F.col("id").alias(name))


def some_pairs(edges: DataFrame, n: int = 20) -> DataFrame:
    """s, t: n random pairs, the i-th node by digest with the one n places further on."""
    few = cut(graphs.first_by_digest(nodes_of(edges), ["id"], 2 * n)).withColumn("r", F.row_number().over(Window.orderBy(F.md5(F.col("id").cast("string")))))
    return few.select(F.col("id").alias("s"), F.col("r").alias("k")).join(few.select(F.col("id").alias("t"), (F.col("r") - n).alias("k")), "k").select("s", "t")


def shown(found: DataFrame) -> DataFrame:
    """Distances with -1 for a pair out of reach, so that every engine returns integers."""
    return found.withColumn("dist", F.coalesce("dist", F.lit(-1)))


def g1(spark, d):
    return cut(graphs.copart(spark, d))


def g2(spark, d, z=1.5):
    return cut(graphs.cosupp(spark, d, z))


def tri_w(edges):
    return cut(adjacency.build(edges, TRIANGLE))


def order_numbers(s, d):
    return graphs.numbered_rows(table(s, d, "orders"), "o_orderkey")


# graphs
for _name, _make in graphs.GRAPHS.items():
    if _name not in ("cosupp_1.5", "cosupp_2.0"):
        QUERIES[f"graph_{_name}_edges" if _name.startswith("copart") else f"graph_{_name}"] = _make
QUERIES["graph_couser_window"] = QUERIES.pop("graph_couser")
QUERIES["graph_couser_within"] = graphs.couser_within
QUERIES["graph_cosupp_weighted"] = lambda s, d: graphs.heavy(graphs.cosupp_weighted(s, d), 1.5)


@query("graph_copart_degree_hist")
def _(s, d):
    return both_ways(graphs.copart(s, d)).groupBy("u").agg(F.count(F.lit(1)).alias("degree")).groupBy("degree").agg(F.count(F.lit(1)).alias("n_nodes"))


@query("graph_growth")
def _(s, d):
    """A graph grown over the orders: the i-th order joins earlier ones."""
    return synthetic.preferential_attachment(s, None, nodes=order_numbers(s, d)).agg(F.count(F.lit(1)).alias("n_edges"), F.max("dst").alias("last"))


# enumeration
def _members(name: str, make=g1, induced=True) -> Query:
    m = catalog.motif(name)
    return lambda s, d: enum.instances(make(s, d), m, induced).select(F.concat_ws(",", *[F.col("members")[i].cast("string") for i in range(m.n)]).alias("members"))


def _count(name: str, make=g1, induced=True) -> Query:
    return lambda s, d: enum.instances(make(s, d), catalog.motif(name), induced).agg(F.count(F.lit(1)).alias("n"))


QUERIES |= {
    "motif_triangles": _members("triangle"), "motif_diamond": _members("diamond"), "motif_four_cycle": _members("cycle4"), "motif_four_clique": _members("clique4"), "motif_five_clique": _members("clique5", graphs.nation_cliques),
    "motif_five_cycle": _members("cycle5", g2), "motif_wedges_count": _count("wedge"), "motif_tailed_triangle_count": _count("tailed_triangle"), "motif_star4_count": _count("star4"),
    "motif_noninduced_wedges_count": _count("wedge", induced=False), "motif_noninduced_cycle4_count": _count("cycle4", induced=False), "motif_tailed_diamond_count": _count("tailed_diamond"),
}


@query("motif_catalog")
def _(s, d):
    """The patterns that the parts of an order hold, all of its parts being joined."""
    return s.createDataFrame(catalog.as_rows(), catalog.SCHEMA).join(graphs.held_sizes(s, d), F.col("h") <= F.col("n"), "left_semi").groupBy("h").agg(F.count(F.lit(1)).cast("long").alias("n_motifs"), F.sum("n_edges").cast("long").alias("edge_sum"))


@query("motif_orbit_catalog")
def _(s, d):
    """The orbits of the patterns that the parts of an order hold."""
    rows = [(m.n, o.depth) for m in catalog.motifs() for o in orbits.detect(m)]
    return s.createDataFrame(rows, "h int, depth int").join(graphs.held_sizes(s, d), F.col("h") <= F.col("n"), "left_semi").groupBy("h").agg(F.count(F.lit(1)).alias("n_orbits"))


@query("motif_tail2_triangle_seeded")
def _(s, d):
    edges = g1(s, d)
    m = catalog.motif("tail2_triangle")
    end = next(o for o in orbits.detect(m) if o.depth == 3 and o.size == 1)
    return enum.by_orbit(edges, end, seeds_of(edges, "id")).groupBy("seed").agg(F.count(F.lit(1)).alias("n"))


@query("motif_incidence_topk")
def _(s, d):
    return enum.incidence(enum.triangles(g1(s, d))).groupBy("node").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "node").limit(20)


@query("motif_orbit_counts_per_node")
def _(s, d):
    return enum.orbit_counts(g1(s, d), catalog.motif("tailed_triangle")).groupBy("node", "orbit").agg(F.sum("n").alias("n"))


# index
@query("index_layer1_rows")
def _(s, d):
    built = orbit_index.build(g1(s, d), [TRIANGLE, catalog.motif("wedge")], 1)
    return built.rows.groupBy("layer").agg(F.count(F.lit(1)).alias("n_rows"))


def _lookup(k: int) -> Query:
    def run(s, d):
        edges = g1(s, d)
        built = orbit_index.build(edges, [catalog.motif("tailed_triangle")], k) if k else orbit_index.OrbitIndex(edges, None, orbits.lattice([catalog.motif("tailed_triangle")]), 0)
        return built.lookup(catalog.motif("tailed_triangle"), seeds_of(edges, "id")).select("seed", text().alias("members"))

    return run


QUERIES |= {f"index_lookup_k{k}": _lookup(k) for k in (0, 1, 2)}


@query("index_cost_by_layers")
def _(s, d):
    edges = cut(graphs.cosupp(s, d))
    return orbit_index.cost(orbit_index.build(edges, [catalog.motif(n) for n in catalog.INDEXED[:5]]))


@query("efficiency_index_depth")
def _(s, d):
    """Lookup time and index size by number of stored layers, for the seventh pattern of the index example."""
    edges, m = g2(s, d), catalog.motif("tailed_diamond")
    seeds, out = cut(seeds_of(edges, "id")), []
    for k in range(4):
        began = time.perf_counter()
        built = orbit_index.build(edges, [m], k) if k else orbit_index.OrbitIndex(edges, None, orbits.lattice([m]), 0)
        rows = orbit_index.cost(built).agg(F.sum("n_rows"), F.sum("n_values")).first() if k else (0, 0)
        built_in = time.perf_counter() - began
        began = time.perf_counter()
        found = built.lookup(m, seeds).count()
        out.append((k, rows[0] or 0, rows[1] or 0, found, round(built_in, 3), round(time.perf_counter() - began, 3)))
    return s.createDataFrame(out, "layers int, n_rows long, n_values long, n_found long, build_seconds double, lookup_seconds double")


@query("efficiency_growth_series")
def _(s, d):
    """Time and rows of one index layer on graphs grown over the first 2 * 10^i orders, all of them where there are fewer."""
    out, numbers = [], cut(order_numbers(s, d))
    most = numbers.count()
    for i in (2, 3, 4):
        edges = cut(synthetic.preferential_attachment(s, 2 * 10**i, nodes=numbers))
        began = time.perf_counter()
        rows = orbit_index.build(edges, [TRIANGLE], 1).rows.count()
        out.append((min(2 * 10**i, most), edges.count(), rows, round(time.perf_counter() - began, 3)))
    return s.createDataFrame(out, "n_nodes long, n_edges long, n_rows long, seconds double")


def _timed(edges: DataFrame, name: str) -> tuple:
    """Rows of the motif adjacency, reachable seed pairs with bridges, seconds to build and to answer all seed pairs."""
    began = time.perf_counter()
    w = cut(adjacency.build(edges, catalog.motif(name)))
    n, built = w.count(), time.perf_counter() - began
    pairs = cut(seed_pairs(edges))
    began = time.perf_counter()
    plain = distance.pairs(w, pairs).filter("reachable").count()
    chained = time.perf_counter() - began
    began = time.perf_counter()
    met = fragments.bridged_distance(edges, w, pairs).filter("reachable").count()
    return n // 2, pairs.count(), plain, met, round(built, 3), round(chained, 3), round(time.perf_counter() - began, 3)


TIMED = "w_pairs long, n_pairs long, n_reached long, n_reached_bridged long, build_seconds double, query_seconds double, bridged_seconds double"


@query("efficiency_families")
def _(s, d):
    edges = g2(s, d)
    return s.createDataFrame([(n, *_timed(edges, n)) for n in ("triangle", "clique4", "clique5", "cycle4", "cycle5", "tail2_triangle", "tailed_diamond")], "motif string, " + TIMED)


@query("efficiency_graphs")
def _(s, d):
    made = {"copart_sparse": graphs.copart_sparse, "cosupp_1.5": graphs.cosupp, "cosupp_2.0": lambda s, d: graphs.cosupp(s, d, 2.0), "embknn": graphs.embknn, "couser": graphs.couser, "supp_part": graphs.supp_part}
    out = []
    for name, make in made.items():
        edges = cut(make(s, d))
        out.append((name, nodes_of(edges).count(), *_timed(edges, "triangle")))
    return s.createDataFrame(out, "graph string, nodes long, " + TIMED)


@query("efficiency_weighted_time")
def _(s, d):
    """Mean seconds a pair over two graphs, weighted by their nodes: single searches, plain and by motif chains."""
    out = []
    for z in (1.5, 2.0):
        edges = g2(s, d, z)
        n, asked = nodes_of(edges).count(), [(r.s, r.t) for r in seed_pairs(edges).limit(2).collect()]
        for name, w in (("plain", both_ways(edges)), ("motif", tri_w(edges))):
            out.append((name, measures.time_queries(lambda a, b, w=w: distance.single_pair(w, a, b), asked), n))
    return measures.weighted_time(s.createDataFrame(out, "method string, seconds double, nodes long"))


# adjacency
QUERIES |= {
    "adjacency_triangle": lambda s, d: one_way(adjacency.build(g1(s, d), TRIANGLE)),
    "adjacency_wedge": lambda s, d: one_way(adjacency.build(g1(s, d), catalog.motif("wedge"))),
    "adjacency_four_cycle": lambda s, d: one_way(adjacency.build(g1(s, d), catalog.motif("cycle4"))),
    "adjacency_edge_is_graph": lambda s, d: one_way(adjacency.build(g1(s, d), catalog.motif("edge"))),
    "adjacency_one_orbit": lambda s, d: one_way(adjacency.from_orbit(g1(s, d), orbits.topmost(catalog.motif("diamond")))),
    "adjacency_triangle_counts": lambda s, d: adjacency.build(g1(s, d), TRIANGLE, counts=True).filter("u < v"),
}


# distances
@query("distance_pairs_triangle")
def _(s, d):
    edges = g1(s, d)
    return shown(distance.pairs(tri_w(edges), seed_pairs(edges)))


@query("distance_pairs_edge")
def _(s, d):
    edges = g1(s, d)
    return shown(distance.pairs(both_ways(edges), seed_pairs(edges)))


@query("distance_levels_from_sources")
def _(s, d):
    edges = g1(s, d)
    return distance.ring_sizes(tri_w(edges), seeds_of(edges, "src"))


@query("distance_unreachable_pairs")
def _(s, d):
    edges = g1(s, d)
    return distance.pairs(tri_w(edges), seed_pairs(edges)).filter("NOT reachable").select("s", "t")


@query("distance_component_stats")
def _(s, d):
    edges = g2(s, d)
    w = tri_w(edges)
    return distance.component_stats(w, fragments.components(edges, w))


@query("distance_lower_bound_check")
def _(s, d):
    edges = g1(s, d)
    pairs = cut(seed_pairs(edges))
    least = distance.lower_bound(distance.pairs(both_ways(edges), pairs), TRIANGLE.diameter)
    far = distance.pairs(tri_w(edges), pairs)
    return far.join(least, ["s", "t"]).agg(F.sum(F.when(F.col("dist") < F.col("least"), 1).otherwise(0)).alias("violations"), F.count(F.lit(1)).alias("n"))


@query("distance_brute_force")
def _(s, d):
    edges = g2(s, d)
    return shown(baseline.higher_order_distance(edges, TRIANGLE, seed_pairs(edges)))


def _pair(guided: bool) -> Query:
    def run(s, d):
        edges = g2(s, d)
        w = tri_w(edges)
        a, b = seed_pairs(edges).orderBy("s", "t").first()
        plain = distance.levels(both_ways(edges), s.createDataFrame([(b,)], "src long")).select("node", "dist") if guided else None
        far, _ = distance.single_pair(w, a, b, plain, TRIANGLE.diameter)
        return s.createDataFrame([(a, b, -1 if far is None else far)], "s long, t long, dist int")


    return run


def _effort() -> Query:
    def run(s, d):
        """Frontier rows that the unguided and the guided search of each seed pair expand."""
        edges = g2(s, d)
        w, pairs = tri_w(edges), cut(seed_pairs(edges))
        plain = distance.levels(both_ways(edges), pairs.select(F.col("t").alias("src"))).select(F.col("src").alias("t"), "node", "dist")
        guided = distance.effort(w, pairs, plain, TRIANGLE.diameter).withColumnRenamed("expanded", "expanded_guided")
        return distance.effort(w, pairs).join(guided, ["s", "t"])

    return run


QUERIES |= {"distance_single_pair": _pair(False), "distance_single_pair_guided": _pair(True), "distance_search_effort": _effort()}


@query("distance_edge_sharing")
def _(s, d):
    edges = g2(s, d)
    found = distance.with_edges(enum.triangles(edges), edges)
    return shown(distance.edge_sharing(found, seed_pairs(edges)))


# fragments
@query("fragments_components")
def _(s, d):
    edges = g1(s, d)
    return fragments.components(edges, adjacency.build(edges, TRIANGLE))


@query("fragments_bridges")
def _(s, d):
    edges = g1(s, d)
    return fragments.bridges(edges, fragments.components(edges, adjacency.build(edges, TRIANGLE)))


def _bridged(policy: str) -> Query:
    def run(s, d):
        edges = g1(s, d)
        return shown(fragments.bridged_distance(edges, tri_w(edges), seed_pairs(edges), None, policy))

    return run


QUERIES |= {"fragments_bridged_distance": _bridged("component_first"), "fragments_bridged_distance_mixed": _bridged("mixed")}


@query("fragments_report")
def _(s, d):
    edges = g1(s, d)
    found = enum.triangles(edges).count()
    r = fragments.report(edges, tri_w(edges), found, diameters=False)
    keys = ["nodes", "edges", "instances", "w_pairs", "components", "isolated", "bridges"]
    return s.createDataFrame([tuple(r[k] for k in keys)], ", ".join(f"{k} long" for k in keys))


REPORT_GRAPHS = {"copart": graphs.copart, "copart_returned": graphs.copart_returned, "cosupp_1.5": graphs.cosupp, "cosupp_2.0": lambda s, d: graphs.cosupp(s, d, 2.0), "embknn": graphs.embknn, "couser": graphs.couser, "cocust": graphs.cocust, "supp_part": graphs.supp_part}


@query("fragments_table")
def _(s, d):
    """Size, fragments, bridges and the rival's edges of every derived graph."""
    keys = ["nodes", "edges", "instances", "w_pairs", "components", "isolated", "bridges", "enhanced"]
    out = []
    for name, make in REPORT_GRAPHS.items():
        edges = cut(make(s, d))
        r = fragments.report(edges, adjacency.build(edges, TRIANGLE), enum.triangles(edges).count(), diameters=False)
        out.append((name, *(r[k] for k in keys)))
    return s.createDataFrame(out, "graph string, " + ", ".join(f"{k} long" for k in keys))


@query("fragments_diameters_sparse")
def _(s, d):
    edges = g2(s, d, 2.0)
    r = fragments.report(edges, tri_w(edges))
    keys = ["diam_plain", "diam_motif", "diam_bridged", "diam_enhanced"]
    return s.createDataFrame([tuple(r[k] for k in keys)], ", ".join(f"{k} int" for k in keys))


@query("fragments_diameters")
def _(s, d):
    edges = g2(s, d)
    r = fragments.report(edges, tri_w(edges))
    keys = ["diam_plain", "diam_motif", "diam_bridged", "diam_enhanced"]
    return s.createDataFrame([tuple(r[k] for k in keys)], ", ".join(f"{k} int" for k in keys))


@query("fragments_bipartite_all_bridges")
def _(s, d):
    edges = cut(graphs.supp_part(s, d))
    return fragments.bridges(edges, fragments.components(edges, adjacency.build(edges, TRIANGLE)))


@query("fragments_enhance_all_edges")
def _(s, d):
    edges = g1(s, d)
    w = tri_w(edges)
    return one_way(fragments.enhance(edges, w, fragments.components(edges, w)))


@query("fragments_enhance_module_cliques")
def _(s, d):
    edges = g2(s, d)
    w = tri_w(edges)
    return one_way(fragments.enhance(edges, w, fragments.components(edges, w), "module_cliques"))


# links
def _plain(f, *more, wanted=link_pairs, **options) -> Query:
    def run(s, d):
        edges = g1(s, d)
        return f(wanted(edges), both_ways(edges), *more, **options).select("x", "y", r6("score").alias("score"))

    return run


QUERIES |= {
    "links_common_neighbours": _plain(links.common_neighbours), "links_jaccard": _plain(links.jaccard), "links_adamic_adar": _plain(links.adamic_adar), "links_pref_attachment": _plain(links.preferential_attachment),
    "links_friends_measure": _plain(links.friends_measure), "links_hitting_time": _plain(links.hitting_time, wanted=lambda e: seed_pairs(e).toDF("x", "y")), "links_rooted_pagerank": _plain(links.rooted_pagerank),
    "links_katz_walk": _plain(links.katz), "links_katz_simple": _plain(links.katz, length=3, mode="simple"), "links_inverse_distance": _plain(links.inverse_distance),
}


@query("links_motif_common_neighbours")
def _(s, d):
    edges = g1(s, d)
    return links.motif_common_neighbours(link_pairs(edges), enum.incidence(enum.instances(edges, catalog.motif("wedge")))).select("x", "y", r6("score").alias("score"))


def _mkatz(bridges: bool, mode: str = "layered", length: int = 4) -> Query:
    def run(s, d):
        edges = g1(s, d)
        inc = cut(enum.incidence(enum.triangles(edges)))
        if bridges:
            inc = cut(links.with_bridges(inc, fragments.bridges(edges, fragments.components(edges, tri_w(edges)))))
        return links.motif_katz(link_pairs(edges), inc, length, mode=mode).select("x", "y", r6("score").alias("score"))

    return run


QUERIES |= {"links_motif_katz": _mkatz(False), "links_motif_katz_bridged": _mkatz(True), "links_motif_katz_chains": _mkatz(False, "chains", 3)}


def _mdist(mode: str) -> Query:
    def run(s, d):
        edges = g1(s, d)
        pairs, w = link_pairs(edges), tri_w(edges)
        if mode == "bridges":
            found = links.inverse_motif_distance_bridged(pairs, edges, w)
        else:
            found = links.inverse_distance(pairs, fragments.apply(edges, w, mode))
        return found.select("x", "y", r6("score").alias("score"))

    return run


QUERIES |= {"links_inverse_motif_distance": _mdist("none"), "links_inverse_motif_distance_bridged": _mdist("bridges"), "links_inverse_motif_distance_enhanced": _mdist("enhance")}


@query("links_motif_features")
def _(s, d):
    edges = g1(s, d)
    found = links.motif_features(link_pairs(edges), edges, (3,), [catalog.motif("wedge"), TRIANGLE])
    return found.select("x", "y", F.element_at("features", 1).alias("n_wedge"), F.element_at("features", 2).alias("n_triangle"))


def candidates(s, d, make=g1) -> tuple[DataFrame, DataFrame]:
    """(training edges, matched pairs x, y, is_link, stratum): a tenth of the edges held out, those with both ends still in the graph."""
    training, held = measures.holdout(make(s, d))
    training = cut(training)
    known = nodes_of(training)
    held = held.join(known.select(F.col("id").alias("src")), "src", "left_semi").join(known.select(F.col("id").alias("dst")), "dst", "left_semi")
    return training, cut(measures.matched_pairs(training, cut(held)))


def candidate_scores(training: DataFrame, pairs: DataFrame) -> DataFrame:
    """method, x, y, is_link, score of the plain, motif and bridged scores on held-out links and matched non-links."""
    adj, w, xy = cut(both_ways(training)), tri_w(training), pairs.select("x", "y")
    bridge = cut(fragments.bridges(training, fragments.components(training, w)))
    inc = cut(enum.incidence(enum.triangles(training)))
    fifth = enum.incidence(enum.instances(training, catalog.motif("diamond")))
    scored = {
        "common_neighbours": links.common_neighbours(xy, adj), "jaccard": links.jaccard(xy, adj), "adamic_adar": links.adamic_adar(xy, adj), "preferential_attachment": links.preferential_attachment(xy, adj),
        "friends_measure": links.friends_measure(xy, adj), "hitting_time": links.hitting_time(xy, adj), "rooted_pagerank": links.rooted_pagerank(xy, adj), "motif_common_neighbours": links.motif_common_neighbours(xy, fifth),
        "katz": links.katz(xy, adj), "motif_katz": links.motif_katz(xy, inc), "motif_katz_bridged": links.motif_katz(xy, links.with_bridges(inc, bridge)),
        "inverse_distance": links.inverse_distance(xy, adj), "inverse_motif_distance": links.inverse_distance(xy, w), "inverse_motif_distance_bridged": links.inverse_motif_distance_bridged(xy, training, w),
    }
    out = None
    for name, found in scored.items():
        out = links.named(name, found) if out is None else out.unionByName(links.named(name, found))
    return out.join(pairs.select("x", "y", "is_link"), ["x", "y"]).withColumn("score", F.round("score", 9))


def _auc(make) -> Query:
    return lambda s, d: measures.exact_auc(cut(candidate_scores(*candidates(s, d, make)))).select("method", r6("auc").alias("auc"))


QUERIES["links_auc_table"] = _auc(g1)
QUERIES["links_auc_table_couser"] = _auc(lambda s, d: cut(graphs.couser(s, d)))


@query("links_matched_strata")
def _(s, d):
    _, pairs = candidates(s, d)
    return pairs.groupBy("stratum").agg(F.sum(F.col("is_link").cast("long")).alias("n_links"), F.sum((~F.col("is_link")).cast("long")).alias("n_others"))


@query("links_auc_inverse_distance")
def _(s, d):
    training, pairs = candidates(s, d)
    found = links.inverse_distance(pairs.select("x", "y"), both_ways(training)).join(pairs.select("x", "y", "is_link"), ["x", "y"]).withColumn("method", F.lit("inverse_distance"))
    return measures.exact_auc(found.withColumn("score", F.round("score", 9))).select("method", r6("auc").alias("auc"))


@query("links_auc_draws")
def _(s, d):
    """AUC by 1,000 draws beside the exact value, for the neighbourhood score."""
    training, pairs = candidates(s, d)
    found = cut(links.named("adamic_adar", links.adamic_adar(pairs.select("x", "y"), both_ways(training))).join(pairs.select("x", "y", "is_link"), ["x", "y"]))
    return measures.paired_auc(found, 1000).join(measures.exact_auc(found).withColumnRenamed("auc", "exact"), "method")


@query("links_auc_boosted")
def _(s, d):
    """Pattern features (all patterns of 3 to 5 nodes) with boosted trees: half of the matched pairs train, the others are scored."""
    training, pairs = candidates(s, d, g2)
    features = cut(links.motif_features(pairs.select("x", "y"), training, (3, 4, 5)).join(pairs, ["x", "y"]).withColumn("half", F.pmod(measures.pair_number("y", "x"), F.lit(2))))
    fit = features.filter("half = 0").select("features", F.col("is_link").cast("int").alias("label"))
    if fit.select("label").distinct().count() < 2:
        return s.createDataFrame([], "method string, auc double")
    found = links.score_gbt(links.train_gbt(fit), features.filter("half = 1")).join(pairs.select("x", "y", "is_link"), ["x", "y"]).withColumn("method", F.lit("motif_features_boosted"))
    return measures.exact_auc(found)


#: The sweep's families: cliques, cycles, a star and a quasi-clique.
SWEEP = ("edge", "triangle", "clique4", "cycle4", "star4", "clique5", "cycle5", *[m.name for m in catalog.quasi_cliques(5)][:1])


@query("links_motif_sweep")
def _(s, d):
    """AUC of the inverse motif distance for each family member, on the motif graph alone and with its bridges."""
    training, pairs = candidates(s, d, g2)
    out = None
    for name in SWEEP:
        w = cut(adjacency.build(training, catalog.motif(name)))
        for mode in ("none", "bridges"):
            found = links.named(f"{name}|{mode}", links.inverse_distance(pairs.select("x", "y"), fragments.apply(training, w, mode)))
            out = found if out is None else out.unionByName(found)
    return measures.exact_auc(cut(out.join(pairs.select("x", "y", "is_link"), ["x", "y"]))).select("method", r6("auc").alias("auc"))


# clusters
def _knn(mode: str | None, k: int = 15) -> Query:
    def run(s, d):
        edges = g1(s, d)
        w = both_ways(edges) if mode is None else fragments.apply(edges, tri_w(edges), mode)
        return cluster.motif_knn(w, seeds_of(edges), k)

    return run


QUERIES |= {"cluster_knn": _knn(None), "cluster_motif_knn": _knn("none"), "cluster_motif_knn_bridged": _knn("bridges"), "cluster_motif_knn_enhanced": _knn("enhance")}


def quality(clusters: DataFrame, community: DataFrame, ks, seeds: DataFrame) -> DataFrame:
    out = measures.cluster_quality(cut(clusters), community, ks, seeds)
    return out.select("k", r6("precision").alias("precision"), r6("recall").alias("recall"), r6("f1").alias("f1"), "n_queries")


def _quality(ks, mode: str | None = "bridges", make=g1, kind: str = "brand") -> Query:
    def run(s, d):
        edges = make(s, d)
        w = both_ways(edges) if mode is None else fragments.apply(edges, tri_w(edges), mode)
        seeds = cut(seeds_of(edges))
        return quality(cluster.motif_knn(w, seeds, max(ks)), graphs.communities(s, d, kind), ks, seeds)

    return run


KS = tuple(range(1, 101))
QUERIES |= {"cluster_quality_k15": _quality((15,)), "cluster_quality_curve": _quality(KS), "cluster_quality_curve_plain": _quality(KS, None), "cluster_quality_curve_motif": _quality(KS, "none")}


def f1_table(edges: DataFrame, community: DataFrame, k: int = 15) -> DataFrame:
    """method, precision, recall, f1, n_queries of the six clustering methods."""
    w, seeds = tri_w(edges), cut(seeds_of(edges))
    clusters = {
        "plain_knn": cluster.motif_knn(both_ways(edges), seeds, k), "motif_knn": cluster.motif_knn(w, seeds, k), "motif_knn_bridged": cluster.motif_knn(fragments.apply(edges, w, "bridges"), seeds, k),
        "triangle_partition": cluster.partition_clusters(cluster.triangle_reweighted_partition(edges, 0.15), seeds, k),
        "enhanced_partition": cluster.partition_clusters(cluster.enhanced_partition(edges, w), seeds, k),
        "motif_ppr_sweep": cluster.motif_ppr_sweep(edges, cut(adjacency.build(edges, TRIANGLE, counts=True)), seeds).filter(F.col("pos") <= k),
    }
    out = None
    for name, found in clusters.items():
        part = quality(found.select("seed", "node", "dist", "pos"), community, (k,), seeds).withColumn("method", F.lit(name)).drop("k")
        out = part if out is None else out.unionByName(part)
    return out


F1_GRAPHS = {"copart": (g1, "brand"), "embknn": (lambda s, d: cut(graphs.embknn(s, d)), "label"), "cocust": (lambda s, d: cut(graphs.cocust(s, d)), "nation")}
QUERIES |= {f"cluster_f1_table_{n}": (lambda s, d, m=m, c=c: f1_table(m(s, d), graphs.communities(s, d, c))) for n, (m, c) in F1_GRAPHS.items()}
QUERIES |= {
    f"cluster_f1_{n}_{short}": _quality((15,), mode, m, c) for n, (m, c) in F1_GRAPHS.items() for short, mode in (("plain", None), ("motif", "none"), ("bridged", "bridges"))
}


@query("cluster_triangle_reweighted")
def _(s, d):
    return cluster.triangle_reweighted_partition(g1(s, d), 0.15)


@query("cluster_enhanced_partition")
def _(s, d):
    edges = g2(s, d)
    return cluster.enhanced_partition(edges, tri_w(edges)).groupBy("cluster").agg(F.count(F.lit(1)).alias("n"))


@query("cluster_motif_ppr_sweep")
def _(s, d):
    edges = g1(s, d)
    weighted = cut(adjacency.build(edges, TRIANGLE, counts=True))
    return cluster.motif_ppr_sweep(edges, weighted, seeds_of(edges))


# rankings
def _rank(run) -> Query:
    return lambda s, d: run(s, d, g2(s, d)).select("node", r6("score").alias("score"))


QUERIES |= {
    "ranking_pagerank": _rank(lambda s, d, e: ranking.pagerank(e, nodes_of(e))),
    "ranking_weighted_pagerank": _rank(lambda s, d, e: ranking.pagerank(graphs.heavy(graphs.cosupp_weighted(s, d), 1.5), nodes_of(e), "weight")),
    "ranking_motif_pagerank": _rank(lambda s, d, e: ranking.motif_pagerank(e, adjacency.build(e, TRIANGLE, counts=True), nodes_of(e))),
    "ranking_betweenness": _rank(lambda s, d, e: ranking.betweenness(e)),
    "ranking_motif_betweenness": _rank(lambda s, d, e: ranking.motif_betweenness(tri_w(e), nodes_of(e))),
    "ranking_motif_betweenness_bridged": _rank(lambda s, d, e: ranking.motif_betweenness(fragments.apply(e, tri_w(e), "bridges"), nodes_of(e))),
    "ranking_motif_betweenness_enhanced": _rank(lambda s, d, e: ranking.motif_betweenness(fragments.apply(e, tri_w(e), "enhance"), nodes_of(e))),
    "ranking_betweenness_ratio_of_sums": _rank(lambda s, d, e: ranking.betweenness(e, mode="ratio_of_sums")),
    "ranking_supplier_hindex": graphs.supplier_hindex,
}


def _ndcg(z: float) -> Query:
    def run(s, d):
        e = g2(s, d, z)
        w, nodes = tri_w(e), nodes_of(e)
        ranks = {
            "pagerank": ranking.pagerank(e, nodes), "weighted_pagerank": ranking.pagerank(graphs.heavy(graphs.cosupp_weighted(s, d), z), nodes, "weight"),
            "motif_pagerank": ranking.motif_pagerank(e, adjacency.build(e, TRIANGLE, counts=True), nodes), "betweenness": ranking.betweenness(e),
            "motif_betweenness": ranking.motif_betweenness(w, nodes), "motif_betweenness_rival": ranking.motif_betweenness(fragments.enhance(e, w, cut(fragments.components(e, w)), "module_cliques"), nodes),
            "motif_betweenness_bridged": ranking.motif_betweenness(fragments.apply(e, w, "bridges"), nodes),
        }
        out = None
        for name, found in ranks.items():
            part = found.select(F.lit(name).alias("method"), "node", F.round("score", 9).alias("score"))
            out = part if out is None else out.unionByName(part)
        return measures.ndcg(cut(out), graphs.supplier_hindex(s, d)).select("method", "k", r6("ndcg").alias("ndcg"))

    return run


QUERIES |= {"ranking_ndcg_table": _ndcg(1.5), "ranking_ndcg_table_sparse": _ndcg(2.0)}


# case studies
def _case_pair(s, edges, w):
    comp = cut(fragments.components(edges, w))
    ids = comp.select("node", "comp").join(seeds_of(edges, "id"), F.col("node") == F.col("id")).select("node", "comp")
    met = ids.select(F.col("node").alias("s"), F.col("comp").alias("cs")).join(ids.select(F.col("node").alias("t"), F.col("comp").alias("ct")), (F.col("cs") != F.col("ct")) & (F.col("s") < F.col("t")))
    row = graphs.first_by_digest(met, ["s", "t"], 1).first()
    return (row.s, row.t, comp) if row else (None, None, comp)


@query("case_shortest_chain_count")
def _(s, d):
    edges = g2(s, d)
    w = tri_w(edges)
    a, b, comp = _case_pair(s, edges, w)
    if a is None:
        return s.createDataFrame([], "s long, t long, n_plain long, n_chains long")
    plain = distance.count_paths(both_ways(edges), a, b)
    chains = distance.count_paths(fragments.bridged(w, fragments.bridges(edges, comp)), a, b)
    return s.createDataFrame([(a, b, plain, chains)], "s long, t long, n_plain long, n_chains long")


@query("case_subgraph_edges")
def _(s, d):
    edges = g2(s, d)
    w = tri_w(edges)
    a, b, comp = _case_pair(s, edges, w)
    if a is None:
        return s.createDataFrame([], "src long, dst long, is_bridge boolean")
    bridge = cut(fragments.bridges(edges, comp))
    paths = cut(distance.witness(fragments.bridged(w, bridge), a, b, every=True))
    return distance.explain_subgraph(edges, bridge, enum.triangles(edges), paths)


@query("heatmap_brand")
def _(s, d):
    edges = cut(graphs.copart_returned(s, d))
    nodes = graphs.communities(s, d, "brand").filter("community_id = 'Brand#11'").select(F.col("node").alias("id")).join(nodes_of(edges), "id", "left_semi")
    few = cut(nodes)
    plain = links.similarity_matrix(few, both_ways(edges)).select("s", "t", r6("similarity").alias("plain_similarity"))
    return links.similarity_matrix(few, tri_w(edges)).select("s", "t", r6("similarity").alias("similarity")).join(plain, ["s", "t"])
