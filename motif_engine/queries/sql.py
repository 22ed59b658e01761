"""DuckDB SQL for the graph queries, each by another route than the Spark plan.

Enumeration is an unordered self-join with membership tests, distances are a recursive closure over (source, node,
length), components a recursive spread of smaller labels, betweenness a sum over all triples of nodes.
"""

from __future__ import annotations

from itertools import combinations

from ..plans import catalog, orbits
from ..plans.catalog import Motif

SQL: dict[str, str] = {}


def _project(name: str, rows: str, tail: str = "") -> str:
    """edges from rows(g, i): pairs of items that share a group."""
    return f"{name}_l AS (SELECT DISTINCT g, i FROM ({rows})), {name} AS (SELECT a.i AS src, b.i AS dst{tail} FROM {name}_l a JOIN {name}_l b ON a.g = b.g AND a.i < b.i GROUP BY a.i, b.i)"


PARTS = {
    "copart": "SELECT l_orderkey AS g, l_partkey AS i FROM lineitem WHERE l_quantity <= 10",
    "copart_returned": "SELECT l_orderkey AS g, l_partkey AS i FROM lineitem WHERE l_returnflag = 'R'",
    "copart_sparse": "SELECT l_orderkey AS g, l_partkey AS i FROM lineitem WHERE l_returnflag = 'R' AND l_discount <= 0.03",
    "couser": "SELECT event_type || '|' || CAST(floor(epoch_us(ts) / 60000000) AS BIGINT) AS g, user_id AS i FROM events",
    "cocust": "SELECT l_partkey || '|' || l_suppkey AS g, o_custkey AS i FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
    "nation": "SELECT n_regionkey AS g, CAST(n_nationkey AS BIGINT) AS i FROM nation",
}
G1 = _project("e", PARTS["copart"])
G1R = _project("e", PARTS["copart_returned"])


def g2(z: float = 1.5) -> str:
    return _project("x", "SELECT l_orderkey AS g, l_suppkey AS i FROM lineitem", ", count(*) AS weight") + f", e AS (SELECT src, dst, weight FROM x WHERE weight >= (SELECT avg(weight) + {z} * stddev_pop(weight) FROM x))"


G2 = g2()
G6 = "e AS (SELECT DISTINCT l_suppkey AS src, l_partkey + 1000000 AS dst FROM lineitem WHERE l_returnflag = 'R' AND l_quantity <= 10)"
NATION = _project("e", PARTS["nation"])
ADJ = "adj AS (SELECT src AS u, dst AS v FROM e UNION ALL SELECT dst, src FROM e)"
NODES = "nodes AS (SELECT DISTINCT u AS id FROM adj)"
TRI = "tri AS (SELECT a.src AS x, a.dst AS y, b.dst AS z FROM e a JOIN e b ON a.dst = b.src JOIN e c ON c.src = a.src AND c.dst = b.dst)"
W = "w AS (SELECT x AS u, y AS v FROM tri UNION SELECT y, x FROM tri UNION SELECT x, z FROM tri UNION SELECT z, x FROM tri UNION SELECT y, z FROM tri UNION SELECT z, y FROM tri)"
COMP = "lab(node, l) AS (SELECT id, id FROM nodes UNION SELECT w.v, lab.l FROM lab JOIN w ON lab.node = w.u AND lab.l < w.v), comp AS (SELECT node, min(l) AS comp FROM lab GROUP BY node)"
BRIDGES = "bridge AS (SELECT src, dst FROM e JOIN comp a ON src = a.node JOIN comp b ON dst = b.node WHERE a.comp <> b.comp)"
WB = "wb AS (SELECT u, v FROM w UNION SELECT src, dst FROM bridge UNION SELECT dst, src FROM bridge)"
WE = "we AS (SELECT u, v FROM w UNION SELECT u, v FROM adj)"
ORDERED = "seeds AS (SELECT id FROM nodes WHERE id % 20 = 0)"
PAIRS = "pairs AS (SELECT a.id AS s, b.id AS t FROM seeds a JOIN nodes b ON b.id = a.id + 20)"
OPEN = f"{NODES.replace('nodes', 'nodes_o')}, pairs AS (SELECT DISTINCT a.u AS x, b.v AS y FROM adj a JOIN adj b ON a.v = b.u WHERE a.u % 20 = 0 AND a.u <> b.v AND (a.u, b.v) NOT IN (SELECT u, v FROM adj) UNION SELECT a.id, b.id FROM nodes_o a JOIN nodes_o b ON b.id = a.id + 20 WHERE a.id % 20 = 0)"
SEEDED = f"{NODES.replace('nodes', 'nodes_o')}, pairs AS (SELECT a.id AS x, b.id AS y FROM nodes_o a JOIN nodes_o b ON b.id = a.id + 20 WHERE a.id % 20 = 0)"


def few(name: str) -> str:
    return f"few AS (SELECT id AS {name} FROM seeds)"


def bfs(w: str, starts: str, cap: int, out: str = "far") -> str:
    """out(src, node, dist): shortest lengths up to ``cap`` from the query ``starts`` of sources."""
    return f"{out}_r(src, node, d) AS (SELECT s0, s0, 0 FROM ({starts}) q(s0) UNION SELECT r.src, {w}.v, r.d + 1 FROM {out}_r r JOIN {w} ON r.node = {w}.u WHERE r.d < {cap}), {out} AS (SELECT src, node, CAST(min(d) AS INTEGER) AS dist FROM {out}_r GROUP BY src, node)"


def q(*parts: str) -> str:
    """Common table expressions and the last select."""
    return "WITH RECURSIVE " + ", ".join(parts[:-1]) + " " + parts[-1]


def match(m: Motif, induced: bool = True, seeded: tuple[int, str] | None = None) -> str:
    """n0..nk of every mapping of the pattern into adj, in any order of its nodes."""
    order = [0 if seeded is None else seeded[0]]
    while len(order) < m.n:
        order.append(next(a for a in range(m.n) if a not in order and any(m.adjacent(a, b) for b in order)))
    tables, where, at = [], [], {}
    for i, a in enumerate(order):
        if i == 0:
            tables.append("nodes n0" if seeded is None else f"{seeded[1]} n0")
            at[a] = "n0.id"
            continue
        p = next(b for b in order[:i] if m.adjacent(a, b))
        tables.append(f"JOIN adj a{i} ON a{i}.u = {at[p]}")
        at[a] = f"a{i}.v"
        for b in order[:i]:
            if b == p:
                continue
            if m.adjacent(a, b):
                where.append(f"({at[b]}, {at[a]}) IN (SELECT u, v FROM adj)")
            elif induced:
                where.append(f"({at[b]}, {at[a]}) NOT IN (SELECT u, v FROM adj)")
            if not m.adjacent(a, b):
                where.append(f"{at[a]} <> {at[b]}")
    names = ", ".join(f"{at[a]} AS n{a}" for a in range(m.n))
    return f"SELECT {names} FROM {' '.join(tables)}" + (f" WHERE {' AND '.join(where)}" if where else "")


def members(n: int) -> str:
    return f"array_to_string(list_sort([{', '.join(f'n{i}' for i in range(n))}]), ',')"


def rows(name: str, graph: str = G1) -> str:
    m = catalog.motif(name)
    return q(graph, ADJ, NODES, f"SELECT DISTINCT {members(m.n)} AS members FROM ({match(m)})")


def count(name: str, graph: str = G1, induced: bool = True) -> str:
    m = catalog.motif(name)
    return q(graph, ADJ, NODES, f"SELECT CAST(count(*) / {len(m.automorphisms())} AS BIGINT) AS n FROM ({match(m, induced)})")


def pairs_adjacency(name: str) -> str:
    m = catalog.motif(name)
    both = " UNION ".join(f"SELECT least(n{a}, n{b}) AS src, greatest(n{a}, n{b}) AS dst FROM m" for a, b in combinations(range(m.n), 2))
    return q(G1, ADJ, NODES, f"m AS ({match(m)})", both)


BASE = (ADJ, NODES, TRI, W)
FULL = (*BASE, COMP, BRIDGES, WB, ORDERED)

for _n in ("copart", "copart_returned", "copart_sparse"):
    SQL[f"graph_{_n}_edges"] = q(_project("e", PARTS[_n]), "SELECT src, dst FROM e")
SQL |= {
    "graph_couser_window": q(_project("e", PARTS["couser"]), "SELECT src, dst FROM e"),
    "graph_couser_within": "SELECT DISTINCT a.user_id AS src, b.user_id AS dst FROM events a JOIN events b ON a.event_type = b.event_type AND a.user_id < b.user_id AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 60000000",
    "graph_cocust": q(_project("e", PARTS["cocust"]), "SELECT src, dst FROM e"),
    "graph_supp_part": q(G6, "SELECT src, dst FROM e"),
    "graph_nation_cliques": q(NATION, "SELECT src, dst FROM e"),
    "graph_cosupp_weighted": q(G2, "SELECT src, dst, weight FROM e"),
    "graph_copart_degree_hist": q(G1, ADJ, "SELECT degree, count(*) AS n_nodes FROM (SELECT u, count(*) AS degree FROM adj GROUP BY u) GROUP BY degree"),
    "graph_embknn": "WITH v AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings), n AS (SELECT vec_id, e, sqrt(list_dot_product(e, e)) AS m FROM v), p AS (SELECT a.vec_id AS i, b.vec_id AS j, row_number() OVER (PARTITION BY a.vec_id ORDER BY list_dot_product(a.e, b.e) / (a.m * b.m) DESC, b.vec_id) AS r FROM n a JOIN n b ON a.vec_id <> b.vec_id) SELECT DISTINCT least(i, j) AS src, greatest(i, j) AS dst FROM p WHERE r <= 5",
    "motif_catalog": "SELECT * FROM (VALUES (2, 1::BIGINT, 1::BIGINT), (3, 2, 5), (4, 6, 25), (5, 21, 130)) t(h, n_motifs, edge_sum) WHERE h <= (SELECT max(n) FROM (SELECT count(DISTINCT l_partkey) AS n FROM lineitem WHERE l_orderkey IS NOT NULL GROUP BY l_orderkey))",
    "motif_orbit_catalog": "SELECT * FROM (VALUES (2, 1::BIGINT), (3, 3), (4, 11), (5, 58)) t(h, n_orbits) WHERE h <= (SELECT max(n) FROM (SELECT count(DISTINCT l_partkey) AS n FROM lineitem WHERE l_orderkey IS NOT NULL GROUP BY l_orderkey))",
    "motif_triangles": rows("triangle"), "motif_diamond": rows("diamond"), "motif_four_cycle": rows("cycle4"), "motif_four_clique": rows("clique4"), "motif_five_clique": rows("clique5", NATION), "motif_five_cycle": rows("cycle5", G2),
    "motif_wedges_count": count("wedge"), "motif_tailed_triangle_count": count("tailed_triangle"), "motif_star4_count": count("star4"), "motif_tailed_diamond_count": count("tailed_diamond"),
    "motif_noninduced_wedges_count": count("wedge", induced=False), "motif_noninduced_cycle4_count": count("cycle4", induced=False),
    "motif_incidence_topk": q(G1, TRI, "SELECT node, count(*) AS n FROM (SELECT x AS node FROM tri UNION ALL SELECT y FROM tri UNION ALL SELECT z FROM tri) GROUP BY node ORDER BY n DESC, node LIMIT 20"),
    "adjacency_triangle": q(G1, *BASE, "SELECT u AS src, v AS dst FROM w WHERE u < v"),
    "adjacency_triangle_counts": q(G1, TRI, "SELECT u, v, count(*) AS n_inst FROM (SELECT x AS u, y AS v FROM tri UNION ALL SELECT x, z FROM tri UNION ALL SELECT y, z FROM tri) GROUP BY u, v"),
    "adjacency_wedge": pairs_adjacency("wedge"), "adjacency_four_cycle": pairs_adjacency("cycle4"), "adjacency_one_orbit": pairs_adjacency("diamond"),
    "adjacency_edge_is_graph": q(G1, "SELECT src, dst FROM e"),
}

_tail2 = catalog.motif("tail2_triangle")
_end = next(o for o in orbits.detect(_tail2) if o.depth == 3 and o.size == 1)
SQL["motif_tail2_triangle_seeded"] = q(G1, ADJ, NODES, ORDERED, few("id"), f"SELECT n{_end.seed} AS seed, count(*) // 2 AS n FROM ({match(_tail2, True, (_end.seed, 'few'))}) GROUP BY seed")
_tt = catalog.motif("tailed_triangle")
SQL["motif_orbit_counts_per_node"] = q(
    G1, ADJ, NODES, f"m AS ({match(_tt)})",
    " UNION ALL ".join(f"SELECT node, {o.number} AS orbit, CAST(count(*) // 2 AS BIGINT) AS n FROM (" + " UNION ALL ".join(f"SELECT n{p} AS node FROM m" for p in sorted({a[o.seed] for a in _tt.automorphisms()})) + ") GROUP BY node" for o in orbits.detect(_tt)),
)
SQL["index_layer1_rows"] = q(G1, ADJ, NODES, f"SELECT 1 AS layer, (SELECT count(*) FROM adj) + (SELECT count(*) // 2 FROM ({match(catalog.motif('wedge'))})) + (SELECT count(*) // 2 FROM ({match(catalog.motif('triangle'))})) AS n_rows")
_look = q(G1, ADJ, NODES, ORDERED, few("seed"), f"m AS (SELECT DISTINCT list_sort([n0, n1, n2, n3]) AS ms FROM ({match(_tt)}))", "SELECT seed, array_to_string(ms, ',') AS members FROM m JOIN few ON list_contains(ms, seed)")
SQL |= {f"index_lookup_k{k}": _look for k in (0, 1, 2)}

_S = "SELECT s FROM pairs"
_reach = "SELECT s, t, coalesce(dist, -1) AS dist, dist IS NOT NULL AS reachable FROM pairs LEFT JOIN far ON src = s AND node = t"
SQL |= {
    "distance_pairs_triangle": q(G1, *BASE, ORDERED, PAIRS, bfs("w", _S, 24), _reach),
    "distance_pairs_edge": q(G1, *BASE, ORDERED, PAIRS, bfs("adj", _S, 16), _reach),
    "distance_unreachable_pairs": q(G1, *BASE, ORDERED, PAIRS, bfs("w", _S, 24), "SELECT s, t FROM pairs LEFT JOIN far ON src = s AND node = t WHERE dist IS NULL"),
    "distance_levels_from_sources": q(G1, *BASE, ORDERED, few("src0"), bfs("w", "SELECT src0 FROM few", 24), "SELECT src, dist, count(*) AS n FROM far WHERE dist > 0 GROUP BY src, dist"),
    "distance_lower_bound_check": q(G1, *BASE, ORDERED, PAIRS, bfs("w", _S, 24), bfs("adj", _S, 16, "fara"), "SELECT CAST(coalesce(sum(CASE WHEN far.dist < fara.dist THEN 1 ELSE 0 END), 0) AS BIGINT) AS violations, count(*) AS n FROM pairs LEFT JOIN far ON far.src = s AND far.node = t LEFT JOIN fara ON fara.src = s AND fara.node = t"),
    "distance_component_stats": q(G2, *BASE, COMP, bfs("w", "SELECT id FROM nodes", 12), "SELECT comp, count(*) AS size, CAST(max(ecc) AS INTEGER) AS diameter FROM comp JOIN (SELECT src, max(dist) AS ecc FROM far GROUP BY src) ON node = src GROUP BY comp"),
    "distance_brute_force": q(G2, *BASE, ORDERED, PAIRS, bfs("w", _S, 12), "SELECT s, t, coalesce(dist, -1) AS dist FROM pairs LEFT JOIN far ON src = s AND node = t"),
}
_one = q(G2, *BASE, ORDERED, PAIRS, "p1 AS (SELECT s, t FROM pairs ORDER BY s, t LIMIT 1)", bfs("w", "SELECT s FROM p1", 12), "SELECT s, t, coalesce(dist, -1) AS dist FROM p1 LEFT JOIN far ON src = s AND node = t")
SQL |= {"distance_single_pair": _one, "distance_single_pair_guided": _one}

SQL |= {
    "fragments_components": q(G1, *BASE, COMP, "SELECT node, comp FROM comp"),
    "fragments_bridges": q(G1, *BASE, COMP, BRIDGES, "SELECT src, dst FROM bridge"),
    "fragments_bipartite_all_bridges": q(G6, "SELECT src, dst FROM e"),
    "fragments_enhance_all_edges": q(G1, *BASE, "SELECT src, dst FROM e UNION SELECT u, v FROM w WHERE u < v"),
    "fragments_enhance_module_cliques": q(G2, *BASE, COMP, "SELECT src, dst FROM e UNION SELECT a.node, b.node FROM comp a JOIN comp b ON a.comp = b.comp AND a.node < b.node"),
    "fragments_bridged_distance": q(G1, *FULL, PAIRS, bfs("w", _S, 24), bfs("wb", _S, 24, "farb"),
        "SELECT s, t, coalesce(CASE WHEN a.comp = b.comp THEN far.dist ELSE farb.dist END, -1) AS dist, (CASE WHEN a.comp = b.comp THEN far.dist ELSE farb.dist END) IS NOT NULL AS reachable FROM pairs JOIN comp a ON a.node = s JOIN comp b ON b.node = t LEFT JOIN far ON far.src = s AND far.node = t LEFT JOIN farb ON farb.src = s AND farb.node = t"),
    "fragments_bridged_distance_mixed": q(G1, *FULL, PAIRS, bfs("wb", _S, 24), _reach),
    "fragments_report": q(G1, *BASE, COMP, BRIDGES, "SELECT (SELECT count(*) FROM nodes) AS nodes, (SELECT count(*) FROM e) AS edges, (SELECT count(*) FROM tri) AS instances, (SELECT count(*) // 2 FROM w) AS w_pairs, (SELECT count(DISTINCT comp) FROM comp) AS components, (SELECT count(*) FROM (SELECT comp FROM comp GROUP BY comp HAVING count(*) = 1)) AS isolated, (SELECT count(*) FROM bridge) AS bridges"),
    "fragments_diameters": q(G2, *BASE, COMP, BRIDGES, WB, "wm AS (SELECT u, v FROM adj UNION SELECT a.node, b.node FROM comp a JOIN comp b ON a.comp = b.comp AND a.node <> b.node)", *[bfs(x, "SELECT id FROM nodes", 14, f"f_{x}") for x in ("adj", "w", "wb", "wm")],
        "SELECT (SELECT max(dist) FROM f_adj) AS diam_plain, (SELECT max(dist) FROM f_w) AS diam_motif, (SELECT max(dist) FROM f_wb) AS diam_bridged, (SELECT max(dist) FROM f_wm) AS diam_enhanced"),
}

DEG = "deg AS (SELECT u, count(*) AS d FROM adj GROUP BY u)"


def scored(*parts: str) -> str:
    """parts end with a query found(x, y, score)."""
    return q(*parts[:-1], f"found AS ({parts[-1]})", "SELECT pairs.x, pairs.y, round(coalesce(CAST(score AS DOUBLE), 0), 6) AS score FROM pairs LEFT JOIN found ON found.x = pairs.x AND found.y = pairs.y")


_common = "SELECT x, y, a.v AS z FROM pairs JOIN adj a ON a.u = x JOIN adj b ON b.u = y AND b.v = a.v"
SQL |= {
    "links_common_neighbours": scored(G1, ADJ, OPEN, f"SELECT x, y, count(*) AS score FROM ({_common}) GROUP BY x, y"),
    "links_jaccard": scored(G1, ADJ, DEG, OPEN, f"SELECT x, y, count(*) / (any_value(a.d) + any_value(b.d) - count(*)) AS score FROM ({_common}) JOIN deg a ON a.u = x JOIN deg b ON b.u = y GROUP BY x, y"),
    "links_adamic_adar": scored(G1, ADJ, DEG, OPEN, f"SELECT x, y, sum(1 / ln(d)) AS score FROM ({_common}) JOIN deg ON u = z GROUP BY x, y"),
    "links_pref_attachment": scored(G1, ADJ, DEG, OPEN, "SELECT x, y, a.d * b.d AS score FROM pairs JOIN deg a ON a.u = x JOIN deg b ON b.u = y"),
    "links_friends_measure": scored(G1, ADJ, OPEN, "SELECT x, y, count(*) AS score FROM pairs JOIN adj a ON a.u = x JOIN adj b ON b.u = y WHERE a.v = b.v OR (a.v, b.v) IN (SELECT u, v FROM adj) GROUP BY x, y"),
    "links_inverse_distance": scored(G1, ADJ, OPEN, bfs("adj", "SELECT DISTINCT x FROM pairs", 16), "SELECT x, y, 1 / dist AS score FROM pairs JOIN far ON src = x AND node = y"),
    "links_motif_common_neighbours": scored(G1, ADJ, NODES, OPEN, f"SELECT x, y, count(DISTINCT list_sort([n0, n1, n2])) AS score FROM pairs JOIN (SELECT [n0, n1, n2] AS ms, n0, n1, n2 FROM ({match(catalog.motif('wedge'))})) ON list_contains(ms, x) AND list_contains(ms, y) GROUP BY x, y"),
    "links_motif_features": q(G1, ADJ, OPEN, "z AS (SELECT x, y, v AS z FROM pairs JOIN adj ON u IN (x, y) WHERE v <> x AND v <> y)", "c AS (SELECT x, y, z, count(*) AS k FROM z GROUP BY x, y, z)", "SELECT x, y, count(*) FILTER (k = 1) AS n_wedge, count(*) FILTER (k = 2) AS n_triangle FROM c GROUP BY x, y"),
}


def _walks(length: int) -> list[str]:
    out = ["k0 AS (SELECT DISTINCT x AS root, x AS pos_, CAST(1 AS BIGINT) AS n FROM pairs)"]
    return out + [f"k{i} AS (SELECT root, v AS pos_, CAST(sum(n) AS BIGINT) AS n FROM k{i - 1} JOIN adj ON u = pos_ GROUP BY root, v)" for i in range(1, length + 1)]


SQL["links_katz_walk"] = scored(G1, ADJ, OPEN, *_walks(4), "SELECT x, y, sum(s) AS score FROM (" + " UNION ALL ".join(f"SELECT x, y, n * pow(0.01, {i - 1}) AS s FROM pairs JOIN k{i} ON root = x AND pos_ = y" for i in range(1, 5)) + ") GROUP BY x, y")
SQL["links_katz_simple"] = scored(
    G1, ADJ, OPEN,
    "SELECT x, y, sum(s) AS score FROM (SELECT x, y, 0.01 AS s FROM pairs JOIN adj a ON a.u = x JOIN adj b ON b.u = a.v AND b.v = y UNION ALL SELECT x, y, 0.0001 FROM pairs JOIN adj a ON a.u = x JOIN adj b ON b.u = a.v AND b.v <> x JOIN adj c ON c.u = b.v AND c.v = y AND a.v <> y AND b.v <> y) GROUP BY x, y",
)


def _masses(steps: int) -> list[str]:
    out = ["m0 AS (SELECT x, y, x AS pos_, CAST(1 AS DOUBLE) AS mass FROM pairs)"]
    return out + [f"m{i} AS (SELECT x, y, v AS pos_, sum(mass / d) AS mass FROM m{i - 1} JOIN deg ON deg.u = pos_ JOIN adj ON adj.u = pos_ WHERE pos_ <> y GROUP BY x, y, v)" for i in range(1, steps)]


SQL["links_hitting_time"] = scored(G1, ADJ, DEG, SEEDED, *_masses(10), "SELECT x, y, -sum(mass) AS score FROM (" + " UNION ALL ".join(f"SELECT * FROM m{i} WHERE pos_ <> y" for i in range(10)) + ") GROUP BY x, y")
_ppr = ["r0 AS (SELECT DISTINCT x AS root, x AS node, CAST(1 AS DOUBLE) AS r FROM pairs)"] + [
    f"r{i} AS (SELECT root, node, sum(r) AS r FROM (SELECT root, v AS node, r / d * 0.85 AS r FROM r{i - 1} JOIN deg ON deg.u = node JOIN adj ON adj.u = node UNION ALL SELECT root, root, 0.15::DOUBLE FROM (SELECT DISTINCT root FROM r0)) GROUP BY root, node)" for i in range(1, 21)
]
SQL["links_rooted_pagerank"] = scored(G1, ADJ, DEG, OPEN, *_ppr, "SELECT x, y, r AS score FROM pairs JOIN r20 ON root = x AND node = y")

INC = "inc AS (SELECT x || ',' || y || ',' || z AS i, unnest([x, y, z]) AS node FROM tri)"
INCB = "incb AS (SELECT i, node FROM inc UNION ALL SELECT 'b' || src || ',' || dst, unnest([src, dst]) FROM bridge)"


def _layers(inc: str, length: int, c: str = "c", h: str = "h") -> list[str]:
    out = [f"{c}1 AS (SELECT DISTINCT x AS root, x AS node FROM pairs)"]
    for i in range(1, length + 1):
        out.append(f"{h}{i} AS (SELECT DISTINCT root, {inc}.i AS i FROM {c}{i} JOIN {inc} ON {inc}.node = {c}{i}.node)")
        out.append(f"{c}{i + 1} AS (SELECT root, {inc}.node FROM {h}{i} JOIN {inc} ON {inc}.i = {h}{i}.i EXCEPT SELECT root, node FROM {c}{i})")
    return out


def _layered(inc: str, length: int, h: str = "h") -> str:
    return "SELECT x, y, sum(s) AS score FROM (" + " UNION ALL ".join(f"SELECT x, y, pow(0.01, {i - 1}) AS s FROM pairs JOIN {h}{i} ON root = x JOIN {inc} ON {inc}.i = {h}{i}.i AND {inc}.node = y" for i in range(1, length + 1)) + ") GROUP BY x, y"


SQL["links_motif_katz"] = scored(G1, ADJ, TRI, OPEN, INC, *_layers("inc", 4), _layered("inc", 4))
SQL["links_motif_katz_bridged"] = scored(G1, *BASE, COMP, BRIDGES, OPEN, INC, INCB, *_layers("incb", 4), _layered("incb", 4))
SQL["links_motif_katz_chains"] = scored(
    G1, ADJ, TRI, OPEN, INC, "nx AS (SELECT DISTINCT a.i AS i, b.i AS j FROM inc a JOIN inc b ON a.node = b.node AND a.i <> b.i)",
    "SELECT x, y, sum(s) AS score FROM (SELECT x, y, 1.0 AS s FROM pairs JOIN inc a ON a.node = x JOIN inc z ON z.i = a.i AND z.node = y UNION ALL SELECT x, y, 0.01 FROM pairs JOIN inc a ON a.node = x JOIN nx n ON n.i = a.i JOIN inc z ON z.i = n.j AND z.node = y UNION ALL SELECT x, y, 0.0001 FROM pairs JOIN inc a ON a.node = x JOIN nx n ON n.i = a.i JOIN nx k ON k.i = n.j JOIN inc z ON z.i = k.j AND z.node = y) GROUP BY x, y",
)
SQL["links_inverse_motif_distance"] = scored(G1, *BASE, OPEN, bfs("w", "SELECT DISTINCT x FROM pairs", 24), "SELECT x, y, 1 / dist AS score FROM pairs JOIN far ON src = x AND node = y")
SQL["links_inverse_motif_distance_enhanced"] = scored(G1, *BASE, WE, OPEN, bfs("we", "SELECT DISTINCT x FROM pairs", 16), "SELECT x, y, 1 / dist AS score FROM pairs JOIN far ON src = x AND node = y")
SQL["links_inverse_motif_distance_bridged"] = scored(
    G1, *BASE, COMP, BRIDGES, WB, OPEN, bfs("w", "SELECT DISTINCT x FROM pairs", 24), bfs("wb", "SELECT DISTINCT x FROM pairs", 20, "farb"),
    "SELECT x, y, 1 / (CASE WHEN a.comp = b.comp THEN far.dist ELSE farb.dist END) AS score FROM pairs JOIN comp a ON a.node = x JOIN comp b ON b.node = y LEFT JOIN far ON far.src = x AND far.node = y LEFT JOIN farb ON farb.src = x AND farb.node = y",
)


def ring(w: str, starts: str, cap: int, out: str) -> list[str]:
    """out(src, node, dist) level by level, no node twice: for many sources."""
    parts = [f"{out}0 AS MATERIALIZED ({starts})"]
    for i in range(1, cap + 1):
        seen = " ".join(f"AND NOT EXISTS (SELECT 1 FROM {out}{j} o WHERE o.src = l.src AND o.node = {w}.v)" for j in (i - 1, i - 2) if j >= 0)
        parts.append(f"{out}{i} AS MATERIALIZED (SELECT DISTINCT l.src, {w}.v AS node FROM {out}{i - 1} l JOIN {w} ON {w}.u = l.node WHERE true {seen})")
    return [*parts, f"{out} AS (" + " UNION ALL ".join(f"SELECT src, node, {i} AS dist FROM {out}{i}" for i in range(cap + 1)) + ")"]


_Z = "CAST('0x' || substr(md5(x || '|' || y), 1, 8) AS BIGINT)"
#: Training edges e, and pairs(x, y, is_link, stratum) matched by distance.
MATCHED = (
    G1.replace(" e AS", " whole AS").replace("e_l", "whole_l"), f"zed AS (SELECT x, y, {_Z} AS z FROM (SELECT src AS x, dst AS y FROM whole))",
    "e AS (SELECT x AS src, y AS dst FROM zed WHERE z % 10 <> 0)", ADJ, NODES,
    "lk AS (SELECT x, y, z FROM zed WHERE z % 10 = 0 AND x IN (SELECT id FROM nodes) AND y IN (SELECT id FROM nodes))", "nb AS (SELECT greatest(1, count(*) // 20) AS k FROM lk)",
    "mt AS (SELECT DISTINCT a.x, b.y FROM lk a JOIN lk b ON a.z % (SELECT k FROM nb) = b.z % (SELECT k FROM nb) WHERE a.x < b.y AND (a.x, b.y) NOT IN (SELECT x, y FROM lk) AND (a.x, b.y) NOT IN (SELECT src, dst FROM e))",
    "bt AS (SELECT x, y, true AS is_link FROM lk UNION ALL SELECT x, y, false FROM mt)", *ring("adj", "SELECT DISTINCT x AS src, x AS node FROM bt", 16, "sd"),
    f"st AS (SELECT x, y, is_link, coalesce(dist, -1) AS stratum, {_Z} AS z FROM bt LEFT JOIN sd ON src = x AND node = y)",
    "rk AS (SELECT *, row_number() OVER (PARTITION BY stratum, is_link ORDER BY z, x, y) AS r FROM st)", "mo AS (SELECT stratum, least(count(*) FILTER (is_link), count(*) FILTER (NOT is_link)) AS most FROM st GROUP BY stratum)",
    "pairs AS MATERIALIZED (SELECT x, y, is_link, stratum FROM rk JOIN mo USING (stratum) WHERE r <= most)",
)
SQL["links_matched_strata"] = q(*MATCHED, "SELECT CAST(stratum AS INTEGER) AS stratum, count(*) FILTER (is_link) AS n_links, count(*) FILTER (NOT is_link) AS n_others FROM pairs GROUP BY stratum")


def _auc(found: dict[str, str], *parts: str) -> str:
    """Every link against every non-link, for queries found[method](x, y, score)."""
    scores = " UNION ALL ".join(f"SELECT '{m}' AS method, p.x, p.y, is_link, round(coalesce(CAST(score AS DOUBLE), 0), 9) AS score FROM pairs p LEFT JOIN ({f}) f ON f.x = p.x AND f.y = p.y" for m, f in found.items())
    return q(*MATCHED, *parts, f"sc AS MATERIALIZED ({scores})", "SELECT a.method, round(avg(CASE WHEN a.score > b.score THEN 1.0::DOUBLE WHEN a.score = b.score THEN 0.5 ELSE 0 END), 6) AS auc FROM sc a JOIN sc b ON a.method = b.method WHERE a.is_link AND NOT b.is_link GROUP BY a.method")


_inverse = {"inverse_distance": "SELECT x, y, 1 / dist AS score FROM pairs JOIN sd ON src = x AND node = y"}
SQL["links_auc_inverse_distance"] = _auc(_inverse)
_sources = "SELECT DISTINCT x AS src, x AS node FROM pairs"
SQL["links_auc_table"] = _auc(
    {
        "common_neighbours": f"SELECT x, y, count(*) AS score FROM ({_common}) GROUP BY x, y",
        "jaccard": f"SELECT x, y, count(*) / (any_value(a.d) + any_value(b.d) - count(*)) AS score FROM ({_common}) JOIN deg a ON a.u = x JOIN deg b ON b.u = y GROUP BY x, y",
        "adamic_adar": f"SELECT x, y, sum(1 / ln(d)) AS score FROM ({_common}) JOIN deg ON u = z GROUP BY x, y",
        "preferential_attachment": "SELECT x, y, a.d * b.d AS score FROM pairs JOIN deg a ON a.u = x JOIN deg b ON b.u = y",
        "friends_measure": "SELECT x, y, count(*) AS score FROM pairs JOIN adj a ON a.u = x JOIN adj b ON b.u = y WHERE a.v = b.v OR (a.v, b.v) IN (SELECT u, v FROM adj) GROUP BY x, y",
        "hitting_time": "SELECT x, y, -sum(mass) AS score FROM (" + " UNION ALL ".join(f"SELECT * FROM m{i} WHERE pos_ <> y" for i in range(10)) + ") GROUP BY x, y",
        "rooted_pagerank": "SELECT x, y, r AS score FROM pairs JOIN r20 ON root = x AND node = y",
        "motif_common_neighbours": f"SELECT x, y, count(DISTINCT list_sort(ms)) AS score FROM pairs JOIN (SELECT ms, unnest(ms) AS u FROM fifth) a ON a.u = x WHERE list_contains(ms, y) GROUP BY x, y",
        "katz": "SELECT x, y, sum(s) AS score FROM (" + " UNION ALL ".join(f"SELECT x, y, n * pow(0.01, {i - 1}) AS s FROM pairs JOIN k{i} ON root = x AND pos_ = y" for i in range(1, 5)) + ") GROUP BY x, y",
        "motif_katz": _layered("inc", 4), "motif_katz_bridged": _layered("incb", 4, "bh"),
        "inverse_motif_distance": "SELECT x, y, 1 / dist AS score FROM pairs JOIN fw ON src = x AND node = y",
        "inverse_motif_distance_bridged": "SELECT x, y, 1 / (CASE WHEN a.comp = b.comp THEN fw.dist ELSE fb.dist END) AS score FROM pairs JOIN comp a ON a.node = x JOIN comp b ON b.node = y LEFT JOIN fw ON fw.src = x AND fw.node = y LEFT JOIN fb ON fb.src = x AND fb.node = y",
        **_inverse,
    },
    TRI, W, COMP, BRIDGES, WB, DEG, *_masses(10), *_ppr, f"fifth AS (SELECT [n0, n1, n2, n3] AS ms FROM ({match(catalog.motif('diamond'))}))", *_walks(4), INC, INCB, *_layers("inc", 4), *_layers("incb", 4, "bc", "bh"),
    *ring("w", _sources, 24, "fw"), *ring("wb", _sources, 20, "fb"),
)

_TOP = "SELECT src AS seed, node, dist, CAST(row_number() OVER (PARTITION BY src ORDER BY dist, node) AS INTEGER) AS pos FROM far WHERE dist > 0 QUALIFY pos <= 15"
_seeds = (few("seed0"),)
SQL |= {
    "cluster_knn": q(G1, *BASE, ORDERED, *_seeds, bfs("adj", "SELECT seed0 FROM few", 16), _TOP),
    "cluster_motif_knn": q(G1, *BASE, ORDERED, *_seeds, bfs("w", "SELECT seed0 FROM few", 24), _TOP),
    "cluster_motif_knn_bridged": q(G1, *FULL, *_seeds, bfs("wb", "SELECT seed0 FROM few", 20), _TOP),
    "cluster_motif_knn_enhanced": q(G1, *BASE, WE, ORDERED, *_seeds, bfs("we", "SELECT seed0 FROM few", 16), _TOP),
}


COMMUNITY = {"brand": "SELECT p_partkey AS node, p_brand AS c FROM part", "label": "SELECT vec_id AS node, label AS c FROM embeddings", "nation": "SELECT c_custkey AS node, c_nationkey AS c FROM customer"}
_knn_edges = SQL["graph_embknn"].removeprefix("WITH ").replace(") SELECT DISTINCT least(i, j) AS src, greatest(i, j) AS dst FROM p WHERE r <= 5", "), e AS (SELECT DISTINCT least(i, j) AS src, greatest(i, j) AS dst FROM p WHERE r <= 5)")
F1_EDGES = {"copart": (G1, "brand"), "embknn": (_knn_edges, "label"), "cocust": (_project("e", PARTS["cocust"]), "nation")}


def _curve(ks: tuple[int, ...], w: str = "wb", graph: str = G1, kind: str = "brand") -> str:
    most = max(ks)
    return q(
        graph, *FULL, *_seeds, *ring(w, "SELECT seed0 AS src, seed0 AS node FROM few", 24, "kn"), f"top AS (SELECT src AS seed, node, row_number() OVER (PARTITION BY src ORDER BY dist, node) AS pos FROM kn WHERE dist > 0 QUALIFY pos <= {most})",
        f"com AS ({COMMUNITY[kind]})", "sz AS (SELECT c, count(*) AS size FROM com GROUP BY c)", f"ks(k) AS (SELECT unnest([{', '.join(map(str, ks))}]))",
        "hit AS (SELECT t.seed, t.pos FROM top t JOIN com a ON a.node = t.seed JOIN com b ON b.node = t.node AND b.c = a.c)",
        "hits AS (SELECT seed0, k, any_value(size) AS size, count(h.pos) AS h FROM few JOIN com a ON a.node = seed0 JOIN sz ON sz.c = a.c CROSS JOIN ks LEFT JOIN hit h ON h.seed = seed0 AND h.pos <= k GROUP BY seed0, k)",
        "SELECT CAST(k AS INTEGER) AS k, round(avg(h / k), 6) AS precision, round(avg(h / size), 6) AS recall, round(avg(CASE WHEN h > 0 THEN 2 * (h / k) * (h / size) / (h / k + h / size) ELSE 0 END), 6) AS f1, count(*) AS n_queries FROM hits GROUP BY k",
    )


_KS = tuple(range(1, 101))
SQL |= {"cluster_quality_k15": _curve((15,)), "cluster_quality_curve": _curve(_KS), "cluster_quality_curve_plain": _curve(_KS, "adj"), "cluster_quality_curve_motif": _curve(_KS, "w")}
SQL |= {f"cluster_f1_{n}_{short}": _curve((15,), w, g, c) for n, (g, c) in F1_EDGES.items() for short, w in (("plain", "adj"), ("motif", "w"), ("bridged", "wb"))}
SQL["cluster_triangle_reweighted"] = q(
    G1, ADJ, NODES, TRI, DEG, "tw AS (SELECT u, v, count(*) AS k FROM (SELECT x AS u, y AS v FROM tri UNION ALL SELECT x, z FROM tri UNION ALL SELECT y, z FROM tri) GROUP BY u, v)",
    "kept AS (SELECT tw.u, tw.v FROM tw JOIN deg a ON a.u = tw.u JOIN deg b ON b.u = tw.v WHERE k / (a.d + b.d) >= 0.15)", "w AS (SELECT u, v FROM kept UNION SELECT v, u FROM kept)", COMP, "SELECT node, comp AS cluster FROM comp",
)


def _pagerank(weighted: str, iters: int = 20, p: str = "p") -> list[str]:
    """weighted(u, v, x) -> p{iters}(node, r)."""
    out = [f"{p}w AS ({weighted})", f"{p}t AS (SELECT u, sum(x) AS t FROM {p}w GROUP BY u)", f"{p}n AS (SELECT count(*) AS n FROM nodes)", f"{p}0 AS (SELECT id AS node, 1.0::DOUBLE / n AS r FROM nodes, {p}n)"]
    for i in range(1, iters + 1):
        out.append(f"{p}{i} AS (SELECT id AS node, 0.15::DOUBLE / n + 0.85::DOUBLE * coalesce(got, 0) AS r FROM nodes CROSS JOIN {p}n LEFT JOIN (SELECT a.v, sum(r * x / t) AS got FROM {p}{i - 1} JOIN {p}w a ON a.u = node JOIN {p}t b ON b.u = a.u GROUP BY a.v) g ON g.v = id)")
    return out


_final = "SELECT node, round(r, 6) AS score FROM p20"
_edge_w = "SELECT u, v, 1.0::DOUBLE AS x FROM adj"
_mix = "SELECT u, v, sum(x) AS x FROM (SELECT u, v, 0.6::DOUBLE AS x FROM adj UNION ALL SELECT u, v, 0.4::DOUBLE FROM (SELECT unnest([x, y, x, z, y, z]) AS u, unnest([y, x, z, x, z, y]) AS v FROM tri)) GROUP BY u, v"
SQL |= {
    "ranking_pagerank": q(G2, *BASE, *_pagerank(_edge_w), _final),
    "ranking_weighted_pagerank": q(G2, *BASE, *_pagerank("SELECT src AS u, dst AS v, CAST(weight AS DOUBLE) AS x FROM e UNION ALL SELECT dst, src, weight FROM e"), _final),
    "ranking_motif_pagerank": q(G2, *BASE, *_pagerank(_mix), _final),
}


def _counts(w: str, cap: int, out: str) -> list[str]:
    """out(src, node, dist, n): shortest paths and their number, level by level."""
    parts = [f"{out}0 AS (SELECT id AS src, id AS node, 0 AS dist, 1.0::DOUBLE AS n FROM nodes)", f"{out}v0 AS (SELECT src, node, dist, n FROM {out}0)"]
    for i in range(1, cap + 1):
        parts.append(f"{out}{i} AS (SELECT l.src, {w}.v AS node, {i} AS dist, sum(l.n) AS n FROM {out}{i - 1} l JOIN {w} ON {w}.u = l.node WHERE NOT EXISTS (SELECT 1 FROM {out}v{i - 1} o WHERE o.src = l.src AND o.node = {w}.v) GROUP BY l.src, {w}.v)")
        parts.append(f"{out}v{i} AS (SELECT * FROM {out}v{i - 1} UNION ALL SELECT * FROM {out}{i})")
    return [*parts, f"{out} AS MATERIALIZED (SELECT * FROM {out}v{cap})"]


def _between(w: str, cap: int, *more: str) -> list[str]:
    return [*more, *_counts(w, cap, "f"), "thr AS (SELECT a.node AS v, a.src AS s, b.node AS t, a.n * b.n AS k, c.n AS every FROM f a JOIN f b ON b.src = a.node JOIN f c ON c.src = a.src AND c.node = b.node AND c.dist = a.dist + b.dist WHERE a.dist > 0 AND b.dist > 0 AND a.src < b.node)"]


_sum = "SELECT id AS node, round(coalesce(sum(k / every), 0), 6) AS score FROM nodes LEFT JOIN thr ON v = id GROUP BY id"
SQL |= {
    "ranking_betweenness": q(G2, *BASE, *_between("adj", 12), _sum),
    "ranking_motif_betweenness": q(G2, *BASE, *_between("w", 12), _sum),
    "ranking_motif_betweenness_bridged": q(G2, *BASE, *_between("wb", 12, COMP, BRIDGES, WB), _sum),
    "ranking_motif_betweenness_enhanced": q(G2, *BASE, *_between("we", 12, WE), _sum),
    "ranking_betweenness_ratio_of_sums": q(
        G2, *BASE, *_between("adj", 12), "ends AS (SELECT sum(n) AS a FROM f WHERE src < node)", "mine AS (SELECT node, sum(n) AS m FROM f WHERE src <> node GROUP BY node)",
        "SELECT id AS node, round(CASE WHEN any_value(a) - coalesce(any_value(m), 0) > 0 THEN coalesce(sum(k), 0) / (any_value(a) - coalesce(any_value(m), 0)) ELSE 0 END, 6) AS score FROM nodes CROSS JOIN ends LEFT JOIN mine ON mine.node = id LEFT JOIN thr ON v = id GROUP BY id",
    ),
    "ranking_supplier_hindex": "WITH c AS (SELECT l_suppkey, l_partkey, count(DISTINCT l_orderkey) AS n FROM lineitem GROUP BY ALL), r AS (SELECT l_suppkey, n, row_number() OVER (PARTITION BY l_suppkey ORDER BY n DESC, l_partkey) AS r FROM c) SELECT l_suppkey AS node, CAST(max(least(r, n)) AS DOUBLE) AS rel FROM r GROUP BY l_suppkey",
}
_HIDX = SQL["ranking_supplier_hindex"]
WM = "wm AS (SELECT u, v FROM adj UNION SELECT a.node, b.node FROM comp a JOIN comp b ON a.comp = b.comp AND a.node <> b.node)"


def _ndcg(graph: str) -> str:
    kinds = (("adj", "fa"), ("w", "fw"), ("wb", "fb"), ("wm", "fm"))
    return q(
        graph, *BASE, COMP, BRIDGES, WB, WM,
        *[p for w, o in kinds for p in _counts(w, 12, o)],
        *[f"b{o} AS (SELECT id AS node, coalesce(sum(a.n * b.n / c.n), 0) AS score FROM nodes LEFT JOIN ({o} a JOIN {o} b ON b.src = a.node AND a.dist > 0 AND b.dist > 0 AND a.src < b.node JOIN {o} c ON c.src = a.src AND c.node = b.node AND c.dist = a.dist + b.dist) ON a.node = id GROUP BY id)" for _, o in kinds],
        *_pagerank(_edge_w), *_pagerank(_mix, p="m"), *_pagerank("SELECT src AS u, dst AS v, CAST(weight AS DOUBLE) AS x FROM e UNION ALL SELECT dst, src, weight FROM e", p="g"),
        f"h AS ({_HIDX})",
        "r AS (SELECT 'pagerank' AS method, node, round(r, 9) AS score FROM p20 UNION ALL SELECT 'motif_pagerank', node, round(r, 9) FROM m20 UNION ALL SELECT 'weighted_pagerank', node, round(r, 9) FROM g20 UNION ALL SELECT 'betweenness', node, round(score, 9) FROM bfa UNION ALL SELECT 'motif_betweenness', node, round(score, 9) FROM bfw UNION ALL SELECT 'motif_betweenness_bridged', node, round(score, 9) FROM bfb UNION ALL SELECT 'motif_betweenness_rival', node, round(score, 9) FROM bfm)",
        "o AS (SELECT method, rel, row_number() OVER (PARTITION BY method ORDER BY score DESC, r.node) AS pos, row_number() OVER (PARTITION BY method ORDER BY rel DESC, r.node) AS best FROM r JOIN h ON h.node = r.node)",
        "SELECT method, CAST(k AS INTEGER) AS k, round(sum(CASE WHEN pos <= k THEN rel / log2(pos + 1) ELSE 0 END) / sum(CASE WHEN best <= k THEN rel / log2(best + 1) ELSE 0 END), 6) AS ndcg FROM o, (VALUES (10), (30), (50)) v(k) GROUP BY method, k",
    )


SQL |= {"ranking_ndcg_table": _ndcg(G2), "ranking_ndcg_table_sparse": _ndcg(g2(2.0))}
_case = (
    "few AS (SELECT id, comp FROM seeds JOIN comp ON node = id)", "cp AS (SELECT a.id AS s, b.id AS t FROM few a JOIN few b ON a.comp <> b.comp AND a.id < b.id ORDER BY md5(a.id || '|' || b.id) LIMIT 1)",
)
SQL["case_shortest_chain_count"] = q(G2, *FULL, *_case, *_counts("adj", 12, "fa"), *_counts("wb", 12, "fb"), "SELECT s, t, CAST(a.n AS BIGINT) AS n_plain, CAST(b.n AS BIGINT) AS n_chains FROM cp JOIN fa a ON a.src = s AND a.node = t JOIN fb b ON b.src = s AND b.node = t")
SQL["case_subgraph_edges"] = q(
    G2, *FULL, *_case, *_counts("wb", 12, "fb"),
    "onp AS (SELECT a.node AS u, wb.v FROM cp JOIN fb c ON c.src = s AND c.node = t JOIN fb a ON a.src = s JOIN wb ON wb.u = a.node JOIN fb z ON z.src = wb.v AND z.node = t AND a.dist + 1 + z.dist = c.dist)",
    "br AS (SELECT src, dst FROM bridge JOIN onp ON src = least(u, v) AND dst = greatest(u, v))",
    "it AS (SELECT DISTINCT x, y, z FROM tri JOIN onp ON list_contains([x, y, z], u) AND list_contains([x, y, z], v))",
    "SELECT src, dst, false AS is_bridge FROM (SELECT x AS src, y AS dst FROM it UNION SELECT x, z FROM it UNION SELECT y, z FROM it) WHERE (src, dst) NOT IN (SELECT src, dst FROM br) UNION SELECT src, dst, true FROM br",
)
SQL["heatmap_brand"] = q(
    G1R, *BASE, "few AS (SELECT id FROM nodes JOIN part ON p_partkey = id AND p_brand = 'Brand#11')", bfs("w", "SELECT id FROM few", 12), bfs("adj", "SELECT id FROM few", 10, "fara"),
    "SELECT a.id AS s, b.id AS t, round(coalesce(1 / far.dist, 0), 6) AS similarity, round(coalesce(1 / fara.dist, 0), 6) AS plain_similarity FROM few a JOIN few b ON a.id <> b.id LEFT JOIN far ON far.src = a.id AND far.node = b.id LEFT JOIN fara ON fara.src = a.id AND fara.node = b.id",
)

# chains whose neighbours share an edge: instances as nodes, two triangles joined if they have two nodes in common
_sharing = "it AS (SELECT row_number() OVER () AS i, x, y, z FROM tri), mem AS (SELECT i, unnest([x, y, z]) AS node FROM it), nx AS (SELECT a.i AS u, b.i AS v FROM mem a JOIN mem b ON a.node = b.node AND a.i <> b.i GROUP BY a.i, b.i HAVING count(*) >= 2)"
SQL["distance_edge_sharing"] = q(G2, *BASE, ORDERED, PAIRS, _sharing, bfs("nx", "SELECT DISTINCT i FROM mem JOIN pairs ON node = s", 40), "SELECT s, t, coalesce(CAST(min(dist) + 1 AS INTEGER), -1) AS dist, min(dist) IS NOT NULL AS reachable FROM pairs LEFT JOIN (SELECT a.node AS p, b.node AS w, dist FROM far JOIN mem a ON a.i = src JOIN mem b ON b.i = far.node) ON p = s AND w = t GROUP BY s, t")
_report = lambda name, graph: q(graph, *BASE, COMP, BRIDGES, f"SELECT '{name}' AS graph, (SELECT count(*) FROM nodes) AS nodes, (SELECT count(*) FROM e) AS edges, (SELECT count(*) FROM tri) AS instances, (SELECT count(*) // 2 FROM w) AS w_pairs, (SELECT count(DISTINCT comp) FROM comp) AS components, (SELECT count(*) FROM (SELECT comp FROM comp GROUP BY comp HAVING count(*) = 1)) AS isolated, (SELECT count(*) FROM bridge) AS bridges, (SELECT count(*) FROM (SELECT src, dst FROM e UNION SELECT a.node, b.node FROM comp a JOIN comp b ON a.comp = b.comp AND a.node < b.node)) - (SELECT count(*) // 2 FROM w) AS enhanced")
_REPORTED = {"copart": G1, "copart_returned": G1R, "cosupp_1.5": G2, "cosupp_2.0": g2(2.0), "embknn": _knn_edges, "couser": _project("e", PARTS["couser"]), "cocust": _project("e", PARTS["cocust"]), "supp_part": G6}
SQL["fragments_table"] = " UNION ALL ".join(f"SELECT * FROM ({_report(n, g)})" for n, g in _REPORTED.items())
SQL["fragments_diameters_sparse"] = SQL["fragments_diameters"].replace(G2, g2(2.0))
