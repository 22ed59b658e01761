"""Motif components, bridging edges, bridged distances, and the edge-adding rival."""

from __future__ import annotations

from collections import deque

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.components import connected_components
from ..plans.lineage import cut
from ..sources.io import both_ways, nodes_of, one_way
from . import distance


def components(edges: DataFrame, w: DataFrame, nodes: DataFrame | None = None) -> DataFrame:
    """node, comp (smallest node) for every node, those of no instance as components of their own."""
    joined = connected_components(one_way(w))
    everyone = nodes_of(edges) if nodes is None else nodes.select("id")
    return everyone.join(joined, "id", "left").select(F.col("id").alias("node"), F.coalesce("comp", "id").alias("comp"))


def bridges(edges: DataFrame, comp: DataFrame) -> DataFrame:
    """Data edges whose ends lie in different motif components: src, dst."""
    a, b = comp.select(F.col("node").alias("src"), F.col("comp").alias("c1")), comp.select(F.col("node").alias("dst"), F.col("comp").alias("c2"))
    return edges.join(a, "src").join(b, "dst").filter("c1 <> c2").select("src", "dst")


def bridged(w: DataFrame, bridge: DataFrame) -> DataFrame:
    """w with the bridging edges in both directions."""
    return w.select("u", "v").unionByName(both_ways(bridge))


def enhance(edges: DataFrame, w: DataFrame, comp: DataFrame, strategy: str = "all_edges", top_k: int | None = None) -> DataFrame:
    """The rival's adjacency. all_edges adds every data edge; module_cliques joins all nodes of each of the ``top_k`` largest
    components as well, which grows with the square of a component and is meant for graphs where it stays small."""
    plain = w.select("u", "v").unionByName(both_ways(edges))
    if strategy == "all_edges":
        return plain.distinct()
    if strategy != "module_cliques":
        raise ValueError("strategy: all_edges or module_cliques")
    sizes = comp.groupBy("comp").agg(F.count(F.lit(1)).alias("n")).filter("n > 1")
    if top_k is not None:
        sizes = sizes.orderBy(F.desc("n"), "comp").limit(top_k)
    inside = comp.join(sizes.select("comp"), "comp", "left_semi")
    full = inside.select("comp", F.col("node").alias("u")).join(inside.select("comp", F.col("node").alias("v")), "comp").filter("u <> v").select("u", "v")
    return plain.unionByName(full).distinct()


def apply(edges: DataFrame, w: DataFrame, mode: str = "none", comp: DataFrame | None = None) -> DataFrame:
    """The adjacency that a task uses: 'none', 'bridges' or 'enhance'."""
    if mode == "none":
        return w.select("u", "v")
    comp = components(edges, w) if comp is None else comp
    if mode == "bridges":
        return bridged(w, bridges(edges, comp))
    if mode == "enhance":
        return enhance(edges, w, comp)
    raise ValueError("mode: none, bridges or enhance")


def bridged_distance(edges: DataFrame, w: DataFrame, wanted: DataFrame, comp: DataFrame | None = None, policy: str = "component_first", max_depth: int | None = None) -> DataFrame:
    """wanted(s, t) -> s, t, dist, reachable, in two phases.

    component_first: a pair within one motif component is measured on w alone, any other on w with the bridges.
    mixed: every pair is measured on w with the bridges.
    """
    comp = cut(components(edges, w) if comp is None else comp)
    whole = cut(bridged(w, bridges(edges, comp)))
    if policy == "mixed":
        return distance.pairs(whole, wanted, max_depth)
    if policy != "component_first":
        raise ValueError("policy: component_first or mixed")
    routed = cut(
        wanted.join(comp.select(F.col("node").alias("s"), F.col("comp").alias("cs")), "s", "left").join(comp.select(F.col("node").alias("t"), F.col("comp").alias("ct")), "t", "left").select("s", "t", (F.col("cs") == F.col("ct")).alias("same"))
    )
    inner = distance.pairs(w, routed.filter("same").select("s", "t"), max_depth)
    outer = distance.pairs(whole, routed.filter("same IS NULL OR NOT same").select("s", "t"), max_depth)
    return inner.unionByName(outer)


def bridged_distance_online(edges: list[tuple[int, int]], instances: list[tuple[int, ...]], s: int, t: int) -> int | None:
    """The one-by-one search for small graphs on the driver: instances first, a bridge only when t is out of reach.

    It keeps the first length a node is met with, so it can be longer than the two-phase distance.
    """
    of: dict[int, list[tuple[int, ...]]] = {}
    for m in instances:
        for a in m:
            of.setdefault(a, []).append(m)
    near: dict[int, set[int]] = {}
    for a, b in edges:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    seen, starts = {s: 0}, deque([s])
    hopped: set[int] = set()
    while starts:
        ring = deque([starts.popleft()])
        reached = []
        while ring:
            a = ring.popleft()
            reached.append(a)
            if a == t:
                return seen[t]
            for m in of.get(a, []):
                for b in m:
                    if b not in seen:
                        seen[b] = seen[a] + 1
                        ring.append(b)
        for a in reached:
            if a in hopped:
                continue
            hopped.add(a)
            for b in sorted(near.get(a, ())):
                if b not in seen:
                    seen[b] = seen[a] + 1
                    starts.append(b)
    return seen.get(t)


def report(edges: DataFrame, w: DataFrame, n_instances: int | None = None, diameters: bool = True, max_depth: int | None = None) -> dict:
    """Counts and longest distances of a graph, its motif graph, and both repairs."""
    w = cut(w)
    comp = cut(components(edges, w))
    bridge = cut(bridges(edges, comp))
    sizes = comp.groupBy("comp").count()
    # every pair of w and every data edge but the bridges lies within a component, whose pairs the rival joins all
    n_comps, isolated, inside = sizes.agg(F.count(F.lit(1)), F.sum((F.col("count") == 1).cast("long")), F.sum(F.expr("count * (count - 1) div 2"))).first()
    n_bridges, w_pairs = bridge.count(), one_way(w).count()
    out = {"nodes": comp.count(), "edges": edges.count(), "instances": n_instances, "w_pairs": w_pairs, "components": n_comps, "isolated": isolated or 0, "bridges": n_bridges, "enhanced": (inside or 0) + n_bridges - w_pairs}
    if diameters:
        longest = distance.longest
        out |= {"diam_plain": longest(both_ways(edges), max_depth), "diam_motif": longest(w, max_depth), "diam_bridged": longest(bridged(w, bridge), max_depth), "diam_enhanced": longest(both_ways(bridge), max_depth, comp)}
    return out
