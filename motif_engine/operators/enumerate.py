"""Motif instances as chains of equi-joins on the adjacency; every instance is produced once.

Order constraints on exchangeable nodes stand in for a deduplicating shuffle. Induced instances test the missing edges
by anti-joins; non-induced ones skip those tests and are told apart by their edges. Induced cycles of five have many
more open paths than the graph has edges; they are listed block by block, and none of their parts is shuffled.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans import orbits
from ..plans.catalog import Motif, cycle
from ..sources.io import both_ways
from . import blocks


def _x(i: int) -> Column:
    return F.col(f"x{i}")


def _grow(rows: DataFrame, adj: DataFrame, step: orbits.Step, width: int, induced: bool = True) -> DataFrame:
    """rows(x0..x{width-1}, ...) with the step's node added as x{new}."""
    new = f"x{step.new}"
    found = rows.join(adj.select(F.col("u").alias("u_"), F.col("v").alias(new)), _x(step.source) == F.col("u_")).drop("u_")
    for b in range(width):
        if b in step.above:
            found = found.filter(F.col(new) > _x(b))
        elif b != step.source and b not in step.touch:
            found = found.filter(F.col(new) != _x(b))
    test = adj.select(F.col("u").alias("u_"), F.col("v").alias("v_"))
    for b in step.touch:
        found = found.join(test, (_x(b) == F.col("u_")) & (F.col(new) == F.col("v_")), "left_semi")
    for b in step.avoid if induced else ():
        found = found.join(test, (_x(b) == F.col("u_")) & (F.col(new) == F.col("v_")), "left_anti")
    return found


def embeddings(edges: DataFrame, m: Motif, induced: bool = True) -> tuple[DataFrame, Motif]:
    """(rows x0..x{n-1}, the pattern in that numbering)."""
    numbered, steps = orbits.whole_plan(m)
    adj = both_ways(edges)
    first = steps[0]
    rows = adj.select(F.col("u").alias("x0"), F.col("v").alias("x1"))
    if first.above:
        rows = rows.filter("x1 > x0")
    for s in steps[1:]:
        rows = _grow(rows, adj, s, s.new, induced)
    return rows, numbered


def instances(edges: DataFrame, m: Motif, induced: bool = True) -> DataFrame:
    """members (sorted ids); non-induced instances also have links, their sorted edges."""
    if induced and m.n == 3 and len(m.edges) == 3:
        return triangles(edges)
    if induced and m.n in (4, 5) and len(m.edges) == m.n * (m.n - 1) // 2:
        return cliques(edges, m.n)
    if induced and m.canonical() == cycle(5).canonical():
        return blocks.five_cycles(edges).select(F.array(*[_x(i) for i in range(5)]).alias("members"))
    rows, numbered = embeddings(edges, m, induced)
    members = F.array_sort(F.array(*[_x(i) for i in range(m.n)])).alias("members")
    if induced:
        return rows.select(members)
    links = F.array_sort(F.array(*[F.struct(F.least(_x(a), _x(b)).alias("a"), F.greatest(_x(a), _x(b)).alias("b")) for a, b in sorted(numbered.edges)]))
    return rows.select(members, links.alias("links"))


def oriented(edges: DataFrame) -> DataFrame:
    """Each edge from its end of lower (degree, id): the out-degree of a hub stays small."""
    ends = both_ways(edges)
    degree = ends.groupBy("u").agg(F.count(F.lit(1)).alias("d"))
    du, dv = degree.select(F.col("u").alias("i"), F.col("d").alias("di")), degree.select(F.col("u").alias("j"), F.col("d").alias("dj"))
    placed = edges.join(du, F.col("src") == F.col("i")).join(dv, F.col("dst") == F.col("j"))
    ahead = (F.col("di") < F.col("dj")) | ((F.col("di") == F.col("dj")) & (F.col("src") < F.col("dst")))
    return placed.select(F.when(ahead, F.col("src")).otherwise(F.col("dst")).alias("a"), F.when(ahead, F.col("dst")).otherwise(F.col("src")).alias("b"))


def triangles(edges: DataFrame) -> DataFrame:
    """members of every triangle: wedges of the oriented graph, closed by a semi-join."""
    return cliques(edges, 3)


def cliques(edges: DataFrame, k: int) -> DataFrame:
    """members of every k-clique, k >= 3: oriented cliques grown by one node; each new node is closed against all others."""
    out = oriented(edges)
    test = edges.select(F.col("src").alias("p"), F.col("dst").alias("q"))
    rows = out.select(F.col("a").alias("x0"), F.col("b").alias("x1"))
    for i in range(2, k):
        # the next node is an out-neighbour of the first; of the out-neighbours the ids are taken in rising order
        rows = rows.join(out.select(F.col("a").alias("a_"), F.col("b").alias(f"x{i}")), F.col("x0") == F.col("a_")).drop("a_").filter(_x(i) > _x(i - 1))
        for j in range(1, i):
            rows = rows.join(test, (_x(j) == F.col("p")) & (_x(i) == F.col("q")), "left_semi")
    return rows.select(F.array_sort(F.array(*[_x(i) for i in range(k)])).alias("members"))


def incidence(found: DataFrame) -> DataFrame:
    """node, inst_id: membership. The id is the text of the members (and links), equal in every run."""
    key = F.concat_ws(",", F.transform("members", lambda x: x.cast("string")))
    if "links" in found.columns:
        key = F.concat(key, F.lit("|"), F.to_json("links"))
    return found.select(key.alias("inst_id"), F.explode("members").alias("node"))


def by_orbit(edges: DataFrame, orbit: orbits.Orbit, seeds: DataFrame | None = None) -> DataFrame:
    """seed, members: the instances in which the seed plays the orbit's role; seeds(id) limits the seeds."""
    adj = both_ways(edges)
    start = adj.select(F.col("u").alias("x0")).distinct()
    if seeds is not None:
        start = start.join(seeds.select(F.col("id").alias("x0")), "x0", "left_semi")
    rows = shape_rows(adj, orbit.shape, start)
    return rows.select(F.col("x0").alias("seed"), F.array_sort(F.array(*[_x(i) for i in range(orbit.shape.n)])).alias("members"))


def shape_rows(adj: DataFrame, shape: orbits.Shape, start: DataFrame, stored: dict | None = None) -> DataFrame:
    """rows x0..x{n-1} of a rooted shape in its standard numbering, grown layer by layer from ``start`` or a stored shape."""
    if stored and shape in stored:
        return stored[shape]
    parent, ways = orbits.growth(shape)
    rows = start if parent.n == 1 else shape_rows(adj, parent, start, stored)
    found = None
    for way in ways:
        grown = rows
        for s in way.steps:
            grown = _grow(grown, adj, s, s.new)
        grown = grown.select(*[_x(i).alias(f"y{way.to_child[i]}") for i in range(shape.n)]).select(*[F.col(f"y{i}").alias(f"x{i}") for i in range(shape.n)])
        found = grown if found is None else found.unionByName(grown)
    return found


def orbit_counts(edges: DataFrame, m: Motif) -> DataFrame:
    """node, orbit, n: how often each node plays each role of the motif."""
    out = None
    for o in orbits.detect(m):
        part = by_orbit(edges, o).groupBy(F.col("seed").alias("node")).agg(F.count(F.lit(1)).alias("n")).select("node", F.lit(o.number).alias("orbit"), "n")
        out = part if out is None else out.unionByName(part)
    return out
