"""Motif adjacency: which nodes share an instance."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans import orbits
from ..plans.catalog import Motif
from ..plans.lineage import stored
from ..sources.io import both_ways
from . import blocks
from . import enumerate as enum


def build(edges: DataFrame, m: Motif, induced: bool = True, pairs: str = "nodes", counts: bool = False) -> DataFrame:
    """w(u, v) in both directions; n_inst with ``counts``. pairs='edges' marks only the pattern's own edges.

    Every instance is matched once, in the role of one orbit; marking its pairs is all that the other orbits could add.
    Where only the pairs of nodes are asked for, no instance leaves its block, and a pair is searched until its first one.
    """
    if m.n == 2:
        w = both_ways(edges)
        return w.withColumn("n_inst", F.lit(1).cast("long")) if counts else w
    if induced and pairs == "nodes" and not counts:
        full = m.n * (m.n - 1) == 2 * len(m.edges)
        once = blocks.in_cliques(enum.oriented(edges), m.n) if full else blocks.in_instances(edges, m)
        return both_ways(stored(once.select(F.col("u").alias("src"), F.col("v").alias("dst"))))
    if pairs == "edges":
        rows, numbered = enum.embeddings(edges, m, induced)
        marked = rows.select(F.explode(F.array(*[F.struct(F.col(f"x{a}").alias("u"), F.col(f"x{b}").alias("v")) for a, b in sorted(numbered.edges)])).alias("p")).select("p.*")
        marked = marked.union(marked.select("v", "u"))
    else:
        members = enum.instances(edges, m, induced).select("members")
        marked = members.select(F.explode("members").alias("u"), "members").select("u", F.explode("members").alias("v")).filter("u <> v")
    return marked.groupBy("u", "v").agg(F.count(F.lit(1)).alias("n_inst")) if counts else marked.distinct()


def from_orbit(edges: DataFrame, orbit: orbits.Orbit) -> DataFrame:
    """w(u, v) from the instances found by one orbit alone."""
    members = enum.by_orbit(edges, orbit).select("members").distinct()
    return members.select(F.explode("members").alias("u"), "members").select("u", F.explode("members").alias("v")).filter("u <> v").distinct()
