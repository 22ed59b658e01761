"""Node rankings: PageRank family, and betweenness on plain or motif adjacencies."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.lineage import cut
from ..sources.io import both_ways
from .distance import depths


def pagerank_weighted(adj: DataFrame, nodes: DataFrame, alpha: float = 0.85, iters: int = 20) -> DataFrame:
    """adj(u, v, weight), nodes(id) -> node, score; the mass of nodes without links is spread evenly."""
    n = nodes.count()
    total = adj.groupBy("u").agg(F.sum("weight").alias("t"))
    step = cut(adj.join(total, "u").select("u", "v", (F.col("weight") / F.col("t")).alias("p")))
    rank = cut(nodes.select(F.col("id").alias("node"), F.lit(1.0 / n if n else 0.0).alias("r")))
    linked = cut(total.select(F.col("u").alias("node")))
    for _ in range(iters):
        moved = rank.join(step, F.col("node") == F.col("u")).groupBy(F.col("v").alias("node")).agg(F.sum(F.col("r") * F.col("p")).alias("got"))
        loose = rank.join(linked, "node", "left_anti").agg(F.coalesce(F.sum("r"), F.lit(0.0)).alias("loose"))
        rank = cut(rank.select("node").join(moved, "node", "left").crossJoin(F.broadcast(loose)).select("node", (F.lit((1 - alpha) / n) + F.lit(alpha) * (F.coalesce("got", F.lit(0.0)) + F.col("loose") / n)).alias("r")))
    return rank.select("node", F.col("r").alias("score"))


def pagerank(edges: DataFrame, nodes: DataFrame, weight: str | None = None, alpha: float = 0.85, iters: int = 20) -> DataFrame:
    w = F.col(weight).cast("double") if weight else F.lit(1.0)
    adj = edges.select(F.col("src").alias("u"), F.col("dst").alias("v"), w.alias("weight"))
    return pagerank_weighted(adj.unionByName(adj.select(F.col("v").alias("u"), F.col("u").alias("v"), "weight")), nodes, alpha, iters)


def motif_pagerank(edges: DataFrame, counted: DataFrame, nodes: DataFrame, mix: float = 0.4, alpha: float = 0.85, iters: int = 20) -> DataFrame:
    """PageRank on ``mix`` times the motif counts (u, v, n_inst) plus 1 - ``mix`` times the edges."""
    a = both_ways(edges).select("u", "v", F.lit(1.0 - mix).alias("weight"))
    b = counted.select("u", "v", (F.col("n_inst") * F.lit(mix)).alias("weight"))
    return pagerank_weighted(a.unionByName(b).groupBy("u", "v").agg(F.sum("weight").alias("weight")), nodes, alpha, iters)


def _forward(w: DataFrame, sources: DataFrame, max_depth: int | None) -> list[DataFrame]:
    """Levels of (src, node, paths), level 0 first."""
    now = cut(sources.select(F.col("id").alias("src"), F.col("id").alias("node"), F.lit(1.0).alias("paths")))
    out, before = [now], None
    for _ in depths(max_depth):
        met = now.join(w, F.col("node") == F.col("u")).groupBy("src", F.col("v").alias("node")).agg(F.sum("paths").alias("paths"))
        met = met.join(now.select("src", "node"), ["src", "node"], "left_anti")
        if before is not None:
            met = met.join(before.select("src", "node"), ["src", "node"], "left_anti")
        fresh = cut(met)
        if fresh.isEmpty():
            return out
        out.append(fresh)
        before, now = now, fresh
    raise RuntimeError(f"nodes are left beyond depth {max_depth}")


def motif_betweenness(w: DataFrame, nodes: DataFrame | None = None, mode: str = "sum_of_ratios", pivots: DataFrame | None = None, max_depth: int | None = None) -> DataFrame:
    """node, score: the share of shortest paths of w that run through a node, ends left out, each pair of ends once.

    sum_of_ratios adds the pairs' shares; ratio_of_sums divides all paths through the node by all paths of the pairs
    without it as an end. pivots(id) limits the sources and scales the sums up by all sources over pivots (an estimate).
    Path counts are doubles. The state is a row for each source and node it reaches, so at scale pivots are needed.
    """
    if mode not in ("sum_of_ratios", "ratio_of_sums"):
        raise ValueError("mode: sum_of_ratios or ratio_of_sums")
    w = cut(w.select("u", "v"))
    everyone = cut(w.select(F.col("u").alias("id")).distinct())
    scale = 1.0
    sources = everyone
    if pivots is not None:
        sources = cut(everyone.join(pivots.select("id"), "id", "left_semi"))
        scale = everyone.count() / max(sources.count(), 1)
    rings = _forward(w, sources, max_depth)
    ratio = mode == "sum_of_ratios"
    carried, parts = None, []
    for d in range(len(rings) - 1, 0, -1):
        # what a node passes to those before it: its own end plus what it carries, by path
        ring = rings[d]
        own = ring.join(carried, ["src", "node"], "left").withColumn("carry", F.coalesce("carry", F.lit(0.0))) if carried is not None else ring.withColumn("carry", F.lit(0.0))
        own = own.withColumn("per", (1.0 + F.col("carry")) / F.col("paths") if ratio else 1.0 + F.col("carry"))
        if d < len(rings) and carried is not None:
            through = own.select("src", "node", (F.col("carry") if ratio else F.col("carry") * F.col("paths")).alias("c"))
            parts.append(through)
        up = own.select("src", F.col("node").alias("v"), "per").join(w, "v").select("src", F.col("u").alias("node"), "per")
        met = up.join(rings[d - 1], ["src", "node"])
        carried = cut(met.groupBy("src", "node").agg(F.sum(F.col("per") * F.col("paths") if ratio else F.col("per")).alias("carry")))
    through = None
    for p in parts:
        through = p if through is None else through.unionByName(p)
    wanted = (everyone if nodes is None else nodes.select("id")).select(F.col("id").alias("node"))
    zero = wanted.select("node", F.lit(0.0).alias("score"))
    if through is None:
        return zero
    sums = through.groupBy("node").agg((F.sum("c") * F.lit(scale / 2)).alias("score"))
    if ratio:
        return wanted.join(sums, "node", "left").select("node", F.coalesce("score", F.lit(0.0)).alias("score"))
    allp = None
    for ring in rings[1:]:
        allp = ring if allp is None else allp.unionByName(ring)
    total = allp.agg((F.sum("paths") * F.lit(scale / 2)).alias("all"))
    ends = allp.groupBy(F.col("node")).agg((F.sum("paths") * F.lit(scale)).alias("mine"))
    out = wanted.join(sums, "node", "left").join(ends, "node", "left").crossJoin(F.broadcast(total))
    rest = F.col("all") - F.coalesce("mine", F.lit(0.0))
    return out.select("node", F.when(rest > 0, F.coalesce("score", F.lit(0.0)) / rest).otherwise(0.0).alias("score"))


def betweenness(edges: DataFrame, nodes: DataFrame | None = None, **options) -> DataFrame:
    return motif_betweenness(both_ways(edges), nodes, **options)
