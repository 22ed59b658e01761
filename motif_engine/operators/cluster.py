"""Local clusters around seeds, by motif chains, and the partition and random-walk rivals."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.components import connected_components
from ..plans.lineage import cut, stored
from ..sources.io import both_ways, nodes_of
from . import distance, fragments


def motif_knn(w: DataFrame, seeds: DataFrame, k: int = 15, ties: str = "id", max_depth: int | None = None) -> DataFrame:
    """seeds(seed) -> seed, node, dist, pos: the k nearest nodes on w, the seed itself left out.

    All seeds are searched together; a seed with k nodes is searched no further. ties='id' cuts the last ring by id,
    ties='all' keeps it whole. With w the graph itself these are the plain k nearest.
    """
    w = cut(w.select("u", "v"))
    start = cut(seeds.select("seed").distinct().select("seed", F.col("seed").alias("node"), F.lit(0).alias("dist")))
    before, now, open_, found = None, start, start, None
    have = None
    for depth in distance.depths(max_depth):
        met = open_.join(w, F.col("node") == F.col("u")).select("seed", F.col("v").alias("node")).distinct().join(now.select("seed", "node"), ["seed", "node"], "left_anti")
        if before is not None:
            met = met.join(before.select("seed", "node"), ["seed", "node"], "left_anti")
        fresh = cut(met.withColumn("dist", F.lit(depth)))
        if fresh.isEmpty():
            break
        found = fresh if found is None else found.unionByName(fresh)
        count = fresh.groupBy("seed").agg(F.count(F.lit(1)).alias("n"))
        have = cut(count if have is None else have.unionByName(count).groupBy("seed").agg(F.sum("n").alias("n")))
        before, now = now, fresh
        open_ = fresh.join(have.filter(F.col("n") >= k), "seed", "left_anti")
    if found is None:
        return start.filter("false").withColumn("pos", F.lit(0))
    order = Window.partitionBy("seed")
    placed = found.withColumn("pos", F.row_number().over(order.orderBy("dist", "node"))).withColumn("ring", F.rank().over(order.orderBy("dist")))
    return placed.filter(F.col("pos" if ties == "id" else "ring") <= k).select("seed", "node", "dist", "pos")


def label_propagation(w: DataFrame, nodes: DataFrame, rounds: int = 10, groups: DataFrame | None = None) -> DataFrame:
    """node, cluster: each round a node takes the commonest label around it (the smaller of equals); a fixed number of rounds.

    groups(node, comp) joins all nodes of a group with each other, as w would by all pairs of them; w has no such pair then.
    """
    w = cut(w.select("u", "v"))
    groups = None if groups is None else cut(groups.select("node", "comp"))
    label = nodes.select(F.col("id").alias("node"), F.col("id").alias("cluster"))
    for _ in range(rounds):
        votes = w.join(label, F.col("v") == F.col("node")).groupBy(F.col("u").alias("node"), "cluster").agg(F.count(F.lit(1)).alias("n"))
        if groups is not None:
            votes = _group_votes(votes, label, groups)
        best = votes.groupBy("node").agg(F.max_by("cluster", F.struct("n", -F.col("cluster"))).alias("next"))
        now = F.coalesce("next", "cluster")
        moved = stored(label.join(best, "node", "left").select("node", now.alias("cluster"), (now != F.col("cluster")).alias("moved")))
        label = moved.drop("moved")
        if moved.filter("moved").isEmpty():
            break  # the rounds left would change nothing
    return label


def _group_votes(votes: DataFrame, label: DataFrame, groups: DataFrame) -> DataFrame:
    """node, cluster, n: votes(node, cluster, n) with those of the rest of the node's group, for the labels that can win.

    Within a group all nodes count the same labels, each without its own. So besides the labels of its other votes and
    its own only the group's two commonest can be a node's commonest: of those two one at least is not its own.
    """
    placed = label.join(groups, "node")
    sizes = placed.groupBy("comp", "cluster").agg(F.count(F.lit(1)).alias("k"))
    top = lambda rows: rows.groupBy("comp").agg(F.max_by("cluster", F.struct("k", -F.col("cluster"))).alias("cluster"))
    first = top(sizes)
    tops = first.unionByName(top(sizes.join(first, ["comp", "cluster"], "left_anti")))
    none = F.lit(0).cast("long").alias("n")
    asked = votes.unionByName(placed.select("node", "cluster", none)).unionByName(groups.join(tops, "comp").select("node", "cluster", none)).groupBy("node", "cluster").agg(F.sum("n").alias("n"))
    own = placed.select("node", "comp", F.col("cluster").alias("own"))
    met = asked.join(own, "node", "left").join(sizes, ["comp", "cluster"], "left")
    all_ = F.col("n") + F.coalesce("k", F.lit(0)) - F.when(F.col("cluster") == F.col("own"), 1).otherwise(0)
    return met.select("node", "cluster", all_.alias("n")).filter("n > 0")


def triangle_weights(edges: DataFrame) -> DataFrame:
    """src, dst, weight: triangles through an edge over the sum of its ends' degrees."""
    from . import adjacency
    from ..plans.catalog import motif

    w = adjacency.build(edges, motif("triangle"), counts=True).filter("u < v").select(F.col("u").alias("src"), F.col("v").alias("dst"), "n_inst")
    d = both_ways(edges).groupBy("u").agg(F.count(F.lit(1)).alias("d"))
    return edges.join(w, ["src", "dst"], "left").join(d.select(F.col("u").alias("src"), F.col("d").alias("d1")), "src").join(d.select(F.col("u").alias("dst"), F.col("d").alias("d2")), "dst").select(
        "src", "dst", (F.coalesce("n_inst", F.lit(0)) / (F.col("d1") + F.col("d2"))).alias("weight")
    )


def triangle_reweighted_partition(edges: DataFrame, threshold: float = 0.1) -> DataFrame:
    """node, cluster: components of the edges whose triangle weight reaches the threshold."""
    kept = connected_components(triangle_weights(edges).filter(F.col("weight") >= threshold).select("src", "dst"))
    return nodes_of(edges).join(kept, "id", "left").select(F.col("id").alias("node"), F.coalesce("comp", "id").alias("cluster"))


def enhanced_partition(edges: DataFrame, w: DataFrame, strategy: str = "module_cliques", rounds: int = 10) -> DataFrame:
    """node, cluster: label propagation after the edge-adding rival. Of module_cliques the components are groups, not pairs."""
    comp = cut(fragments.components(edges, w))
    if strategy == "module_cliques":
        # w and every data edge but the bridges lie within a component
        return label_propagation(both_ways(fragments.bridges(edges, comp)), nodes_of(edges), rounds, comp)
    return label_propagation(fragments.enhance(edges, w, comp, strategy), nodes_of(edges), rounds)


def partition_clusters(partition: DataFrame, seeds: DataFrame, k: int | None = None) -> DataFrame:
    """seed, node, dist, pos: the seed's cluster as its local cluster, by id, at most k nodes."""
    own = seeds.select("seed").distinct().join(partition.select(F.col("node").alias("seed"), "cluster"), "seed")
    if k is not None:
        # a seed's k first are among the k + 1 first of its cluster
        first = F.row_number().over(Window.partitionBy("cluster").orderBy("node"))
        partition = partition.withColumn("r", first).filter(F.col("r") <= k + 1).drop("r")
    met = own.join(partition, "cluster").filter("seed <> node").select("seed", "node", F.lit(1).alias("dist"))
    placed = met.withColumn("pos", F.row_number().over(Window.partitionBy("seed").orderBy("node")))
    return placed if k is None else placed.filter(F.col("pos") <= k)


def motif_ppr_sweep(edges: DataFrame, weighted: DataFrame, seeds: DataFrame, alpha: float = 0.85, eps: float = 1e-4, rounds: int = 20) -> DataFrame:
    """seed, node, dist, pos: the prefix of least motif conductance in the order of rank over degree.

    weighted(u, v, n_inst) is the motif adjacency with counts. All seeds push together: in each round every node whose
    residue is above eps times its degree keeps a share and passes the rest on.
    """
    degree = cut(weighted.groupBy("u").agg(F.sum("n_inst").alias("d")))
    step = cut(weighted.join(degree, "u").select("u", "v", (F.col("n_inst") / F.col("d")).alias("p"), "d"))
    deg = degree.select(F.col("u").alias("node"), "d")
    residue = seeds.select("seed").distinct().select("seed", F.col("seed").alias("node"), F.lit(1.0).alias("r"))
    rank = None
    for _ in range(rounds):
        state = cut(residue.join(deg, "node").withColumn("push", F.col("r") > F.lit(eps) * F.col("d")))
        pushed = state.filter("push")
        if pushed.isEmpty():
            break
        gain = pushed.select("seed", "node", (F.col("r") * (1 - alpha)).alias("q"))
        rank = cut(gain if rank is None else rank.unionByName(gain).groupBy("seed", "node").agg(F.sum("q").alias("q")))
        moved = pushed.join(step.select("u", "v", "p"), F.col("node") == F.col("u")).select("seed", F.col("v").alias("node"), (F.col("r") * alpha * F.col("p")).alias("r"))
        residue = state.filter("NOT push").select("seed", "node", "r").unionByName(moved).groupBy("seed", "node").agg(F.sum("r").alias("r"))
    if rank is None:
        return seeds.select("seed").filter("false").select("seed", F.col("seed").alias("node"), F.lit(0).alias("dist"), F.lit(0).alias("pos"))
    order = Window.partitionBy("seed").orderBy(F.desc("s"), "node")
    placed = cut(rank.join(deg, "node").withColumn("s", F.col("q") / F.col("d")).withColumn("pos", F.row_number().over(order)))
    inner = placed.select("seed", F.col("node").alias("u"), F.col("pos").alias("p1")).join(weighted, "u").join(placed.select(F.col("seed").alias("s2"), F.col("node").alias("v"), F.col("pos").alias("p2")), "v").filter("seed = s2").groupBy("seed", F.greatest("p1", "p2").alias("pos")).agg(F.sum("n_inst").alias("inside"))
    upto = Window.partitionBy("seed").orderBy("pos")
    total = degree.agg(F.sum("d").alias("all"))
    swept = placed.join(inner, ["seed", "pos"], "left").crossJoin(F.broadcast(total)).withColumn("vol", F.sum("d").over(upto)).withColumn("in", F.sum(F.coalesce("inside", F.lit(0))).over(upto))
    small = F.least("vol", F.col("all") - F.col("vol"))
    best = swept.withColumn("phi", F.when(small > 0, (F.col("vol") - F.col("in")) / small).otherwise(1.0)).filter("pos > 1").groupBy("seed").agg(F.min_by("pos", F.struct("phi", "pos")).alias("cutoff"))
    kept = swept.join(best, "seed").filter("pos <= cutoff AND node <> seed")
    return kept.select("seed", "node", F.lit(1).alias("dist"), F.row_number().over(Window.partitionBy("seed").orderBy("pos")).alias("pos"))
