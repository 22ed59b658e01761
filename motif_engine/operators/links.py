"""Scores of candidate links: by motif chains, by plain paths, and the neighbourhood baselines.

Every function takes pairs(x, y) and returns x, y, score, one row for each distinct pair; what a measure does not reach scores 0.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.catalog import Motif, motifs
from ..plans.lineage import cut
from ..sources.io import both_ways
from . import distance


def _filled(pairs: DataFrame, found: DataFrame) -> DataFrame:
    return pairs.select("x", "y").distinct().join(found.select("x", "y", "score"), ["x", "y"], "left").select("x", "y", F.coalesce(F.col("score").cast("double"), F.lit(0.0)).alias("score"))


def _shared(pairs: DataFrame, adj: DataFrame) -> DataFrame:
    """x, y, z: common neighbours."""
    a, b = adj.select(F.col("u").alias("x"), F.col("v").alias("z")), adj.select(F.col("u").alias("y"), F.col("v").alias("z"))
    return pairs.select("x", "y").distinct().join(a, "x").join(b, ["y", "z"])


def degrees(adj: DataFrame) -> DataFrame:
    return adj.groupBy(F.col("u").alias("node")).agg(F.count(F.lit(1)).alias("d"))


def _with_degrees(pairs: DataFrame, adj: DataFrame) -> DataFrame:
    d = degrees(adj)
    return pairs.select("x", "y").distinct().join(d.select(F.col("node").alias("x"), F.col("d").alias("dx")), "x", "left").join(d.select(F.col("node").alias("y"), F.col("d").alias("dy")), "y", "left").select("x", "y", F.coalesce("dx", F.lit(0)).alias("dx"), F.coalesce("dy", F.lit(0)).alias("dy"))


def common_neighbours(pairs: DataFrame, adj: DataFrame) -> DataFrame:
    return _filled(pairs, _shared(pairs, adj).groupBy("x", "y").agg(F.count(F.lit(1)).alias("score")))


def jaccard(pairs: DataFrame, adj: DataFrame) -> DataFrame:
    both = common_neighbours(pairs, adj).join(_with_degrees(pairs, adj), ["x", "y"])
    union = F.col("dx") + F.col("dy") - F.col("score")
    return both.select("x", "y", F.when(union > 0, F.col("score") / union).otherwise(0.0).alias("score"))


def adamic_adar(pairs: DataFrame, adj: DataFrame) -> DataFrame:
    weighted = _shared(pairs, adj).join(degrees(adj).withColumnRenamed("node", "z"), "z")
    return _filled(pairs, weighted.groupBy("x", "y").agg(F.sum(1 / F.log("d")).alias("score")))


def preferential_attachment(pairs: DataFrame, adj: DataFrame) -> DataFrame:
    return _with_degrees(pairs, adj).select("x", "y", (F.col("dx") * F.col("dy")).cast("double").alias("score"))


def friends_measure(pairs: DataFrame, adj: DataFrame) -> DataFrame:
    """Pairs (a neighbour of x, a neighbour of y) that are equal or adjacent."""
    own = pairs.select("x", "y").distinct()
    far = own.join(adj.select(F.col("u").alias("x"), F.col("v").alias("a")), "x").join(adj.select(F.col("u").alias("a"), F.col("v").alias("b")), "a").join(adj.select(F.col("u").alias("y"), F.col("v").alias("b")), ["y", "b"]).select("x", "y")
    found = _shared(pairs, adj).select("x", "y").unionByName(far).groupBy("x", "y").agg(F.count(F.lit(1)).alias("score"))
    return _filled(pairs, found)


def hitting_time(pairs: DataFrame, adj: DataFrame, steps: int = 10, symmetric: bool = False) -> DataFrame:
    """Minus the expected steps of a walk from x until it meets y, cut off at ``steps``."""
    walk = cut(adj.join(degrees(adj).withColumnRenamed("node", "u"), "u").select("u", "v", (1.0 / F.col("d")).alias("p")))
    own = cut(pairs.select("x", "y").distinct())
    state = own.select("x", "y", F.col("x").alias("at"), F.lit(1.0).alias("mass"))
    alive = own.select("x", "y", F.when(F.col("x") == F.col("y"), F.lit(0.0)).otherwise(F.lit(1.0)).alias("left"))
    for _ in range(steps - 1):
        state = cut(state.filter("at <> y").join(walk, F.col("at") == F.col("u")).groupBy("x", "y", F.col("v").alias("at")).agg(F.sum(F.col("mass") * F.col("p")).alias("mass")))
        alive = alive.unionByName(state.filter("at <> y").groupBy("x", "y").agg(F.sum("mass").alias("left")))
    lone = own.join(degrees(adj).withColumnRenamed("node", "x"), "x", "left_anti").filter("x <> y").select("x", "y", F.lit(float(steps - 1)).alias("left"))
    time = alive.unionByName(lone).groupBy("x", "y").agg((-F.sum("left")).alias("score"))
    if not symmetric:
        return _filled(pairs, time)
    back = hitting_time(own.select(F.col("y").alias("x"), F.col("x").alias("y")), adj, steps).select(F.col("y").alias("x"), F.col("x").alias("y"), F.col("score").alias("back"))
    return time.join(back, ["x", "y"]).select("x", "y", (F.col("score") + F.col("back")).alias("score"))


def rooted_pagerank(pairs: DataFrame, adj: DataFrame, alpha: float = 0.85, iters: int = 20) -> DataFrame:
    """Score of y in a walk from x that goes on with probability ``alpha`` and else starts anew at x."""
    walk = cut(adj.join(degrees(adj).withColumnRenamed("node", "u"), "u").select("u", "v", (1.0 / F.col("d")).alias("p")))
    roots = cut(pairs.select(F.col("x").alias("root")).distinct())
    start = roots.select("root", F.col("root").alias("node"), F.lit(1.0 - alpha).alias("r"))
    rank = roots.select("root", F.col("root").alias("node"), F.lit(1.0).alias("r"))
    for _ in range(iters):
        moved = rank.join(walk, F.col("node") == F.col("u")).select("root", F.col("v").alias("node"), (F.col("r") * F.col("p") * alpha).alias("r"))
        rank = cut(moved.unionByName(start).groupBy("root", "node").agg(F.sum("r").alias("r")))
    return _filled(pairs, pairs.select("x", "y").distinct().join(rank, (F.col("x") == F.col("root")) & (F.col("y") == F.col("node"))).select("x", "y", F.col("r").alias("score")))


def motif_common_neighbours(pairs: DataFrame, incidence: DataFrame) -> DataFrame:
    """Instances that hold both ends."""
    a, b = incidence.select(F.col("node").alias("x"), "inst_id"), incidence.select(F.col("node").alias("y"), "inst_id")
    return _filled(pairs, pairs.select("x", "y").distinct().join(a, "x").join(b, ["y", "inst_id"]).groupBy("x", "y").agg(F.count(F.lit(1)).alias("score")))


def inverse_distance(pairs: DataFrame, w: DataFrame, max_depth: int | None = None) -> DataFrame:
    """1 / distance on w; with w the motif adjacency (bridged, enhanced or not) the motif-chain score."""
    found = distance.pairs(w, pairs.select(F.col("x").alias("s"), F.col("y").alias("t")).distinct(), max_depth)
    return found.select(F.col("s").alias("x"), F.col("t").alias("y"), F.when(F.col("dist") > 0, 1.0 / F.col("dist")).otherwise(0.0).alias("score"))


def inverse_motif_distance_bridged(pairs: DataFrame, edges: DataFrame, w: DataFrame, policy: str = "component_first", max_depth: int | None = None) -> DataFrame:
    from .fragments import bridged_distance

    found = bridged_distance(edges, w, pairs.select(F.col("x").alias("s"), F.col("y").alias("t")).distinct(), None, policy, max_depth)
    return found.select(F.col("s").alias("x"), F.col("t").alias("y"), F.when(F.col("dist") > 0, 1.0 / F.col("dist")).otherwise(0.0).alias("score"))


def katz(pairs: DataFrame, adj: DataFrame, length: int = 4, eps: float = 0.01, mode: str = "walk") -> DataFrame:
    """Sum over l of eps^(l-1) times the walks (or simple paths) of length l from x to y.

    Walks are counted by node and length, so the state is at most one row for each source and node; simple paths keep
    their nodes and are for short lengths and sparse graphs.
    """
    own = cut(pairs.select("x", "y").distinct())
    step = adj.select(F.col("u").alias("at"), F.col("v").alias("to"))
    scored = None
    if mode == "walk":
        state = own.select(F.col("x").alias("root")).distinct().select("root", F.col("root").alias("at"), F.lit(1).cast("long").alias("n"))
        for i in range(length):
            state = cut(state.join(step, "at").groupBy("root", F.col("to").alias("at")).agg(F.sum("n").alias("n")))
            part = own.join(state, (F.col("x") == F.col("root")) & (F.col("y") == F.col("at"))).select("x", "y", (F.col("n") * F.lit(eps**i)).alias("score"))
            scored = part if scored is None else scored.unionByName(part)
    elif mode == "simple":
        state = own.select(F.col("x").alias("root")).distinct().select("root", F.col("root").alias("at"), F.array("root").alias("path"))
        for i in range(length):
            state = cut(state.join(step, "at").filter(~F.array_contains("path", F.col("to"))).select("root", F.col("to").alias("at"), F.concat("path", F.array("to")).alias("path")))
            part = own.join(state, (F.col("x") == F.col("root")) & (F.col("y") == F.col("at"))).groupBy("x", "y").agg((F.count(F.lit(1)) * F.lit(eps**i)).alias("score"))
            scored = part if scored is None else scored.unionByName(part)
    else:
        raise ValueError("mode: walk or simple")
    return _filled(own, scored.groupBy("x", "y").agg(F.sum("score").alias("score")))


def motif_katz(pairs: DataFrame, incidence: DataFrame, length: int = 4, eps: float = 0.01, mode: str = "layered") -> DataFrame:
    """Katz over motif instances.

    layered: at level l the instances that touch the layer and hold y are counted, each once; the next layer is their
    nodes without the layer's own. chains: all chains of l instances, neighbours sharing a node and different, from x to
    y (grows with every level; for small graphs).
    """
    own = cut(pairs.select("x", "y").distinct())
    inc = incidence.select("inst_id", "node")
    scored = None
    if mode == "layered":
        layer = own.select(F.col("x").alias("root")).distinct().select("root", F.col("root").alias("node"))
        for i in range(length):
            met = layer.join(inc, "node").select("root", "inst_id").distinct()
            held = cut(met.join(inc, "inst_id").groupBy("root", "node").agg(F.count(F.lit(1)).alias("n")))  # one row a root and node, not one a member
            part = own.join(held, (F.col("x") == F.col("root")) & (F.col("y") == F.col("node"))).select("x", "y", (F.col("n") * F.lit(eps**i)).alias("score"))
            scored = part if scored is None else scored.unionByName(part)
            if i + 1 < length:
                layer = cut(held.select("root", "node").join(layer, ["root", "node"], "left_anti"))
    elif mode == "chains":
        other = inc.select(F.col("inst_id").alias("next"), "node")
        near = cut(inc.join(other, "node").filter("inst_id <> next").select("inst_id", "next").distinct())
        state = own.select(F.col("x").alias("root")).distinct().join(inc, F.col("root") == F.col("node")).select("root", "inst_id", F.lit(1).cast("long").alias("n"))
        for i in range(length):
            state = cut(state)
            ends = state.join(inc, "inst_id")
            part = own.join(ends, (F.col("x") == F.col("root")) & (F.col("y") == F.col("node"))).groupBy("x", "y").agg((F.sum("n") * F.lit(eps**i)).alias("score"))
            scored = part if scored is None else scored.unionByName(part)
            state = state.join(near, "inst_id").groupBy("root", F.col("next").alias("inst_id")).agg(F.sum("n").alias("n"))
    else:
        raise ValueError("mode: layered or chains")
    return _filled(own, scored.groupBy("x", "y").agg(F.sum("score").alias("score")))


def with_bridges(incidence: DataFrame, bridge: DataFrame) -> DataFrame:
    """Incidence in which every bridge counts as an instance of two nodes."""
    name = F.concat(F.lit("bridge:"), F.col("src").cast("string"), F.lit(","), F.col("dst").cast("string"))
    return incidence.select("inst_id", "node").unionByName(bridge.select(name.alias("inst_id"), F.explode(F.array("src", "dst")).alias("node")))


def similarity_matrix(nodes: DataFrame, w: DataFrame, max_depth: int | None = None) -> DataFrame:
    """s, t, similarity = 1 / distance for all ordered pairs of nodes(id), whose number the caller keeps small."""
    ids = nodes.select(F.col("id").alias("s"))
    pairs = ids.join(ids.select(F.col("s").alias("t")), F.col("s") != F.col("t"))
    found = distance.pairs(w, pairs, max_depth)
    return found.select("s", "t", F.when(F.col("dist").isNull(), F.lit(0.0)).otherwise(1.0 / F.col("dist")).alias("similarity"))


def motif_features(pairs: DataFrame, edges: DataFrame, sizes: tuple[int, ...] = (3, 4), found: list[Motif] | None = None) -> DataFrame:
    """x, y, features (ARRAY<BIGINT>): for each pattern, the induced instances that hold both ends once the link is added.

    Only the neighbourhood that an instance with both ends can reach is grown: both ends are the first two nodes.
    """
    adj = cut(both_ways(edges))
    own = cut(pairs.select("x", "y").distinct())
    wanted = found or [m for m in motifs(max(sizes)) if m.n in sizes]
    keys = {m.canonical(): i for i, m in enumerate(wanted)}
    counted = None
    for n in sorted({m.n for m in wanted}):
        sets = _around(own, adj, n)
        shape = _shape_of(sets, adj, n, keys)
        counted = shape if counted is None else counted.unionByName(shape)
    listed = counted.groupBy("x", "y").pivot("k", list(range(len(wanted)))).agg(F.sum("n"))
    filled = own.join(listed, ["x", "y"], "left")
    return filled.select("x", "y", F.array(*[F.coalesce(F.col(str(i)), F.lit(0)).cast("long") for i in range(len(wanted))]).alias("features"))


def _around(own: DataFrame, adj: DataFrame, n: int) -> DataFrame:
    """x, y, more: connected node sets of size n that hold x and y, counting x - y as linked; more is sorted."""
    rows = own.select("x", "y", F.array().cast("array<bigint>").alias("more"))
    for _ in range(n - 2):
        at = rows.withColumn("at", F.explode(F.concat(F.array("x", "y"), "more")))
        rows = at.join(adj, F.col("at") == F.col("u")).filter("v <> x AND v <> y AND NOT array_contains(more, v)").select("x", "y", F.array_sort(F.concat("more", F.array("v"))).alias("more")).distinct()
    return rows


def _shape_of(sets: DataFrame, adj: DataFrame, n: int, keys: dict) -> DataFrame:
    """x, y, k (number of the pattern), n: the induced pattern of each set, looked up by its edge bits."""
    from itertools import combinations

    slots = list(combinations(range(n), 2))
    all_ = F.concat(F.array("x", "y"), F.col("more"))
    rows = sets.select("x", "y", all_.alias("m"))
    pairs = rows.select("x", "y", "m", F.explode(F.array(*[F.struct(F.lit(i).alias("bit"), F.element_at("m", a + 1).alias("u"), F.element_at("m", b + 1).alias("v")) for i, (a, b) in enumerate(slots)])).alias("p")).select("x", "y", "m", "p.*")
    hit = pairs.join(adj, ["u", "v"], "left_semi").select("x", "y", "m", "bit").unionByName(rows.select("x", "y", "m", F.lit(0).alias("bit"))).distinct()
    bits = hit.groupBy("x", "y", "m").agg(F.sum(F.expr("shiftleft(1, bit)")).cast("int").alias("bits"))
    names = []
    for mask in range(1 << len(slots)):
        m = Motif("", n, frozenset(e for i, e in enumerate(slots) if mask >> i & 1))
        if mask & 1 and m.connected and m.canonical() in keys:
            names.append((mask, keys[m.canonical()]))
    table = sets.sparkSession.createDataFrame(names, "bits int, k int")
    return bits.join(F.broadcast(table), "bits").groupBy("x", "y", "k").agg(F.count(F.lit(1)).alias("n"))


def train_gbt(rows: DataFrame, rounds: int = 20, depth: int = 4, seed: int = 5):
    """Gradient-boosted trees on rows(features, label)."""
    from pyspark.ml.classification import GBTClassifier
    from pyspark.ml.functions import array_to_vector

    data = rows.select(array_to_vector(F.col("features").cast("array<double>")).alias("v"), F.col("label").cast("double").alias("label"))
    return GBTClassifier(featuresCol="v", labelCol="label", maxIter=rounds, maxDepth=depth, seed=seed).fit(data)


def score_gbt(model, rows: DataFrame) -> DataFrame:
    """x, y, score: the probability of a link."""
    from pyspark.ml.functions import array_to_vector, vector_to_array

    out = model.transform(rows.select("x", "y", array_to_vector(F.col("features").cast("array<double>")).alias("v")))
    return out.select("x", "y", F.element_at(vector_to_array("probability"), 2).alias("score"))


def named(method: str, scores: DataFrame) -> DataFrame:
    return scores.select(F.lit(method).alias("method"), "x", "y", "score")
