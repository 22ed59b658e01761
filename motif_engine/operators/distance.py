"""Distances by level-synchronous search from many sources at once, on any symmetric adjacency w(u, v).

With w the motif adjacency the levels are lengths of motif chains; with w the graph itself they are plain distances. A
level is one join of the frontier with w. As w is symmetric, a node met at level d + 1 was seen before only at d or
d - 1, so the anti-join needs those two levels and not all that was visited. Every level is written to the shared
folder, and the driver sees one truth value. A w of up to HELD rows is given whole to every task, which takes all steps
of its sources (``held``); the results are the same.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator
from itertools import count

import numpy as np
from pyspark import Broadcast
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.lineage import cut, discard, stored
from . import held

#: Rows of w up to which a search gives every worker all of it (4 bytes a row, 16 a node), as a join broadcasts a small side.
HELD = 1 << 23


def depths(most: int | None) -> Iterable[int]:
    """1, 2, ... up to the caller's bound, or without an end."""
    return count(1) if most is None else range(1, most + 1)


def _fits(w: DataFrame, groups: DataFrame | None = None) -> bool:
    return w.count() + (0 if groups is None else groups.count()) <= HELD


def _searched(w: DataFrame, search: Callable[[Broadcast], DataFrame], groups: DataFrame | None = None) -> DataFrame:
    """What is found with all of w, and of groups, in every task."""
    graph = held.graph(w, groups)
    found = cut(search(graph))
    graph.unpersist()
    return found


def _kept(w: DataFrame) -> DataFrame:
    return w.select("u", "v") if getattr(w, "is_cut", False) else cut(w.select("u", "v"))


def levels(w: DataFrame, sources: DataFrame, max_depth: int | None = None, stop: Callable[[DataFrame], DataFrame] | None = None, strict: bool = False) -> DataFrame:
    """sources(src) -> src, node, dist, the sources themselves at 0.

    The search ends when no node is left. ``max_depth`` is the caller's own bound; with ``strict`` nodes beyond it are an
    error. ``stop`` may narrow a new frontier, given src, node, dist.
    """
    w = _kept(w)
    now = cut(sources.select("src").distinct().select("src", F.col("src").alias("node"), F.lit(0).alias("dist")))
    if stop is None and not strict and {*dict(w.dtypes).values(), dict(now.dtypes)["src"]} == {"bigint"} and _fits(w):
        return now.unionByName(_searched(w, lambda graph: held.over(graph, now.select("src"), held.levels(max_depth), "src long, node long, dist int")))
    before, found, open_ = None, now, now
    for depth in depths(max_depth):
        met = open_.join(w, F.col("node") == F.col("u")).select("src", F.col("v").alias("node")).distinct()
        met = met.join(now.select("src", "node"), ["src", "node"], "left_anti")
        if before is not None:
            met = met.join(before.select("src", "node"), ["src", "node"], "left_anti")
        fresh = cut(met.withColumn("dist", F.lit(depth)))
        if fresh.isEmpty():
            return found
        found, before, now = found.unionByName(fresh), now, fresh
        open_ = stop(fresh) if stop else fresh
    if strict:
        raise RuntimeError(f"nodes are left beyond depth {max_depth}")
    return found


def all_pairs(w: DataFrame, sources: DataFrame | None = None, max_depth: int | None = None) -> DataFrame:
    """src, node, dist from every node of w, or from sources(id)."""
    start = (w.select(F.col("u").alias("src")) if sources is None else sources.select(F.col("id").alias("src"))).distinct()
    return levels(w, start, max_depth)


def pairs(w: DataFrame, wanted: DataFrame, max_depth: int | None = None) -> DataFrame:
    """wanted(s, t) -> s, t, dist, reachable. Both ends of a pair are searched, each half of the way, 64 pairs a row.

    A row is a node with two sets of 64 bits, the pairs of a block whose s and whose t has the node on its ring. Once no
    distance below 2d - 1 is left, a pair is 2d - 1 apart if the ring d of s meets the ring d - 1 of t, and 2d if the
    two rings d meet. An end whose ring is empty has seen its component, so its pairs are out of reach. Pairs that are
    settled are searched no further. A pair of equal nodes has distance 0; an unreachable pair has a null distance.
    A w of up to HELD rows is given whole to every task, which takes all steps of its pairs at once.
    """
    wanted = cut(wanted.select("s", "t"))
    apart = wanted.filter("s <> t").distinct()
    if apart.isEmpty():
        return _all_told(wanted, None, max_depth)
    w = w.select("u", "v") if getattr(w, "is_cut", False) else stored(w.select("u", "v"))
    if _fits(w):
        found = _searched(w, lambda graph: held.over(graph, apart, lambda g, rows: _pairs_of(g, rows, max_depth), "s long, t long, dist int"))
        if hasattr(w, "stored_at"):
            discard(w)
        return _all_told(wanted, found, max_depth)
    order = Window.partitionBy("part").orderBy("s", "t")
    placed = apart.withColumn("part", F.shiftright(F.col("s").cast("long"), 12)).withColumn("r", F.row_number().over(order) - 1)
    left = cut(placed.select("s", "t", "part", F.shiftright("r", 6).alias("sub"), F.col("r").bitwiseAND(63).alias("bit")))
    none, block = F.lit(0).cast("long"), ["part", "sub"]
    bit = F.expr("shiftleft(1L, bit)")
    ends = left.select(F.col("s").alias("node"), *block, bit.alias("f"), none.alias("t")).unionByName(left.select(F.col("t").alias("node"), *block, none.alias("f"), bit.alias("t")))
    now = stored(ends.groupBy("node", *block).agg(F.bit_or("f").alias("f"), F.bit_or("t").alias("t")))
    before, found = None, None
    for depth in count(1):
        if left.isEmpty() or (max_depth is not None and 2 * depth - 1 > max_depth):
            break
        open_ = left.groupBy(*block).agg(F.bit_or(bit).alias("open"))
        going = now.join(open_, block).select("node", *block, F.col("f").bitwiseAND(F.col("open")).alias("f"), F.col("t").bitwiseAND(F.col("open")).alias("t")).filter("f <> 0 OR t <> 0")
        met = going.join(w, F.col("node") == F.col("u")).select(F.col("v").alias("node"), *block, "f", "t", none.alias("f_seen"), none.alias("t_seen"), none.alias("t_now"))
        for old in (now, before):
            if old is not None:
                met = met.unionByName(old.select("node", *block, none.alias("f"), none.alias("t"), F.col("f").alias("f_seen"), F.col("t").alias("t_seen"), (F.col("t") if old is now else none).alias("t_now")))
        new = lambda x: F.bit_or(x).bitwiseAND(F.bitwise_not(F.bit_or(f"{x}_seen"))).alias(x)
        fresh = stored(met.groupBy("node", *block).agg(new("f"), new("t"), F.bit_or("t_now").alias("t_now")).filter("f <> 0 OR t <> 0"))
        meeting = fresh.groupBy(*block).agg(*[F.bit_or(x).alias(y) for x, y in ((F.expr("f & t_now"), "odd"), (F.expr("f & t"), "even"), (F.col("f"), "f_on"), (F.col("t"), "t_on"))])
        has = lambda x: F.expr(f"shiftright({x}, bit) & 1") == 1
        told = left.join(meeting, block).select("s", "t", *block, "bit", F.when(has("odd"), 2 * depth - 1).when(has("even"), 2 * depth).alias("dist"), (has("f_on") & has("t_on")).alias("on"))
        told = cut(told.filter("dist IS NOT NULL OR on"))
        hit, left = told.filter("dist IS NOT NULL").select("s", "t", "dist"), told.filter("dist IS NULL").drop("dist", "on")
        found = hit if found is None else found.unionByName(hit)
        if before is not None:
            discard(before)
        before, now = now, fresh.drop("t_now")
        now.stored_at = fresh.stored_at
    discard(now, *[x for x in (before, w) if hasattr(x, "stored_at")])
    return _all_told(wanted, found, max_depth)


def _all_told(wanted: DataFrame, found: DataFrame | None, max_depth: int | None) -> DataFrame:
    """wanted(s, t) with what was found(s, t, dist) of its pairs of different nodes."""
    found = wanted.select("s", "t", F.lit(0).alias("dist")).filter("false") if found is None else found
    found = found if max_depth is None else found.filter(F.col("dist") <= max_depth)
    out = wanted.join(found, ["s", "t"], "left")
    dist = F.when(F.col("s") == F.col("t"), F.lit(0)).otherwise(F.col("dist"))
    return out.select("s", "t", dist.alias("dist"), dist.isNotNull().alias("reachable"))


def _pairs_of(graph: held.Graph, rows: np.ndarray, max_depth: int | None) -> Iterator[tuple[np.ndarray, ...]]:
    """s, t, dist of those of up to 64 pairs that are within reach of each other: the search of ``pairs``."""
    s, t = rows.T
    dist = _together(graph.ids, graph.lists.begin[:-1], graph.lists.begin[1:], graph.lists.near, s, t, max_depth)
    yield s[dist > 0], t[dist > 0], dist[dist > 0]


def _together(ids: np.ndarray, begin: np.ndarray, end: np.ndarray, near: np.ndarray, s: np.ndarray, t: np.ndarray, max_depth: int | None) -> np.ndarray:
    """Distances of up to 64 pairs, 0 if out of reach; node ids[i] has the neighbours near[begin[i]:end[i]]."""
    dist, n = np.zeros(len(s), np.int32), len(ids)
    if not n:
        return dist
    places = [np.minimum(np.searchsorted(ids, x), n - 1) for x in (s, t)]
    there = (ids[places[0]] == s) & (ids[places[1]] == t)
    bits = np.uint64(1) << np.arange(len(s), dtype=np.uint64)
    join = np.bitwise_or
    seen, now, met = (np.zeros((2, n), np.uint64) for _ in range(3))
    for side in (0, 1):
        join.at(now[side], places[side][there], bits[there])
    seen |= now
    at = np.unique(np.concatenate([p[there] for p in places]))
    for depth in count(1):
        open_ = join.reduce(bits[there], initial=np.uint64(0))
        if not open_ or (max_depth is not None and 2 * depth - 1 > max_depth):
            return dist
        going = at[(now[:, at] & open_).any(axis=0)]
        sizes = end[going] - begin[going]
        to = near[np.arange(sizes.sum()) + np.repeat(begin[going] - np.cumsum(sizes) + sizes, sizes)]
        for side in (0, 1):
            join.at(met[side], to, np.repeat(now[side, going] & open_, sizes))
        here = np.unique(to)
        fresh = met[:, here] & ~seen[:, here]
        odd, even = join.reduce(fresh[0] & now[1, here]), join.reduce(fresh[0] & fresh[1])
        on = join.reduce(fresh[0]) & join.reduce(fresh[1])
        met[:, here] = 0
        now[:, at] = 0
        now[:, here] = fresh
        seen[:, here] |= fresh
        at = here
        dist[there & (bits & odd != 0)] = 2 * depth - 1
        dist[there & (bits & ~odd & even != 0)] = 2 * depth
        there &= bits & ~(odd | even) & on != 0


def single_pair(w: DataFrame, s: int, t: int, plain: DataFrame | None = None, diameter: int = 1, max_depth: int | None = None) -> tuple[int | None, int]:
    """(distance or None, frontier rows expanded) of one pair.

    With ``plain`` (node, dist: plain distances to t) the search is guided: levels as in the unguided search, but a node
    is dropped when its level plus the lower bound ceil(plain / diameter) is above a known upper bound, which is the
    sum over the plain path where every step is in w. Exactness does not rest on the order of expansion.
    """
    if s == t:
        return 0, 0
    w = cut(w.select("u", "v"))
    spark = w.sparkSession
    now = spark.createDataFrame([(s,)], "node long")
    before, expanded = None, 0
    limit = None
    bound = None
    if plain is not None:
        bound = cut(plain.select("node", F.ceil(F.col("dist") / diameter).cast("int").alias("least")))
        edges_in_w = w.join(plain.select(F.col("node").alias("u"), F.col("dist").alias("du")), "u").join(plain.select(F.col("node").alias("v"), F.col("dist").alias("dv")), "v").filter("dv = du - 1").select("u", "v")
        limit = _descends(edges_in_w, plain, s)
    for depth in depths(max_depth):
        expanded += now.count()
        met = now.join(w, F.col("node") == F.col("u")).select(F.col("v").alias("node")).distinct().join(now, "node", "left_anti")
        if before is not None:
            met = met.join(before, "node", "left_anti")
        if bound is not None and limit is not None:
            met = met.join(bound, "node").filter(F.col("least") + depth <= limit).select("node")
        fresh = cut(met)
        if not fresh.filter(F.col("node") == t).isEmpty():
            return depth, expanded
        if fresh.isEmpty():
            return None, expanded
        before, now = now, fresh
    return None, expanded


def _descends(steps: DataFrame, plain: DataFrame, s: int) -> int | None:
    """The plain distance of s if some shortest plain path from s runs within w: an upper bound on the chain."""
    row = plain.filter(F.col("node") == s).select("dist").first()
    if row is None:
        return None
    at = steps.sparkSession.createDataFrame([(s,)], "node long")
    for _ in range(row.dist):
        at = cut(at.join(steps, F.col("node") == F.col("u")).select(F.col("v").alias("node")).distinct())
        if at.isEmpty():
            return None
    return row.dist


def effort(w: DataFrame, wanted: DataFrame, plain: DataFrame | None = None, diameter: int = 1) -> DataFrame:
    """s, t, expanded: the frontier rows that single_pair() expands for each of wanted(s, t), all pairs searched together.

    With ``plain`` (t, node, dist: plain distances to each t) the searches are guided as there.
    """
    w, wanted = _kept(w), cut(wanted.select("s", "t").dropna().distinct())
    if _fits(w):
        apart = wanted.filter("s <> t")
        spent = _searched(w, lambda graph: held.over(graph, apart, held.expanded, "s long, t long, expanded long") if plain is None else held.guided(graph, apart, plain, diameter))
        return wanted.join(spent, ["s", "t"], "left").select("s", "t", F.coalesce("expanded", F.lit(0).cast("long")).alias("expanded"))
    now = stored(wanted.filter("s <> t").select("s", "t", F.col("s").alias("node")))
    limit = bound = None
    if plain is not None:
        plain = stored(plain.select("t", "node", "dist"))
        bound = plain.select("t", "node", F.ceil(F.col("dist") / diameter).cast("int").alias("least"))
        limit = cut(_descending(w, plain, now))
    before, spent = None, now.groupBy("s", "t").agg(F.lit(0).cast("long").alias("n")).filter("false")
    for depth in count(1):
        if now.isEmpty():
            break
        spent = cut(spent.unionByName(now.groupBy("s", "t").agg(F.count(F.lit(1)).alias("n"))).groupBy("s", "t").agg(F.sum("n").alias("n")))
        met = now.join(w, F.col("node") == F.col("u")).select("s", "t", F.col("v").alias("node")).distinct()
        for old in (now, before):
            met = met if old is None else met.join(old, ["s", "t", "node"], "left_anti")
        if limit is not None:
            met = met.join(limit, ["s", "t"], "left").join(bound, ["t", "node"], "left").filter(F.col("limit").isNull() | (F.col("least") + depth <= F.col("limit"))).select("s", "t", "node")
        fresh = stored(met)
        if before is not None:
            discard(before)
        there = fresh.filter("node = t").select("s", "t")
        before, now = now, stored(fresh.join(there, ["s", "t"], "left_anti"))
        discard(fresh)
    discard(now, *[x for x in (before, plain) if x is not None])
    return wanted.join(spent, ["s", "t"], "left").select("s", "t", F.coalesce("n", F.lit(0).cast("long")).alias("expanded"))


def _descending(w: DataFrame, plain: DataFrame, start: DataFrame) -> DataFrame:
    """s, t, limit: the plain distance of the pairs of start(s, t, node) of which some shortest plain path runs within w."""
    at = start.join(plain, ["t", "node"]).select("s", "t", "node", F.col("dist").alias("limit"))
    out = at.filter("false").select("s", "t", "limit")
    to = plain.select("t", F.col("node").alias("v"), "dist")
    for step in count(1):
        at = cut(at.join(w, F.col("node") == F.col("u")).join(to, ["t", "v"]).filter(F.col("dist") == F.col("limit") - step).select("s", "t", F.col("v").alias("node"), "limit").distinct())
        if at.isEmpty():
            return out
        out = out.unionByName(at.filter("node = t").select("s", "t", "limit"))


def lower_bound(plain: DataFrame, diameter: int) -> DataFrame:
    """s, t, least: no motif chain is shorter than the plain distance over the motif's diameter, rounded up."""
    return plain.select("s", "t", F.ceil(F.col("dist") / diameter).cast("int").alias("least"))


def witness(w: DataFrame, s: int, t: int, every: bool = False, max_depth: int | None = None) -> DataFrame:
    """path (ARRAY of nodes from s to t): one shortest path of w, or all of them."""
    spark = w.sparkSession
    w = cut(w.select("u", "v"))
    reach = levels(w, spark.createDataFrame([(s,)], "src long"), max_depth)
    row = reach.filter(F.col("node") == t).select("dist").first()
    if row is None:
        return spark.createDataFrame([], "path array<bigint>")
    at = cut(reach.select("node", "dist"))
    paths = spark.createDataFrame([([t],)], "path array<bigint>")
    for d in range(row.dist - 1, -1, -1):
        ring = at.filter(F.col("dist") == d).select("node")
        paths = paths.join(w, F.element_at("path", 1) == F.col("v")).join(ring, F.col("u") == F.col("node"), "left_semi").select(F.concat(F.array("u"), F.col("path")).alias("path"))
        if not every:
            paths = paths.groupBy(F.element_at("path", 1).alias("k")).agg(F.min("path").alias("path")).select("path")
        paths = cut(paths)
    return paths if every else paths.orderBy("path").limit(1)


def count_paths(w: DataFrame, s: int, t: int) -> int:
    """How many shortest paths of w lead from s to t: counted level by level, none listed."""
    w = cut(w.select("u", "v"))
    now = w.sparkSession.createDataFrame([(s, 1)], "node long, n long")
    before = None
    while True:
        hit = now.filter(F.col("node") == t).select("n").first()
        if hit is not None:
            return hit.n
        met = now.join(w, F.col("node") == F.col("u")).groupBy(F.col("v").alias("node")).agg(F.sum("n").alias("n")).join(now.select("node"), "node", "left_anti")
        if before is not None:
            met = met.join(before.select("node"), "node", "left_anti")
        before, now = now, cut(met)
        if now.isEmpty():
            return 0


def steps_of(paths: DataFrame, incidence: DataFrame, bridges: DataFrame | None = None) -> DataFrame:
    """path_no, pos, a, b, via, inst_id: what each step of the paths runs through, all shared instances or a bridge."""
    numbered = paths.select(F.md5(F.concat_ws(",", F.transform("path", lambda x: x.cast("string")))).alias("path_no"), F.posexplode(F.arrays_zip(F.slice("path", 1, F.size("path") - 1).alias("a"), F.slice("path", 2, F.size("path") - 1).alias("b"))).alias("pos", "p")).select("path_no", "pos", "p.a", "p.b")
    left, right = incidence.select(F.col("node").alias("a"), "inst_id"), incidence.select(F.col("node").alias("b"), F.col("inst_id").alias("i2"))
    motif = numbered.join(left, "a").join(right, (numbered.b == right.b) & (F.col("inst_id") == F.col("i2"))).select("path_no", "pos", "a", numbered.b, F.lit("motif").alias("via"), "inst_id")
    if bridges is None:
        return motif
    hop = numbered.join(bridges, (F.least("a", "b") == F.col("src")) & (F.greatest("a", "b") == F.col("dst"))).select("path_no", "pos", "a", "b", F.lit("bridge").alias("via"), F.lit(None).cast("string").alias("inst_id"))
    return motif.unionByName(hop)


def explain_subgraph(edges: DataFrame, bridges: DataFrame, found: DataFrame, paths: DataFrame) -> DataFrame:
    """src, dst, is_bridge: data edges inside an instance that carries a step of a shortest chain, and the bridges crossed."""
    from .enumerate import incidence

    member = incidence(found)
    used = steps_of(paths, member, bridges)
    nodes = member.join(used.filter("via = 'motif'").select("inst_id").distinct(), "inst_id", "left_semi").select("inst_id", "node")
    inner = nodes.select("inst_id", F.col("node").alias("src")).join(nodes.select("inst_id", F.col("node").alias("dst")), "inst_id").filter("src < dst").select("src", "dst").distinct()
    kept = edges.join(inner, ["src", "dst"], "left_semi").select("src", "dst", F.lit(False).alias("is_bridge"))
    crossed = used.filter("via = 'bridge'").select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst")).distinct().withColumn("is_bridge", F.lit(True))
    return kept.join(crossed, ["src", "dst"], "left_anti").unionByName(crossed)


def numbered(sources: DataFrame) -> DataFrame:
    """src, block, bit: a place of its own in a 64-bit block for every source. Ids near each other share blocks."""
    src = sources.select(F.col("src").cast("long").alias("src")).distinct().withColumn("part", F.shiftright("src", 12))
    r = src.withColumn("r", F.row_number().over(Window.partitionBy("part").orderBy("src")) - 1)
    return r.select("src", (F.col("part") * 64 + F.shiftright("r", 6)).alias("block"), F.col("r").bitwiseAND(63).alias("bit"))


def rings(w: DataFrame | None, places: DataFrame, max_depth: int | None = None, groups: DataFrame | None = None, start: DataFrame | None = None) -> Iterator[tuple[int, DataFrame]]:
    """(depth, ring) for each depth from 1 at which a node is met; ring(node, block, bits) has a bit for each source.

    places are numbered() sources. Of one search a level is a row for each node and 64 sources, and a step of w is taken
    once for them together. groups(node, comp) joins all nodes of a group as w would by all pairs of them; w may then be
    None. start(src, node) has the nodes at depth 0, without it each source is its own. A ring may be read until the
    next but one is asked for.
    """
    w = None if w is None else stored(w.select("u", "v"))
    groups = None if groups is None else stored(groups.select("node", "comp"))
    none = F.lit(0).cast("long")
    start = places.withColumn("node", F.col("src")) if start is None else places.join(start, "src")
    now = stored(start.groupBy("node", "block").agg(F.bit_or(F.expr("shiftleft(1L, bit)")).alias("bits")))
    before = None
    for depth in depths(max_depth):
        met = now.filter("false") if w is None else now.join(w, F.col("node") == F.col("u")).select(F.col("v").alias("node"), "block", "bits")
        if groups is not None:
            shared = now.join(groups, "node").groupBy("comp", "block").agg(F.bit_or("bits").alias("bits"))
            met = met.unionByName(groups.join(shared, "comp").select("node", "block", "bits"))
        met = met.withColumn("seen", none)
        for old in (now, before):
            if old is not None:
                met = met.unionByName(old.select("node", "block", none.alias("bits"), F.col("bits").alias("seen")))
        new = F.bit_or("bits").bitwiseAND(F.bitwise_not(F.bit_or("seen")))
        fresh = stored(met.groupBy("node", "block").agg(new.alias("bits")).filter("bits <> 0"))
        if before is not None:
            discard(before)
        before, now = now, fresh
        if fresh.isEmpty():
            break
        yield depth, fresh
    discard(now, *[x for x in (w, before, groups) if x is not None])


def chains(w: DataFrame | None, at: DataFrame, wanted: DataFrame, max_depth: int | None = None, groups: DataFrame | None = None) -> DataFrame:
    """s, t, steps: the fewest steps from a place of s to a place of t; at(x, node) has the places of each end."""
    wanted, at = cut(wanted.select("s", "t").dropna().distinct()), stored(at.select(F.col("x").cast("long").alias("x"), "node"))
    places = cut(numbered(wanted.select(F.col("s").alias("src"))))
    asked = wanted.join(places, F.col("s") == F.col("src")).select("s", "t", "block", "bit")
    out = cut(wanted.join(at.withColumnRenamed("x", "s"), "s").join(at.withColumnRenamed("x", "t"), ["t", "node"]).select("s", "t", F.lit(0).alias("steps")).distinct())
    for depth, ring in rings(w, places, max_depth, groups, at.withColumnRenamed("x", "src")):
        here = ring.join(at, "node").groupBy(F.col("x").alias("t"), "block").agg(F.bit_or("bits").alias("bits"))
        out = out.unionByName(cut(asked.join(here, ["t", "block"]).filter("(shiftright(bits, bit) & 1) = 1").select("s", "t", F.lit(depth).alias("steps"))))
    discard(at)
    return out.groupBy("s", "t").agg(F.min("steps").alias("steps"))


def ring_sizes(w: DataFrame, sources: DataFrame, max_depth: int | None = None) -> DataFrame:
    """src, dist, n: how many nodes each of sources(src) has at each distance above 0."""
    w = _kept(w)
    if _fits(w):
        return _searched(w, lambda graph: held.over(graph, sources.select("src"), held.sizes(max_depth), "src long, dist int, n long"))
    places = cut(numbered(sources))
    out = places.select("src", F.lit(0).alias("dist"), F.lit(0).cast("long").alias("n")).filter("false")
    for depth, ring in rings(w, places, max_depth):
        sums = ring.groupBy("block").agg(F.array(*[F.sum(F.shiftright("bits", i).bitwiseAND(1)) for i in range(64)]).alias("sums"))
        own = cut(sums.join(places, "block").select("src", F.lit(depth).alias("dist"), F.element_at("sums", F.col("bit").cast("int") + 1).alias("n")).filter("n > 0"))
        out = out.unionByName(own)
    return out


def eccentricity(w: DataFrame, max_depth: int | None = None) -> DataFrame:
    """node, ecc: the longest finite distance from each node of w."""
    w = _kept(w)
    if _fits(w):
        return _searched(w, lambda graph: held.over(graph, w.select("u"), held.farthest(max_depth), "node long, ecc int"))
    places = cut(numbered(w.select(F.col("u").alias("src"))))
    out = places.select(F.col("src").alias("node"), F.lit(0).alias("ecc")).filter("false")
    for depth, ring in rings(w, places, max_depth):
        reach = ring.groupBy("block").agg(F.bit_or("bits").alias("bits")).join(places, "block").filter("(shiftright(bits, bit) & 1) = 1")
        out = out.unionByName(cut(reach.select(F.col("src").alias("node"), F.lit(depth).alias("ecc"))))
    return out.groupBy("node").agg(F.max("ecc").alias("ecc"))


def longest(w: DataFrame, max_depth: int | None = None, groups: DataFrame | None = None) -> int:
    """The longest finite distance of w, 0 without nodes; groups as for rings()."""
    w = _kept(w)
    start = w.select(F.col("u").alias("src"))
    start = start if groups is None else start.union(groups.select("node"))
    if _fits(w, groups):
        return _searched(w, lambda graph: held.over(graph, start, held.farthest(max_depth), "src long, ecc int"), groups).agg(F.max("ecc")).first()[0] or 0
    return max((depth for depth, _ in rings(w, cut(numbered(start)), max_depth, groups)), default=0)


def component_stats(w: DataFrame, components: DataFrame, max_depth: int | None = None) -> DataFrame:
    """comp, size, diameter: nodes and longest finite distance of each component; isolated nodes have diameter 0."""
    return components.join(eccentricity(w, max_depth), "node", "left").groupBy("comp").agg(F.count(F.lit(1)).alias("size"), F.coalesce(F.max("ecc"), F.lit(0)).alias("diameter"))


def edge_sharing(found: DataFrame, wanted: DataFrame, max_depth: int | None = None) -> DataFrame:
    """wanted(s, t) -> s, t, dist, reachable: chains in which neighbouring instances share an edge and not just a node.

    found(inst_id, pattern_edges) are instances with their edges, ARRAY<STRUCT<u, v>>, as with_edges() makes them. The
    search runs over data edges, two being neighbours if one instance holds both; a pair's ends enter and leave it by
    the instance edges they are on. Equal nodes have distance 0.
    """
    name = lambda u, v: F.concat_ws(",", F.least(u, v).cast("string"), F.greatest(u, v).cast("string"))
    held = cut(found.select("inst_id", F.explode("pattern_edges").alias("p")).select("inst_id", name(F.col("p.u"), F.col("p.v")).alias("e"), F.array("p.u", "p.v").alias("ends")))
    at = held.select(F.explode("ends").alias("x"), F.col("e").alias("node")).distinct()
    wanted = cut(wanted.select("s", "t").distinct())
    met = chains(None, at, wanted, max_depth, held.select(F.col("e").alias("node"), F.col("inst_id").alias("comp")))
    out = wanted.join(met, ["s", "t"], "left").withColumnRenamed("steps", "d")
    dist = F.when(F.col("s") == F.col("t"), F.lit(0)).otherwise(F.greatest(F.col("d"), F.lit(1)))
    dist = F.when((F.col("s") != F.col("t")) & F.col("d").isNull(), F.lit(None).cast("int")).otherwise(dist)
    return out.select("s", "t", dist.alias("dist"), dist.isNotNull().alias("reachable"))


def with_edges(found: DataFrame, edges: DataFrame) -> DataFrame:
    """found(members) -> inst_id, pattern_edges: the data edges between members, of induced instances the pattern's own."""
    named = found.select(F.concat_ws(",", F.transform("members", lambda x: x.cast("string"))).alias("inst_id"), "members").distinct()
    inside = named.select("inst_id", F.explode("members").alias("src"), "members").select("inst_id", "src", F.explode("members").alias("dst")).filter("src < dst")
    return inside.join(edges, ["src", "dst"], "left_semi").groupBy("inst_id").agg(F.collect_list(F.struct(F.col("src").alias("u"), F.col("dst").alias("v"))).alias("pattern_edges"))
