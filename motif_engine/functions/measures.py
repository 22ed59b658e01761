"""Accuracy and cost measures."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.lineage import cut


def paired_auc(scores: DataFrame, draws: int = 1000, seed: int = 1, parts: int = 256) -> DataFrame:
    """scores(method, x, y, is_link, score) -> method, auc, n_draws: a missing link against a non-link, ties a half.

    A draw is a rank among the pairs of its kind in order of a hash. The hash is cut into ``parts``, so that no window
    holds more than one of them, and the counts of the parts before are added from a small table.
    """
    kind = ["method", "is_link"]
    mark = F.xxhash64("method", "x", "y", F.lit(seed))
    rows = scores.select(*kind, "x", "y", "score", mark.alias("h"), F.pmod(mark, F.lit(parts)).alias("part"))
    counts = cut(rows.groupBy(*kind, "part").agg(F.count(F.lit(1)).alias("n")))
    ahead = counts.withColumn("ahead", F.sum("n").over(Window.partitionBy(*kind).orderBy("part")) - F.col("n")).drop("n")
    place = F.row_number().over(Window.partitionBy(*kind, "part").orderBy("h", "x", "y")) - 1
    ranked = rows.withColumn("place", place).join(ahead, [*kind, "part"]).select(*kind, (F.col("place") + F.col("ahead")).alias("rank"), "score")
    draw = counts.groupBy(*kind).agg(F.sum("n").alias("n")).withColumn("draw", F.explode(F.sequence(F.lit(1), F.lit(draws)))).select(*kind, "draw", F.pmod(F.xxhash64("draw", "is_link", F.lit(seed + 7)), F.col("n")).alias("rank"))
    got = draw.join(ranked, [*kind, "rank"])
    pos, neg = got.filter("is_link").select("method", "draw", F.col("score").alias("sp")), got.filter("NOT is_link").select("method", "draw", F.col("score").alias("sn"))
    win = F.when(F.col("sp") > F.col("sn"), 1.0).when(F.col("sp") == F.col("sn"), 0.5).otherwise(0.0)
    return pos.join(neg, ["method", "draw"]).groupBy("method").agg(F.avg(win).alias("auc"), F.count(F.lit(1)).alias("n_draws"))


def exact_auc(scores: DataFrame, parts: int = 64) -> DataFrame:
    """The same over all pairs, from average ranks: no pair is formed.

    Scores are cut into about ``parts`` ranges of each method by quantiles; a window runs within one range, and what lies
    below a range is added from a table of a row for each range.
    """
    groups = scores.groupBy("method", "score").agg(F.sum(F.col("is_link").cast("long")).alias("p"), F.sum((~F.col("is_link")).cast("long")).alias("n"))
    borders = groups.groupBy("method").agg(F.percentile_approx("score", [i / parts for i in range(1, parts)], 10000).alias("cuts")).withColumnRenamed("method", "c_method")
    dealt = cut(groups.join(borders, F.col("method") == F.col("c_method")).withColumn("range", F.size(F.filter("cuts", lambda c: c < F.col("score")))).select("method", "score", "p", "n", "range"))
    whole = dealt.groupBy("method", "range").agg(F.sum("n").alias("n")).withColumn("ahead", F.coalesce(F.sum("n").over(Window.partitionBy("method").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    by = Window.partitionBy("method", "range").orderBy("score").rowsBetween(Window.unboundedPreceding, -1)
    below = dealt.withColumn("under", F.coalesce(F.sum("n").over(by), F.lit(0))).join(whole.select("method", "range", "ahead"), ["method", "range"])
    return below.groupBy("method").agg((F.sum(F.col("p") * (F.col("ahead") + F.col("under") + F.col("n") / 2)) / (F.sum("p") * F.sum("n"))).alias("auc"))


def holdout(edges: DataFrame, share: int = 10) -> tuple[DataFrame, DataFrame]:
    """(training edges, held-out edges): one in ``share`` by digest of the pair."""
    part = F.pmod(F.conv(F.substring(F.md5(F.concat_ws("|", F.col("src").cast("string"), F.col("dst").cast("string"))), 1, 8), 16, 10).cast("long"), F.lit(share))
    return edges.filter(part != 0), edges.filter(part == 0)


def pair_number(x: str, y: str) -> Column:
    """The first 32 bits of the md5 of x|y: the same in every engine."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", F.col(x).cast("string"), F.col(y).cast("string"))), 1, 8), 16, 10).cast("long")


def matched_pairs(training: DataFrame, held: DataFrame, per_link: int = 20) -> DataFrame:
    """x, y, is_link, stratum: held-out links and as many non-links of the same plain distance in the training graph.

    The stratum is the distance, -1 for pairs out of reach, so links between components are matched as well. Non-links
    join ends of different held-out links that fall into one bucket by digest, about ``per_link`` candidates a link.
    Of each stratum as many pairs of either kind are taken, lowest digest first, as the scarcer kind has; links beyond
    that have no partner and are left out.
    """
    from ..operators import distance
    from ..sources.io import both_ways

    adj = cut(both_ways(training))
    links = cut(held.select(F.col("src").alias("x"), F.col("dst").alias("y")).withColumn("z", pair_number("x", "y")))
    buckets = max(1, links.count() // per_link)
    ends = links.withColumn("b", F.pmod("z", F.lit(buckets)))
    met = ends.select("x", "b").join(ends.select("y", "b"), "b").filter("x < y").select("x", "y").distinct()
    free = met.join(links.select("x", "y"), ["x", "y"], "left_anti").join(training.select(F.col("src").alias("x"), F.col("dst").alias("y")), ["x", "y"], "left_anti")
    both = cut(links.select("x", "y", F.lit(True).alias("is_link")).unionByName(free.withColumn("is_link", F.lit(False))))
    far = distance.pairs(adj, both.select(F.col("x").alias("s"), F.col("y").alias("t")))
    placed = cut(both.join(far.select(F.col("s").alias("x"), F.col("t").alias("y"), F.coalesce("dist", F.lit(-1)).alias("stratum")), ["x", "y"]).withColumn("z", pair_number("x", "y")).withColumn("part", F.shiftright("z", 24).cast("int")))
    counts = placed.groupBy("stratum").agg(F.least(F.sum(F.col("is_link").cast("long")), F.sum((~F.col("is_link")).cast("long"))).alias("most"))
    ahead = placed.groupBy("stratum", "is_link", "part").agg(F.count(F.lit(1)).alias("n")).withColumn("ahead", F.coalesce(F.sum("n").over(Window.partitionBy("stratum", "is_link").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("n")
    rank = F.row_number().over(Window.partitionBy("stratum", "is_link", "part").orderBy("z", "x", "y")) + F.col("ahead")
    return placed.join(ahead, ["stratum", "is_link", "part"]).withColumn("r", rank).join(counts, "stratum").filter("r <= most").select("x", "y", "is_link", "stratum")


def cluster_quality(clusters: DataFrame, community: DataFrame, ks: Iterable[int] = (15,), seeds: DataFrame | None = None) -> DataFrame:
    """clusters(seed, node, pos), community(node, community_id) -> k, precision, recall, f1, n_queries.

    For each prefix of k nodes: hits over k, hits over the whole community of the seed, their harmonic mean; averaged
    over seeds(seed) that have a community, a seed without a cluster counting 0. Without ``seeds`` the clusters' own.
    """
    own = community.select(F.col("node").alias("seed"), "community_id")
    size = own.join(community.groupBy("community_id").agg(F.count(F.lit(1)).alias("members")), "community_id").groupBy("seed").agg(F.sum("members").alias("size"))
    hit = clusters.join(own, "seed").join(community, ["node", "community_id"], "left_semi").select("seed", "node", "pos").distinct()
    ask = clusters.sparkSession.createDataFrame([(int(k),) for k in ks], "k int")
    asked = (clusters if seeds is None else seeds).select("seed").distinct().join(size, "seed").crossJoin(F.broadcast(ask))
    counted = asked.join(hit.select(F.col("seed").alias("s2"), "pos"), (F.col("seed") == F.col("s2")) & (F.col("pos") <= F.col("k")), "left").groupBy("seed", "k", "size").agg(F.count("pos").alias("hits"))
    p, r = F.col("hits") / F.col("k"), F.col("hits") / F.col("size")
    scored = counted.select("k", p.alias("p"), r.alias("r")).withColumn("f", F.when(F.col("p") + F.col("r") > 0, 2 * F.col("p") * F.col("r") / (F.col("p") + F.col("r"))).otherwise(0.0))
    return scored.groupBy("k").agg(F.avg("p").alias("precision"), F.avg("r").alias("recall"), F.avg("f").alias("f1"), F.count(F.lit(1)).alias("n_queries"))


def ndcg(ranking: DataFrame, relevance: DataFrame, ks: Iterable[int] = (10, 30, 50), unlabelled: str = "drop") -> DataFrame:
    """ranking(method, node, score), relevance(node, rel) -> method, k, ndcg. Ties in score go to the smaller node."""
    met = ranking.join(relevance, "node", "inner" if unlabelled == "drop" else "left").withColumn("rel", F.coalesce("rel", F.lit(0.0)))
    ks = [int(k) for k in ks]

    def top(order: str) -> DataFrame:
        """The first max(ks) rows of each method: a rank filter that Spark applies within each partition before the shuffle."""
        place = F.row_number().over(Window.partitionBy("method").orderBy(F.desc(order), "node"))
        return met.select("method", "node", "score", "rel").withColumn("pos", place).filter(F.col("pos") <= max(ks)).select("method", "rel", "pos")

    gain = lambda k: F.sum(F.when(F.col("pos") <= k, F.col("rel") / F.log2(F.col("pos") + 1)).otherwise(0.0))
    found = top("score").groupBy("method").agg(*[gain(k).alias(f"d{k}") for k in ks])
    ideal = top("rel").groupBy("method").agg(*[gain(k).alias(f"i{k}") for k in ks])
    each = found.join(ideal, "method").select("method", F.explode(F.array(*[F.struct(F.lit(k).alias("k"), F.col(f"d{k}").alias("dcg"), F.col(f"i{k}").alias("ideal")) for k in ks])).alias("x"))
    return each.select("method", "x.k", F.when(F.col("x.ideal") > 0, F.col("x.dcg") / F.col("x.ideal")).otherwise(0.0).alias("ndcg"))


def time_queries(run: Callable[[int, int], object], pairs: Iterable[tuple[int, int]]) -> float:
    """Mean seconds of run(s, t)."""
    took = []
    for s, t in pairs:
        began = time.perf_counter()
        run(s, t)
        took.append(time.perf_counter() - began)
    return sum(took) / max(len(took), 1)


def weighted_time(times: DataFrame) -> DataFrame:
    """times(method, seconds, nodes) -> method, seconds: the mean weighted by the graphs' nodes."""
    return times.groupBy("method").agg((F.sum(F.col("seconds") * F.col("nodes")) / F.sum("nodes")).alias("seconds"))


def relative_gain(new: float, old: float) -> float:
    return (new - old) / old if old else float("inf")
