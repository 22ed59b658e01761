"""Graphs, communities and relevance labels derived from the relational tables.

A graph is edges(src, dst) with src < dst. Projections pair the distinct items of a group by an equi-join on the group.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .io import canonical, table


def project(df: DataFrame, item: str, group: str | list[str]) -> DataFrame:
    """Pairs of items that share a group, with the number of shared groups: src, dst, weight."""
    keys = [group] if isinstance(group, str) else group
    left = df.select(*[F.col(k).alias(f"g{i}") for i, k in enumerate(keys)], F.col(item).cast("long").alias("src")).dropna().distinct()
    right = left.withColumnRenamed("src", "dst")
    return left.join(right, [f"g{i}" for i in range(len(keys))]).filter("src < dst").groupBy("src", "dst").agg(F.count(F.lit(1)).alias("weight"))


def _copart(spark: SparkSession, sf_dir: str, keep: Column) -> DataFrame:
    return project(table(spark, sf_dir, "lineitem").filter(keep), "l_partkey", "l_orderkey").select("src", "dst")


def copart(spark, sf_dir) -> DataFrame:
    """Parts bought in one order, on lines of at most ten units."""
    return _copart(spark, sf_dir, F.col("l_quantity") <= 10)


def copart_returned(spark, sf_dir) -> DataFrame:
    return _copart(spark, sf_dir, F.col("l_returnflag") == "R")


def copart_sparse(spark, sf_dir) -> DataFrame:
    return _copart(spark, sf_dir, (F.col("l_returnflag") == "R") & (F.col("l_discount") <= 0.03))


def cosupp_weighted(spark, sf_dir) -> DataFrame:
    """Suppliers by the number of orders they share: src, dst, weight."""
    return project(table(spark, sf_dir, "lineitem"), "l_suppkey", "l_orderkey")


def heavy(weighted: DataFrame, z: float) -> DataFrame:
    """Edges whose weight is at least mean + z standard deviations of all weights."""
    limit = weighted.agg((F.avg("weight") + F.lit(z) * F.stddev_pop("weight")).alias("least"))
    return weighted.join(F.broadcast(limit), F.col("weight") >= F.col("least")).select("src", "dst", "weight")


def cosupp(spark, sf_dir, z: float = 1.5) -> DataFrame:
    return heavy(cosupp_weighted(spark, sf_dir), z).select("src", "dst")


def _near(k: int):
    """Of two blocks of vectors the pairs i, j that can be among the k best of i: within 1e-9 of its k-th best cosine.

    Rows that numpy cannot score as they are (null, of another length, not finite, zero) keep all their pairs.
    """

    def matrix(rows, width):
        plain = [v is not None and len(v) == width and bool(np.isfinite(x := np.asarray(v, dtype="float64")).all()) and bool((x * x).sum() > 0) for v in rows]
        m = np.array([v if ok else np.zeros(width) for v, ok in zip(rows, plain, strict=True)], dtype="float64").reshape(len(rows), width)
        return m / np.where(plain, np.sqrt((m * m).sum(axis=1)), 1.0)[:, None], np.array(plain, dtype=bool)

    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        i, j = left["i"].to_numpy(dtype="int64"), right["j"].to_numpy(dtype="int64")
        width = next((len(v) for v in [*left["v"], *right["w"]] if v is not None), 0)
        a, good = matrix(list(left["v"]), width)
        b, fine = matrix(list(right["w"]), width)
        score, other = a @ b.T, i[:, None] != j[None, :]
        open_ = ~np.broadcast_to(fine[None, :], score.shape)
        score[~other | open_] = -np.inf
        least = np.partition(score, -k, axis=1)[:, -k] if k < len(j) else np.full(len(i), -np.inf)
        keep = other & ((score >= least[:, None] - 1e-9) | open_ | ~good[:, None])
        x, y = np.nonzero(keep)
        return pd.DataFrame({"i": i[x], "j": j[y]})

    return run


def knn(df: DataFrame, id_col: str, vec_col: str, k: int, rows_a_block: int = 2048) -> DataFrame:
    """An edge where either vector is among the other's k nearest by cosine, ties to the smaller id; all pairs, in blocks.

    The number of blocks follows the table. A pair of blocks is compared as matrices and passes on the pairs that rounding
    leaves open for the k best; those are scored again one by one, so order and ties do not depend on the matrix product.
    """
    v = F.col(vec_col).cast("array<double>")
    rows = df.select(F.col(id_col).cast("long").alias("i"), v.alias("v"))
    blocks = max(1, -(-rows.count() // rows_a_block))
    norm = F.sqrt(F.aggregate("v", F.lit(0.0), lambda a, x: a + x * x))
    dealt = rows.filter("i IS NOT NULL").withColumn("b", F.pmod(F.xxhash64("i"), F.lit(blocks)))
    every = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long")))
    left = dealt.withColumn("c", every)
    right = dealt.select(F.col("i").alias("j"), F.col("v").alias("w"), F.col("b").alias("c")).withColumn("b", every)
    open_ = left.groupBy("b", "c").cogroup(right.groupBy("b", "c")).applyInPandas(_near(k), "i long, j long").distinct()
    one = rows.withColumn("n", norm)
    two = one.select(F.col("i").alias("j"), F.col("v").alias("w"), F.col("n").alias("m"))
    dot = F.aggregate(F.zip_with("v", "w", lambda x, y: x * y), F.lit(0.0), lambda a, x: a + x)
    scored = open_.join(one, "i").join(two, "j").select("i", "j", (dot / (F.col("n") * F.col("m"))).alias("s"))
    best = scored.withColumn("r", F.row_number().over(Window.partitionBy("i").orderBy(F.desc("s"), "j"))).filter(F.col("r") <= k)
    return canonical(best.select(F.col("i").alias("src"), F.col("j").alias("dst")))


def embknn(spark, sf_dir, k: int = 5) -> DataFrame:
    return knn(table(spark, sf_dir, "embeddings"), "vec_id", "embedding", k)


def couser(spark, sf_dir, seconds: int = 60) -> DataFrame:
    """Users with an event of one type in one epoch-aligned bucket."""
    events = table(spark, sf_dir, "events").select("user_id", "event_type", F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / (seconds * 1_000_000)).alias("bucket"))
    return project(events, "user_id", ["event_type", "bucket"]).select("src", "dst")


def couser_within(spark, sf_dir, seconds: int = 60) -> DataFrame:
    """Users with events of one type at most ``seconds`` apart: an interval join by bucket and its neighbours."""
    us = seconds * 1_000_000
    events = table(spark, sf_dir, "events").select("user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("t")).withColumn("bucket", F.floor(F.col("t") / us))
    other = events.select(F.col("user_id").alias("v"), "event_type", F.col("t").alias("t2"), F.explode(F.array(*[F.col("bucket") + d for d in (-1, 0, 1)])).alias("bucket"))
    met = events.join(other, ["event_type", "bucket"]).filter((F.col("user_id") < F.col("v")) & (F.abs(F.col("t") - F.col("t2")) <= us))
    return met.select(F.col("user_id").cast("long").alias("src"), F.col("v").cast("long").alias("dst")).distinct()


def cocust(spark, sf_dir) -> DataFrame:
    """Customers who bought one part from one supplier."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey")
    bought = lines.join(table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    return project(bought, "o_custkey", ["l_partkey", "l_suppkey"]).select("src", "dst")


def supp_part(spark, sf_dir) -> DataFrame:
    """Supplier - part (ids from 1,000,000) of returned lines of at most ten units: no triangles."""
    lines = table(spark, sf_dir, "lineitem").filter((F.col("l_returnflag") == "R") & (F.col("l_quantity") <= 10))
    return canonical(lines.select(F.col("l_suppkey").alias("src"), (F.col("l_partkey") + 1_000_000).alias("dst")))


def nation_cliques(spark, sf_dir) -> DataFrame:
    return project(table(spark, sf_dir, "nation"), "n_nationkey", "n_regionkey").select("src", "dst")


GRAPHS = {
    "copart": copart, "copart_returned": copart_returned, "copart_sparse": copart_sparse, "cosupp_1.5": cosupp, "cosupp_2.0": lambda s, d: cosupp(s, d, 2.0),
    "embknn": embknn, "couser": couser, "cocust": cocust, "supp_part": supp_part, "nation_cliques": nation_cliques,
}


def communities(spark, sf_dir, kind: str) -> DataFrame:
    """node, community_id: parts by brand, customers by nation, vectors by label."""
    name, node, by = {"brand": ("part", "p_partkey", "p_brand"), "nation": ("customer", "c_custkey", "c_nationkey"), "label": ("embeddings", "vec_id", "label")}[kind]
    return table(spark, sf_dir, name).select(F.col(node).cast("long").alias("node"), F.col(by).cast("string").alias("community_id"))


def supplier_hindex(spark, sf_dir) -> DataFrame:
    """node, rel: h-index of suppliers, a part counting as a paper and its orders from the supplier as citations."""
    cited = table(spark, sf_dir, "lineitem").select("l_suppkey", "l_partkey", "l_orderkey").distinct().groupBy("l_suppkey", "l_partkey").agg(F.count(F.lit(1)).alias("n"))
    ranked = cited.withColumn("r", F.row_number().over(Window.partitionBy("l_suppkey").orderBy(F.desc("n"), "l_partkey")))
    return ranked.groupBy(F.col("l_suppkey").cast("long").alias("node")).agg(F.max(F.least("r", "n")).cast("double").alias("rel"))


def numbered_rows(df: DataFrame, key: str) -> DataFrame:
    """id: the distinct keys numbered from 0 in rising order, in two levels, so that no task sorts them all."""
    keys = df.select(F.col(key).cast("long").alias("k")).dropna().distinct().withColumn("part", F.shiftright("k", 12))
    starts = keys.groupBy("part").agg(F.count(F.lit(1)).alias("n")).withColumn("start", F.sum("n").over(Window.orderBy("part")) - F.col("n")).select("part", "start")
    inner = keys.withColumn("r", F.row_number().over(Window.partitionBy("part").orderBy("k")) - 1)
    return inner.join(starts, "part").select((F.col("start") + F.col("r")).alias("id"))


def held_sizes(spark, sf_dir) -> DataFrame:
    """n: the numbers of distinct parts that orders have; the parts of an order, all joined, hold every pattern of so many nodes."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").dropna().distinct()
    return lines.groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("n")).select("n").distinct()


def first_by_digest(df: DataFrame, columns: list[str], n: int) -> DataFrame:
    """The ``n`` rows with the lowest md5 of their columns joined by |: a sample that every engine draws alike."""
    return df.withColumn("digest_", F.md5(F.concat_ws("|", *[F.col(c).cast("string") for c in columns]))).orderBy("digest_").limit(n).drop("digest_")
