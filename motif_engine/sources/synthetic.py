"""Synthetic graphs grown by preference, in a form that is computed in one pass."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .io import canonical


def preferential_attachment(spark: SparkSession, n: int | None, m: int = 2, seed: int = 1, hops: int = 24, nodes: DataFrame | None = None) -> DataFrame:
    """A copying model: node v > 0 draws ``m`` earlier places; a place is an earlier node or, half the time, whatever that
    node's own draw led to. Every draw is a hash of (v, draw, seed), so all chains of draws are followed without a sequence.

    nodes(id) are the rows of a table, numbered from 0 without gaps; without ``n`` all of them grow."""
    ids = spark.range(1, n) if nodes is None else nodes.select("id").filter(F.col("id") > 0).filter(F.lit(True) if n is None else F.col("id") < n)
    draws = ids.select(F.col("id").alias("dst"), F.explode(F.sequence(F.lit(0), F.lit(m - 1))).alias("k"))
    pick = lambda v, k: F.pmod(F.xxhash64(v, k, F.lit(seed)), v)  # noqa: E731  an earlier node

    def follow(acc, h):
        coin = F.pmod(F.xxhash64(acc["at"], acc["k"], h, F.lit(seed + 1)), F.lit(2))
        go = acc["open"] & (coin == 1) & (acc["at"] > 0)
        return F.struct(F.when(go, pick(acc["at"], acc["k"])).otherwise(acc["at"]).alias("at"), acc["k"].alias("k"), go.alias("open"))

    start = F.struct(pick(F.col("dst"), F.col("k")).alias("at"), F.col("k").alias("k"), F.lit(True).alias("open"))
    state = draws.select(F.aggregate(F.sequence(F.lit(1), F.lit(hops)), start, follow, lambda acc: acc["at"]).alias("at"), "dst")
    return canonical(state.select(F.col("at").alias("src"), "dst"))
