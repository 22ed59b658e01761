"""Connected components by alternating large-star and small-star contraction (O(log n) rounds of joins)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .lineage import cut, tidy


def _large(edges: DataFrame) -> DataFrame:
    """Every larger neighbour of a node is hung on the least of the node and its neighbours.

    ``least`` is cut, so that the join reads two plain shuffles, of which adaptive execution can split a hub's part.
    """
    both = edges.select("u", "v").union(edges.select("v", "u"))
    least = cut(both.groupBy("u").agg(F.min("v").alias("least")).select(F.col("u").alias("w"), F.least("u", "least").alias("least")))
    return both.filter("v > u").join(least, F.col("u") == F.col("w")).select(F.col("v").alias("u"), F.col("least").alias("v")).distinct()


def _small(edges: DataFrame) -> DataFrame:
    """A node and its smaller neighbours are hung on the least of them."""
    least = edges.groupBy("u").agg(F.min("v").alias("least")).withColumnRenamed("u", "w")
    moved = edges.join(least, F.col("u") == F.col("w")).filter("v > least").select(F.col("v").alias("u"), F.col("least").alias("v"))
    return moved.union(least.select(F.col("w").alias("u"), F.col("least").alias("v"))).distinct()


def _settled(edges: DataFrame) -> bool:
    """Whether the pairs are stars: each left node has one root, and no root is a left node."""
    ends = edges.select(F.col("u").alias("id"), F.lit(1).alias("left"), F.lit(0).alias("right")).union(edges.select("v", F.lit(0), F.lit(1)))
    with tidy(edges.sparkSession):
        return ends.groupBy("id").agg(F.sum("left").alias("left"), F.max("right").alias("right")).filter("left > 1 OR (left = 1 AND right = 1)").isEmpty()


def connected_components(edges: DataFrame, a: str = "src", b: str = "dst", max_rounds: int = 60) -> DataFrame:
    """(id, comp) of every node on an edge; comp is the smallest id of the component. Ids of any ordered type, no nulls.

    The state is one pair for each non-root node at the end; each round is written to the shared folder. The driver
    sees one truth value a round.
    """
    now = cut(edges.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).filter("u <> v").distinct())
    for _ in range(max_rounds):
        if _settled(now):
            break
        now = cut(_small(_large(now)))
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    roots = now.select(F.col("v").alias("id")).distinct().select("id", F.col("id").alias("comp"))
    return now.select(F.col("u").alias("id"), F.col("v").alias("comp")).unionByName(roots)
