"""The exhaustive baseline: the graph of instances itself. For tiny graphs and as an oracle in tests."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.catalog import Motif
from ..plans.lineage import cut
from . import distance
from .enumerate import incidence, instances


def higher_order_graph(edges: DataFrame, m: Motif) -> tuple[DataFrame, DataFrame]:
    """(links a, b between instances that share a node, both ways; incidence inst_id, node)."""
    inc = cut(incidence(instances(edges, m)))
    links = inc.select(F.col("inst_id").alias("a"), "node").join(inc.select(F.col("inst_id").alias("b"), "node"), "node").filter("a <> b").select("a", "b").distinct()
    return links, inc


def higher_order_distance(edges: DataFrame, m: Motif, wanted: DataFrame, max_depth: int | None = None) -> DataFrame:
    """s, t, dist: the best chain over all pairs of start and end instances; instances that share a node are walked as groups."""
    inc = incidence(instances(edges, m))
    wanted = cut(wanted.select("s", "t").distinct())
    best = distance.chains(None, inc.select(F.col("node").alias("x"), F.col("inst_id").alias("node")), wanted, max_depth, inc.select(F.col("inst_id").alias("node"), F.col("node").alias("comp")))
    return wanted.join(best, ["s", "t"], "left").select("s", "t", F.when(F.col("s") == F.col("t"), F.lit(0)).otherwise(F.col("steps") + 1).alias("dist"))
