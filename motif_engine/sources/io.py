"""Reading tables and edge lists, writing results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

EDGE_SCHEMA = "src BIGINT, dst BIGINT"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def require_columns(df: DataFrame, *columns: str) -> None:
    missing = [c for c in columns if c not in df.columns]
    if missing:
        raise ValueError(f"missing columns: {', '.join(missing)}")


def read_edge_list(spark: SparkSession, path: str, sep: str = "\t") -> DataFrame:
    """A text file of node pairs with # comment lines."""
    return canonical(spark.read.csv(path, sep=sep, comment="#", schema=EDGE_SCHEMA))


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", **options) -> DataFrame:
    """Edges from any built-in format with columns src and dst."""
    reader = spark.read.format(fmt).options(**options)
    return canonical((reader if fmt in ("parquet", "orc") else reader.schema(EDGE_SCHEMA)).load(path))


def canonical(df: DataFrame, src: str = "src", dst: str = "dst") -> DataFrame:
    """Simple undirected edges, smaller end first: no loops, repeats, reversed copies or null ends."""
    require_columns(df, src, dst)
    a, b = F.col(src).cast("long"), F.col(dst).cast("long")
    return df.filter(a.isNotNull() & b.isNotNull() & (a != b)).select(F.least(a, b).alias("src"), F.greatest(a, b).alias("dst")).distinct()


def both_ways(edges: DataFrame) -> DataFrame:
    """adj(u, v): each edge in both directions."""
    return edges.select(F.col("src").alias("u"), F.col("dst").alias("v")).unionByName(edges.select(F.col("dst").alias("u"), F.col("src").alias("v")))


def one_way(adj: DataFrame) -> DataFrame:
    """edges(src, dst) of a symmetric adjacency."""
    return adj.filter("u < v").select(F.col("u").alias("src"), F.col("v").alias("dst"))


def nodes_of(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()


def write(df: DataFrame, path: str, partition_by: list[str] | None = None, mode: str = "errorifexists") -> None:
    writer = df.write.mode(mode)
    (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)
