"""A stream of events as a stream of co-event edges, and upkeep of triangles and the motif adjacency per batch."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.enumerate import instances
from ..plans.catalog import motif
from ..sources.io import both_ways, canonical

EVENTS = "event_id BIGINT, ts TIMESTAMP, user_id BIGINT, event_type STRING, value DOUBLE, props STRING"


def read_events(spark: SparkSession, folder: str, files_per_batch: int | None = None) -> DataFrame:
    reader = spark.readStream.schema(EVENTS)
    return (reader.option("maxFilesPerTrigger", files_per_batch) if files_per_batch else reader).parquet(folder)


def windowed_counts(events: DataFrame, late: str = "10 minutes", length: str = "5 minutes", slide: str | None = None) -> DataFrame:
    """window, event_type, n, users: tumbling or sliding; rows later than the watermark are dropped."""
    by = F.window("ts", length, slide) if slide else F.window("ts", length)
    return events.withWatermark("ts", late).groupBy(by.alias("window"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.approx_count_distinct("user_id").alias("users"))


def sessions(events: DataFrame, late: str = "10 minutes", gap: str = "5 minutes") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("session"), "user_id").agg(F.count(F.lit(1)).alias("n"))


def co_events(events: DataFrame, late: str = "10 minutes", seconds: int = 60) -> DataFrame:
    """src, dst, bucket: users with an event of one type in one bucket, by a stream-stream join within the bucket."""
    e = events.withWatermark("ts", late).withColumn("bucket", F.window("ts", f"{seconds} seconds").start)
    a = e.select("event_type", F.col("user_id").alias("src"), F.col("ts").alias("t1"), F.col("bucket").alias("b1"))
    b = e.select(F.col("event_type").alias("type2"), F.col("user_id").alias("dst"), F.col("ts").alias("t2"), F.col("bucket").alias("b2"))
    span = F.expr(f"INTERVAL {seconds} SECONDS")
    met = a.join(b, (F.col("event_type") == F.col("type2")) & (F.col("b1") == F.col("b2")) & (F.col("src") < F.col("dst")) & (F.col("t1") >= F.col("t2") - span) & (F.col("t1") <= F.col("t2") + span))
    return met.select("src", "dst", F.col("b1").alias("bucket"))


class Upkeep:
    """Edges and motif adjacency kept as versioned folders; a batch touches only triangles that hold a new edge."""

    def __init__(self, spark: SparkSession, folder: str) -> None:
        self.spark, self.folder, self.version = spark, folder, 0

    def read(self, name: str) -> DataFrame | None:
        return self.spark.read.parquet(f"{self.folder}/{name}/v{self.version}") if self.version else None

    def add(self, batch: DataFrame, _id: int = 0) -> None:
        """foreachBatch: new edges are those not yet known; their triangles join the known neighbourhoods of both ends."""
        known = self.read("edges")
        fresh = canonical(batch)
        if known is not None:
            fresh = fresh.join(known, ["src", "dst"], "left_anti")
        edges = fresh if known is None else known.unionByName(fresh)
        edges.write.mode("overwrite").parquet(f"{self.folder}/edges/v{self.version + 1}")
        edges = self.spark.read.parquet(f"{self.folder}/edges/v{self.version + 1}")
        added = edges if known is None else edges.join(known, ["src", "dst"], "left_anti")
        adj = both_ways(edges)
        third = added.join(adj.select(F.col("u").alias("src"), F.col("v").alias("x")), "src").join(adj.select(F.col("u").alias("dst"), F.col("v").alias("x")), ["dst", "x"])
        new_w = third.select(F.explode(F.array(*[F.struct(F.col(a).alias("u"), F.col(b).alias("v")) for a in ("src", "dst", "x") for b in ("src", "dst", "x") if a != b])).alias("p")).select("p.u", "p.v").distinct()
        w = self.read("w")
        (new_w if w is None else w.unionByName(new_w).distinct()).write.mode("overwrite").parquet(f"{self.folder}/w/v{self.version + 1}")
        self.version += 1


def run_once(stream: DataFrame, each: Callable[[DataFrame, int], None], checkpoint: str) -> None:
    """All that is there now, in batches, then stop."""
    stream.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


def batch_triangles(edges: DataFrame) -> DataFrame:
    return instances(edges, motif("triangle"))
