from pyspark.sql import functions as F

from motif_engine.operators import adjacency
from motif_engine.plans import catalog
from motif_engine.sources.io import canonical
from motif_engine.streaming import feed


def test_batches_end_where_one_batch_does(spark, small, tmp_path):
    events = spark.read.parquet(f"{small}/events.parquet").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value", "props")
    events.repartition(3).write.parquet(str(tmp_path / "events"))
    stream = feed.read_events(spark, str(tmp_path / "events"), 1)
    keeper = feed.Upkeep(spark, str(tmp_path / "state"))
    pairs = stream.select(F.col("user_id").alias("src"), F.pmod(F.col("event_id"), F.lit(40)).alias("dst"))
    feed.run_once(pairs, lambda b, i: keeper.add(b, i), str(tmp_path / "check"))
    whole = canonical(events.select(F.col("user_id").alias("src"), F.pmod(F.col("event_id"), F.lit(40)).alias("dst")))
    as_set = lambda df: {tuple(r) for r in df.collect()}
    assert keeper.version == 3
    assert as_set(keeper.read("edges").select("src", "dst")) == as_set(whole)
    assert as_set(keeper.read("w").select("u", "v")) == as_set(adjacency.build(whole, catalog.motif("triangle")).select("u", "v"))


def test_windowed_counts(spark, small, tmp_path):
    events = spark.read.parquet(f"{small}/events.parquet").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value", "props")
    events.coalesce(1).write.parquet(str(tmp_path / "e"))
    q = feed.windowed_counts(feed.read_events(spark, str(tmp_path / "e"))).writeStream.outputMode("complete").format("memory").queryName("counts").trigger(availableNow=True).start()
    q.awaitTermination()
    assert spark.sql("SELECT sum(n) AS n FROM counts").first().n == events.count()
