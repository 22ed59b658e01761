"""What the steps that are computed once leave on disk."""

from pyspark.sql import functions as F

from motif_engine.plans.components import connected_components
from motif_engine.plans.lineage import _TIDY, cut, stored, tidy


def shuffle_files(spark) -> set[str]:
    held = spark.sparkContext._jsc.sc().env().blockManager().diskBlockManager().getAllFiles()
    return {f for i in range(held.size()) if (f := held.apply(i).getName()).startswith("shuffle_")}


def test_steps_leave_no_shuffle_files(spark):
    numbers = lambda k: spark.range(1000).groupBy((F.col("id") % k).alias("k")).agg(F.count(F.lit(1)).alias("n"))
    before = shuffle_files(spark)
    cut(numbers(11))
    kept = stored(numbers(13))
    assert not shuffle_files(spark) - before
    again = cut(numbers(17).join(kept.select("k"), "k"))
    connected = connected_components(again.select(F.col("k").alias("src"), (F.col("k") % 3).alias("dst")))
    assert not shuffle_files(spark) - before
    assert sorted((r.k, r.n) for r in kept.collect()) == [(i, 77 if i < 12 else 76) for i in range(13)] and connected.count() == 13


def test_tidy_puts_the_setting_back(spark):
    assert spark.conf.isModifiable(_TIDY) and spark.conf.get(_TIDY, None) is None
    with tidy(spark):
        assert spark.conf.get(_TIDY) == "true"
    assert spark.conf.get(_TIDY, None) is None
    spark.conf.set(_TIDY, "false")
    try:
        with tidy(spark):
            pass
        assert spark.conf.get(_TIDY) == "false"
    finally:
        spark.conf.unset(_TIDY)
