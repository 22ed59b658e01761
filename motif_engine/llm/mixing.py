"""Mixing sources to target weights by systematic sampling, with DataFrame functions only.

Every source gets a target in words. A document of the source is expected ``target / source size`` times. The
expected copies are summed in an order within the source, one random offset a source is added, and a document is
emitted once for each whole number its stretch of the sum crosses. The order is by size and then by a digest of the
id, so that the taken words stay within about one long document of the target.

The sum needs a rank within the source, and one source may hold a third of all rows. So no window runs over a whole
source: documents are ranked within (source, size, first two digits of the digest), and the counts of the groups
before are added from two small aggregates.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.lineage import cut
from .common import WORD, col, digest, need

WEIGHTS = (5.0, 2.0, 1.0)


def word_count(text: Column) -> Column:
    return F.when(text.isNull(), F.lit(0)).otherwise(F.regexp_count(text, F.lit(WORD))).cast("long")


def source_targets(sizes: DataFrame, weights=WEIGHTS, share: float = 1.5, cap: float = 2.0) -> DataFrame:
    """sizes(m_source, m_source_size) -> with m_target and m_rate.

    Sources in code point order, null last, take ``weights`` in turn and share ``share`` times all words. No target is
    above ``cap`` times its source; what is cut off is shared again by weight. That ends at one water level: with the
    sources by cap over weight, the level is the largest of (what is left after the caps before) over (the weights
    from here on). A source without words has target 0.
    """
    rank = F.row_number().over(Window.orderBy(F.col("m_source").asc_nulls_last())) - 1
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (rank % len(weights) + 1).cast("int"))
    by_fill = Window.orderBy("m_fill", F.col("m_source").asc_nulls_last())
    everything = Window.partitionBy()
    return (
        sizes.withColumn("m_weight", weight)
        .withColumn("m_cap", F.col("m_source_size") * F.lit(float(cap)))
        .withColumn("m_fill", F.col("m_cap") / F.col("m_weight"))
        .withColumn("m_total", F.sum("m_source_size").over(everything) * F.lit(float(share)))
        .withColumn("m_before", F.coalesce(F.sum("m_cap").over(by_fill.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)))
        .withColumn("m_rest", F.sum("m_weight").over(by_fill.rowsBetween(0, Window.unboundedFollowing)))
        .withColumn("m_level", F.max((F.col("m_total") - F.col("m_before")) / F.col("m_rest")).over(everything))
        .withColumn("m_target", F.round(F.least(F.col("m_cap"), F.col("m_weight") * F.col("m_level")), 6))
        .withColumn("m_rate", F.when(F.col("m_source_size") > 0, F.least(F.col("m_target") / F.col("m_source_size"), F.lit(float(cap)))).otherwise(0.0))
        .select("m_source", "m_source_size", "m_target", "m_rate")
    )


def offset(source: Column, seed: int) -> Column:
    """The source's random offset in [0, 1), from a digest of its name and the seed."""
    named = F.md5(F.concat(F.lit(f"{seed}|"), F.coalesce(source, F.lit("null"))))
    return F.conv(F.substring(named, 1, 8), 16, 10).cast("long") / F.lit(4294967296.0)


def plan_copies(docs: DataFrame, *, id_col="doc_id", text_col="text", source_col="source", weights=WEIGHTS, share=1.5, cap=2.0, seed=7, carry: bool = False) -> DataFrame:
    """How often each row is taken: m_id, m_source, m_size, m_source_size, m_target, m_copies; one row per input row.

    ``carry`` keeps the row's own columns as the struct ``m_row``. A null or empty text has size 0 and no copies
    count as words; a null source is a source of its own, last in order; a null id is ordered as the text ``null``;
    repeated rows are rows of their own; an empty table gives an empty result; further columns may have any names.
    """
    need(docs, id_col, text_col, source_col)
    own = [F.struct(*[col(c) for c in docs.columns]).alias("m_row")] if carry else []
    rows = docs.select(
        col(id_col).alias("m_id"), col(source_col).cast("string").alias("m_source"), word_count(col(text_col)).alias("m_size"), digest(col(id_col)).alias("m_digest"), *own
    ).withColumn("m_part", F.substring("m_digest", 1, 2))
    narrow = rows.drop("m_row") if carry else (rows := cut(rows))
    groups = cut(narrow.groupBy("m_source", "m_size", "m_part").agg(F.count(F.lit(1)).alias("m_n")))
    sizes = groups.groupBy("m_source").agg(F.sum(F.col("m_n") * F.col("m_size")).alias("m_source_size"))
    targets = source_targets(sizes, weights, share, cap).withColumn("m_offset", offset(F.col("m_source"), seed))
    preceding = (Window.unboundedPreceding, -1)
    of_size = (
        groups.groupBy("m_source", "m_size").agg(F.sum("m_n").alias("m_n"))
        .withColumn("m_ahead", F.coalesce(F.sum("m_n").over(Window.partitionBy("m_source").orderBy("m_size").rowsBetween(*preceding)), F.lit(0)))
        .select(F.col("m_source").alias("s_source"), F.col("m_size").alias("s_size"), "m_ahead")
    )
    starts = (
        groups.withColumn("m_start", F.coalesce(F.sum("m_n").over(Window.partitionBy("m_source", "m_size").orderBy("m_part").rowsBetween(*preceding)), F.lit(0)))
        .join(of_size, F.col("m_source").eqNullSafe(F.col("s_source")) & (F.col("m_size") == F.col("s_size")))
        .join(targets.withColumnRenamed("m_source", "t_source"), F.col("m_source").eqNullSafe(F.col("t_source")))
        .select(F.col("m_source").alias("g_source"), F.col("m_size").alias("g_size"), F.col("m_part").alias("g_part"), (F.col("m_start") + F.col("m_ahead")).alias("m_start"), "m_source_size", "m_target", "m_rate", "m_offset")
    )
    ranked = rows.withColumn("m_rank", F.row_number().over(Window.partitionBy("m_source", "m_size", "m_part").orderBy("m_digest", "m_id")))
    place = F.col("m_start") + F.col("m_rank")
    crossed = F.floor(F.col("m_offset") + F.col("m_rate") * place) - F.floor(F.col("m_offset") + F.col("m_rate") * (place - 1))
    return (
        ranked.join(starts, F.col("m_source").eqNullSafe(F.col("g_source")) & (F.col("m_size") == F.col("g_size")) & (F.col("m_part") == F.col("g_part")))
        .withColumn("m_copies", F.least(crossed.cast("long"), F.lit(math.ceil(cap)).cast("long")))
        .select("m_id", "m_source", "m_size", "m_source_size", "m_target", "m_copies", *(["m_row"] if carry else []))
    )


def mix(docs: DataFrame, **options) -> DataFrame:
    """The mixed documents: each row of ``docs``, with all its columns, as often as it is taken."""
    planned = plan_copies(docs, carry=True, **options)
    return planned.filter(F.col("m_copies") > 0).withColumn("m_copy", F.explode(F.sequence(F.lit(1).cast("long"), F.col("m_copies")))).select("m_row.*")
