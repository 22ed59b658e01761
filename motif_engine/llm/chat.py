"""Chat formatting: logged snapshots that a longer log continues are dropped before rendering. DataFrame functions only.

A logged conversation often holds an earlier log as its beginning. Each turn gets two 64-bit hashes of its place, role
and text; the exclusive-or of those up to a place is the hash of that prefix. A conversation is dropped if its whole
hash is the hash of a proper prefix of another one, or if an equal conversation has a smaller id. Places and prefix
hashes are summed in two levels (runs of turns, then the turns of a run), so that a conversation with very many turns
is not one window.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.lineage import cut
from .common import col, need

#: Turn numbers, and then places, that share a run: the most turns that one rendered part holds.
RUN = 1024
OPEN, MIDDLE, CLOSE = "<|", "|>\n", "<|end|>\n"


def placed(turns: DataFrame, *, conv_col="conv_id", turn_col="turn", role_col="role", text_col="text") -> DataFrame:
    """c_conv, c_place (from 1), c_role, c_text. Order: turn (null first), then role, then text; null role and text are empty."""
    need(turns, conv_col, turn_col, role_col, text_col)
    rows = turns.select(
        col(conv_col).alias("c_conv"), col(turn_col).alias("c_turn"), F.coalesce(col(role_col).cast("string"), F.lit("")).alias("c_role"), F.coalesce(col(text_col).cast("string"), F.lit("")).alias("c_text")
    ).withColumn("c_run", F.coalesce(F.floor(F.col("c_turn") / RUN), F.lit(-(2**62))))
    ahead = (
        rows.groupBy("c_conv", "c_run").agg(F.count(F.lit(1)).alias("c_n"))
        .withColumn("c_ahead", F.coalesce(F.sum("c_n").over(Window.partitionBy("c_conv").orderBy("c_run").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
        .select(F.col("c_conv").alias("a_conv"), F.col("c_run").alias("a_run"), "c_ahead")
    )
    within = rows.withColumn("c_rank", F.row_number().over(Window.partitionBy("c_conv", "c_run").orderBy("c_turn", "c_role", "c_text")))
    return within.join(ahead, F.col("c_conv").eqNullSafe(F.col("a_conv")) & (F.col("c_run") == F.col("a_run"))).select(
        "c_conv", (F.col("c_rank") + F.col("c_ahead")).cast("long").alias("c_place"), "c_role", "c_text"
    )


def prefixes(turns: DataFrame) -> DataFrame:
    """placed() turns -> c_conv, c_place, c_h1, c_h2: the hashes of each prefix."""
    parts: list[Column] = [F.col("c_place"), F.col("c_role"), F.col("c_text")]
    hashed = turns.select("c_conv", "c_place", F.xxhash64(*parts).alias("c_h1"), F.xxhash64(F.lit(5381), *reversed(parts)).alias("c_h2")).withColumn("c_run", F.floor((F.col("c_place") - 1) / RUN))
    totals = hashed.groupBy("c_conv", "c_run").agg(F.bit_xor("c_h1").alias("t1"), F.bit_xor("c_h2").alias("t2"))
    before = Window.partitionBy("c_conv").orderBy("c_run").rowsBetween(Window.unboundedPreceding, -1)
    ahead = totals.select(F.col("c_conv").alias("a_conv"), F.col("c_run").alias("a_run"), F.coalesce(F.bit_xor("t1").over(before), F.lit(0)).alias("b1"), F.coalesce(F.bit_xor("t2").over(before), F.lit(0)).alias("b2"))
    upto = Window.partitionBy("c_conv", "c_run").orderBy("c_place").rowsBetween(Window.unboundedPreceding, 0)
    rolled = hashed.withColumn("r1", F.bit_xor("c_h1").over(upto)).withColumn("r2", F.bit_xor("c_h2").over(upto))
    return rolled.join(ahead, F.col("c_conv").eqNullSafe(F.col("a_conv")) & (F.col("c_run") == F.col("a_run"))).select(
        "c_conv", "c_place", F.col("r1").bitwiseXOR(F.col("b1")).alias("c_h1"), F.col("r2").bitwiseXOR(F.col("b2")).alias("c_h2")
    )


def maximal(prefix_rows: DataFrame) -> DataFrame:
    """prefixes() -> c_conv of the conversations that no other one continues; of equal ones the smallest id (null first)."""
    last = prefix_rows.groupBy("c_conv").agg(F.max_by(F.struct("c_place", "c_h1", "c_h2"), "c_place").alias("w"), F.max("c_place").alias("c_last"))
    whole = last.select("c_conv", "w.*").groupBy("c_place", "c_h1", "c_h2").agg(F.min(F.struct(F.col("c_conv").isNotNull().alias("known"), F.col("c_conv"))).alias("first"))
    ends = last.select(F.col("c_conv").alias("e_conv"), "c_last")
    inner = (
        prefix_rows.join(ends, F.col("c_conv").eqNullSafe(F.col("e_conv"))).filter(F.col("c_place") < F.col("c_last"))
        .select("c_place", "c_h1", "c_h2").distinct()
    )
    return whole.join(inner, ["c_place", "c_h1", "c_h2"], "left_anti").select(F.col("first.c_conv").alias("c_conv"))


def collapse(turns: DataFrame, **columns) -> DataFrame:
    """placed() turns of the maximal conversations only.

    A turn with null text or role counts as empty; ties in the turn number are ordered by role and text, so repeated
    rows are turns of their own; a null conversation id is one conversation; an empty table gives an empty result.
    """
    rows = cut(placed(turns, **columns))
    kept = maximal(cut(prefixes(rows))).withColumnRenamed("c_conv", "k_conv")
    return rows.join(kept, F.col("c_conv").eqNullSafe(F.col("k_conv")), "left_semi")


def render(turns: DataFrame, run: int = RUN) -> DataFrame:
    """collapse() turns -> conv_id, part (from 0), n_turns, rendered; a part holds ``run`` turns at most."""
    line = F.concat(F.lit(OPEN), F.col("c_role"), F.lit(MIDDLE), F.col("c_text"), F.lit(CLOSE))
    return (
        turns.withColumn("part", F.floor((F.col("c_place") - 1) / run).cast("long")).groupBy(F.col("c_conv").alias("conv_id"), "part")
        .agg(F.count(F.lit(1)).alias("n_turns"), F.array_sort(F.collect_list(F.struct("c_place", line.alias("line")))).alias("lines"))
        .select("conv_id", "part", "n_turns", F.array_join(F.col("lines.line"), "").alias("rendered"))
    )
