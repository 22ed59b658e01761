"""The thin queries of the text operators: each applies its operator to its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import ann, chat, langid, media, mixing, neardup, pieces, pii, secrets, toxicity
from .common import bucket_of, table


def op1_langid(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    found = langid.predict(docs, langid.train(docs))
    return found.select(F.col("x_id").alias("doc_id"), (bucket_of(F.col("x_id"), 4) == 2).alias("held_out"), "lang_pred", "score")


def op2_neardup(spark: SparkSession, sf_dir: str) -> DataFrame:
    groups = neardup.group(table(spark, sf_dir, "documents"), percent=85)
    return groups.select(F.col("d_id").alias("doc_id"), F.col("d_n").alias("n_shingles"), "component_id", F.col("d_id").eqNullSafe(F.col("component_id")).alias("kept"))


def op3_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The tables hold no images, so every vector of ``embeddings`` is drawn as one, with an edited copy."""
    found = media.copies(media.render(table(spark, sf_dir, "embeddings")))
    return found.withColumnRenamed("x_id", "image_id")


def op4_ann(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ann.search(table(spark, sf_dir, "embeddings"))


def op5_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = pieces.encode(table(spark, sf_dir, "documents"), pieces.PieceModel.load(pieces.default_model()))
    return found.withColumnRenamed("x_id", "doc_id")


def op6_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.render(chat.collapse(table(spark, sf_dir, "conversations")))


def op7_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return pii.scan(docs, pii.train(docs))


def op8_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return secrets.scan(docs, secrets.train(docs))


def op9_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    planned = mixing.plan_copies(table(spark, sf_dir, "documents"))
    return planned.select(
        F.col("m_id").alias("doc_id"), F.col("m_size").alias("size"), F.col("m_source_size").alias("source_size"), F.col("m_target").alias("target"), (F.col("m_copies") * F.col("m_size")).alias("taken")
    )


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    found = toxicity.score(docs, toxicity.train(docs, table(spark, sf_dir, "labels")))
    return found.select(F.col("x_id").alias("doc_id"), (bucket_of(F.col("x_id"), 5) == 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), "worst_start", "worst_end", "worst_score")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {"op1_langid": op1_langid, "op2_neardup": op2_neardup, "op3_media": op3_media, "op4_ann": op4_ann, "op5_pieces": op5_pieces, "op6_chat": op6_chat, "op7_pii": op7_pii, "op8_secrets": op8_secrets, "op9_mixing": op9_mixing, "op10_toxicity": op10_toxicity}
