"""From raw documents to token ids: toxicity, near duplicates, secrets, mixing, pieces. Each stage reads the one before.

In every stage an empty table gives an empty one, texts are read whole whatever their length, and further columns are
carried along under any name. What nulls, empty texts and repeated rows come to is said at each stage.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from motif_engine.llm import mixing, neardup, pieces, secrets, toxicity
from motif_engine.llm.common import table
from motif_engine.plans.lineage import checkpoint_dir


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the sentence model rejects go; all others stay as they are.

    Null and empty texts score 0 and stay; repeated rows are judged each on its own. Null labels, labels other than 0
    and 1, and labels of null ids teach nothing; without both labels the model rejects nothing.
    """
    return toxicity.keep_clean(docs, toxicity.train(docs, table(spark, sf_dir, "labels")))


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near copies the document with the smallest id stays; documents without words stay.

    A null id counts as larger than any other. Of repeated rows one stays; rows that share an id but not a text are separate.
    """
    return neardup.keep_one(docs)


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets are masked within the texts and the lengths set anew; no document goes.

    Null texts stay null and keep their length; repeated rows are masked alike.
    """
    out = secrets.redact(docs, secrets.train(docs))
    return out.withColumn("n_chars", F.when(F.col("text").isNull(), F.col("n_chars")).otherwise(F.length("text").cast(docs.schema["n_chars"].dataType))) if "n_chars" in docs.columns else out


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as their source's target takes them: none, once or twice.

    A null source is one of its own. Null and empty texts add no words; a source that has none is not taken at all.
    Equal sizes are ordered by a digest of the id (null as the text ``null``); repeated rows are rows of their own.
    """
    return mixing.mix(docs)


def to_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, token_ids, round_trip for every document taken, repeated rows each on its own.

    Null texts have no pieces, empty ones none either; ids stay as they are, null included.
    """
    return pieces.encode(docs, pieces.PieceModel.load(pieces.default_model())).withColumnRenamed("x_id", "doc_id")


STAGES = [("toxicity", drop_toxic), ("neardup", drop_copies), ("secrets", mask_secrets), ("mixing", mix_sources), ("pieces", to_pieces)]

#: Learned models and byte-exact piece ids are beyond SQL; tests/llm holds each stage against a plain version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The result of all stages over ``documents``; what lies between them is written to the shared folder."""
    docs = table(spark, sf_dir, "documents")
    home = f"{checkpoint_dir(spark)}/pipeline-{uuid.uuid4().hex}"
    for name, stage in STAGES[:-1]:
        stage(spark, docs, sf_dir).write.parquet(f"{home}/{name}")
        docs = spark.read.parquet(f"{home}/{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
