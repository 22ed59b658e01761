"""Cutting lineage: reliable checkpoints in the folder that the session names."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession


def checkpoint_dir(spark: SparkSession) -> str:
    """The session's checkpoint folder. Only where none is named (tests, a local session) one is made."""
    set_already = spark.sparkContext.getCheckpointDir()
    if set_already:
        return set_already
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("name a shared folder in spark.checkpoint.dir")
        named = tempfile.mkdtemp(prefix="motif_checkpoints_")
    spark.sparkContext.setCheckpointDir(named)
    return spark.sparkContext.getCheckpointDir()


_TIDY = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextmanager
def tidy(spark: SparkSession) -> Iterator[None]:
    """Each query that runs within removes its shuffle files when it ends.

    The setting for it is a runtime one; it is put back as it was, and where Spark lacks it the files wait for the
    driver's garbage collection.
    """
    if not spark.conf.isModifiable(_TIDY):
        yield
        return
    before = spark.conf.get(_TIDY, None)  # None where nobody set it
    spark.conf.set(_TIDY, "true")
    try:
        yield
    finally:
        if before is None:
            spark.conf.unset(_TIDY)
        else:
            spark.conf.set(_TIDY, before)


def cut(df: DataFrame) -> DataFrame:
    """``df`` computed once and written to the shared folder; what reads it no longer depends on its inputs."""
    checkpoint_dir(df.sparkSession)
    with tidy(df.sparkSession):
        out = df.select("*").checkpoint(eager=True)  # the setting holds for queries made under it
    out.is_cut = True  # so that what is given it need not store it again
    return out


def stored(df: DataFrame) -> DataFrame:
    """``df`` written as a table in the shared folder and read back: compressed. For large steps of a loop."""
    spark = df.sparkSession
    at = f"{checkpoint_dir(spark)}/stored-{uuid.uuid4().hex}"
    with tidy(spark):
        df.write.parquet(at)
    out = spark.read.schema(df.schema).parquet(at)
    out.stored_at = at
    return out


def discard(*tables: DataFrame) -> None:
    """The files of ``stored`` tables go. For steps whose readers have all been stored or cut themselves."""
    for df in tables:
        hadoop = df.sparkSession._jvm.org.apache.hadoop.fs
        path = hadoop.Path(df.stored_at)
        path.getFileSystem(df.sparkSession._jsparkSession.sessionState().newHadoopConf()).delete(path, True)
