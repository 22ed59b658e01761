"""What the text operators share: columns, words, deterministic order."""

from __future__ import annotations

import ctypes
import re
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word is a maximal run without ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"
#: Bits of the filter that keeps rows without a partner out of a shuffle; its broadcast is at most 1/64 as many rows.
FILTER_BITS = 1 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def need(df: DataFrame, *columns: str) -> None:
    missing = [c for c in columns if c not in df.columns]
    if missing:
        raise ValueError(f"missing columns: {', '.join(missing)}")


def col(name: str) -> Column:
    """A column by its exact name, whatever characters the name holds."""
    return F.col("`" + name.replace("`", "``") + "`")


def free_name(df: DataFrame, wish: str) -> str:
    """``wish``, lengthened until no column of ``df`` has it (names are compared without case)."""
    taken = {c.lower() for c in df.columns}
    while wish.lower() in taken:
        wish += "_"
    return wish


def bucket_of(id_column: Column, parts: int) -> Column:
    """crc32 of the id as text, modulo ``parts``; null ids count as the text ``null``."""
    return F.crc32(F.coalesce(id_column.cast("string"), F.lit("null"))).cast("long") % parts


def digest(id_column: Column) -> Column:
    """md5 of the id as text: an order that does not follow the id and is equal in every engine."""
    return F.md5(F.coalesce(id_column.cast("string"), F.lit("null")))


def sql_words(column: str) -> str:
    """DuckDB expression for the words of a text column."""
    return f"regexp_extract_all({column}, '{WORD}')"


def joined(parts: Iterable[str]) -> str:
    return ",".join(parts)


def slot(c: Column) -> Column:
    return F.pmod(F.xxhash64(c), F.lit(FILTER_BITS))


def bitmap(ids: DataFrame, id_col: str) -> DataFrame:
    """word, bits: FILTER_BITS bits over the hashed ids, however many there are, so that it can be broadcast."""
    return ids.select(slot(F.col(id_col)).alias("s")).selectExpr("shiftright(s, 6) AS word", "shiftleft(1L, cast(s & 63 AS int)) AS bit").groupBy("word").agg(F.bit_or("bit").alias("bits"))


LETTER = re.compile(r"[^\W\d_]")


def sample_rows(df: DataFrame, id_column: str, most: int) -> DataFrame:
    """About ``most`` rows (all, if there are fewer): those whose id's digest is low. One pass, no shuffle, reruns agree."""
    n = df.count()
    number = F.conv(F.substring(digest(col(id_column)), 1, 8), 16, 10).cast("long") / F.lit(4294967296.0)
    return df.filter(number < F.lit(min(1.0, most / n))) if n > most else df


def slices(batches: Iterator[pa.RecordBatch], at: int, most: int = 1 << 20, rows: int = 1024) -> Iterator[pa.RecordBatch]:
    """The batches in slices of at most ``rows`` rows and about ``most`` bytes of column ``at``; a longer text is a slice of its own.

    What a worker holds at once as Python objects is bounded so. At the end its free memory goes back to the system,
    since Spark's workers live on and serve the next stage.
    """
    for batch in batches:
        ends = np.concatenate([[0], np.cumsum(pc.fill_null(pc.binary_length(batch.column(at)), 0).to_numpy(zero_copy_only=False).astype(np.int64))])
        i, n = 0, batch.num_rows
        while i < n:
            j = min(n, i + rows, max(i + 1, int(np.searchsorted(ends, ends[i] + most, "right")) - 1))
            yield batch.slice(i, j - i)
            i = j
    give_back()


def give_back() -> None:
    """Free memory of the allocators to the system, where the C library has a call for it."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)
