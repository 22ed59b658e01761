"""Secret scans with DataFrame functions only: three patterns, and character Markov models for what they miss.

Spark's functions return the matched strings but not their places. The text between the matches comes from split() by
the same pattern, and the running sum of the lengths of both gives each match's start. Tokens of the secret alphabet
that no pattern claims are scored by two first-order Markov models over characters, one of random strings and one of
ordinary identifiers; a mean log-likelihood ratio above the threshold adds a span of kind ``random``.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import WORD, col, free_name, need, sample_rows

# The three base patterns, as the contract states them.
ASSIGN = r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]+"
KINDS = ("assign", "access", "hex", "random")
#: A base match of hex is a whole run, so runs that are too short need not be made into matches first; likewise access.
HEX_LONG, ACCESS_LONG = r"[0-9a-f]{24,}", r"AKIA[A-Z0-9]{16,}"
#: What a random secret can look like; the likelihood ratio decides.
TOKEN = r"[A-Za-z0-9+/_=-]{20,}"
ALPHABET = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789+/_=-"
MASK = "[SECRET]"
#: Matches that are folded into one array before arrays are joined, so that a text of many matches costs no square.
FOLD = 256


def matches(text: Column, pattern: str, at_least: tuple[int, int] | None = None) -> Column:
    """array<struct<start,end,value>> of the leftmost non-overlapping matches, in code points, end exclusive.

    at_least=(group, n) drops matches whose group is shorter than n. Null text has none.
    """
    p = F.lit(pattern)
    group, n = at_least or (0, 0)
    values, tested, gaps = F.regexp_extract_all(text, p, F.lit(0)), F.regexp_extract_all(text, p, F.lit(group)), F.split(text, pattern, -1)
    steps = F.arrays_zip(F.transform(gaps, lambda x: F.length(x)).alias("gap"), values.alias("value"), tested.alias("tested"))
    none = F.array().cast("array<struct<start:int,end:int,value:string>>")

    def step(acc: Column, x: Column) -> Column:
        begin = acc["at"] + x["gap"]
        end = begin + F.coalesce(F.length(x["value"]), F.lit(0))
        hit = F.struct(begin.alias("start"), end.alias("end"), x["value"].alias("value"))
        keep = x["value"].isNotNull() & (F.length(x["tested"]) >= n)
        return F.struct(end.alias("at"), F.when(keep, F.concat(acc["found"], F.array(hit))).otherwise(acc["found"]).alias("found"))

    def fold(acc: Column, k: Column) -> Column:
        part = F.aggregate(F.slice(steps, k * FOLD + 1, F.lit(FOLD)), F.struct(acc["at"].alias("at"), none.alias("found")), step)
        return F.struct(part["at"].alias("at"), F.concat(acc["found"], F.array(part["found"])).alias("found"))

    folds = F.sequence(F.lit(0), F.floor((F.size(steps) - 1) / FOLD).cast("int"))
    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<array<struct<start:int,end:int,value:string>>>").alias("found"))
    return F.when(F.regexp_like(text, p), F.flatten(F.aggregate(folds, start, fold, lambda acc: acc["found"]))).otherwise(none)


@dataclass(frozen=True)
class MarkovPair:
    """Log-likelihood ratios of character pairs (random over ordinary), row-major over the alphabet."""

    ratios: tuple[float, ...]

    def score(self, token: Column) -> Column:
        """Mean log-likelihood ratio of the token's character pairs; tokens hold characters of the alphabet only."""
        table = F.split(F.lit(",".join(repr(x) for x in self.ratios)), ",").cast("array<double>")
        k = len(ALPHABET)
        places = F.transform(F.split(token, ""), lambda c: F.instr(F.lit(ALPHABET), c) - 1)
        pairs = F.zip_with(F.slice(places, 1, F.length(token) - 1), F.slice(places, 2, F.length(token) - 1), lambda a, b: a * k + b)
        total = F.aggregate(pairs, F.lit(0.0), lambda acc, i: acc + F.element_at(table, i + 1))
        return total / F.greatest(F.length(token) - 1, F.lit(1))


def random_samples(spark: SparkSession, n: int) -> DataFrame:
    """``n`` labelled random strings: digests in base 64, in hexadecimal and in capitals with digits, by turns."""
    d = F.sha2(F.concat(F.lit("sample"), F.col("id").cast("string")), 256)
    kind = F.col("id") % 3
    return spark.range(n).select(
        F.when(kind == 0, F.base64(F.unhex(d))).when(kind == 1, F.substring(d, 1, 40)).otherwise(F.upper(F.translate(F.base64(F.unhex(d)), "+/=", "XYZ"))).alias("token")
    )


def ordinary_samples(docs: DataFrame, n_docs: int, *, id_col: str, text_col: str) -> DataFrame:
    """Identifiers from the words of whole texts of about ``n_docs`` documents (by digest): single words and pairs joined by _ or -."""
    some = sample_rows(docs.filter(col(text_col).isNotNull()), id_col, n_docs).select(col(text_col).cast("string").alias("t"))
    words = F.regexp_extract_all(F.col("t"), F.lit(r"[A-Za-z]{2,24}"), F.lit(0))
    pairs = F.zip_with(words, F.slice(words, 2, F.greatest(F.size(words), F.lit(1))), lambda a, b: F.when(b.isNotNull(), F.concat(a, F.when(F.length(b) % 2 == 0, "_").otherwise("-"), b, F.lit("1"))))
    return some.select(F.explode(F.concat(words, pairs)).alias("token")).filter(F.col("token").isNotNull())


def train(docs: DataFrame, *, n_random: int = 3000, n_docs: int = 300, id_col="doc_id", text_col="text", smooth: float = 0.5) -> MarkovPair:
    """Both models from bounded labelled samples: ``n_random`` random strings and the words of about ``n_docs`` whole documents."""
    labelled = random_samples(docs.sparkSession, n_random).select(F.lit(1).alias("y"), "token").unionByName(ordinary_samples(docs, n_docs, id_col=id_col, text_col=text_col).select(F.lit(0).alias("y"), "token"))
    k = len(ALPHABET)
    letters = F.filter(F.transform(F.split("token", ""), lambda c: F.instr(F.lit(ALPHABET), c) - 1), lambda i: i >= 0)
    pairs = labelled.select("y", letters.alias("i")).filter(F.size("i") > 1).select("y", F.explode(F.zip_with(F.slice("i", 1, F.size("i") - 1), F.slice("i", 2, F.size("i") - 1), lambda a, b: a * k + b)).alias("pair"))
    counts = {(r.y, r.pair): r.n for r in pairs.groupBy("y", "pair").agg(F.count(F.lit(1)).alias("n")).collect()}  # 2 * 67 * 67 rows at most
    sums = {(y, a): sum(counts.get((y, a * k + b), 0) for b in range(k)) for y in (0, 1) for a in range(k)}
    prob = lambda y, a, b: (counts.get((y, a * k + b), 0) + smooth) / (sums[y, a] + smooth * k)
    return MarkovPair(tuple(round(math.log(prob(1, a, b) / prob(0, a, b)), 6) for a in range(k) for b in range(k)))


def with_spans(docs: DataFrame, model: MarkovPair, *, text_col="text", threshold: float = 1.0) -> tuple[DataFrame, str]:
    """``docs`` with one more column, array<struct<start,place,kind,end>>, in order of start and kind; and its name.

    Null and empty texts have no spans; texts are scanned whole, however long. Base spans always stay. A token that
    scores as random is added unless one base span covers it; so what a pattern left of a token is found as well.
    Repeated rows are scanned each on its own; an empty table stays empty; other columns may have any names.
    """
    need(docs, text_col)
    text = F.coalesce(col(text_col).cast("string"), F.lit(""))
    names = {k: free_name(docs, f"s_{k}") for k in KINDS}
    out = docs.withColumn(names["assign"], matches(text, ASSIGN, (2, 6))).withColumn(names["access"], matches(text, ACCESS_LONG)).withColumn(names["hex"], matches(text, HEX_LONG)).withColumn(names["random"], matches(text, TOKEN))
    base = F.concat(*[F.col(names[k]) for k in KINDS[:3]])
    unclaimed = F.filter(
        F.col(names["random"]),
        lambda t: ~F.exists(base, lambda b: (b["start"] <= t["start"]) & (t["end"] <= b["end"])) & (model.score(t["value"]) > threshold),
    )
    out = out.withColumn(names["random"], F.when(F.size(names["random"]) > 0, unclaimed).otherwise(F.col(names["random"])))
    tagged = [tag(F.col(names[k]), i, k) for i, k in enumerate(KINDS)]
    name = free_name(docs, "secret_spans")
    return out.withColumn(name, F.array_sort(F.concat(*tagged))).drop(*names.values()), name


def tag(found: Column, place: int, kind: str) -> Column:
    return F.transform(found, lambda x: F.struct(x["start"].alias("start"), F.lit(place).alias("place"), F.lit(kind).alias("kind"), x["end"].alias("end")))


def as_text(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def scan(docs: DataFrame, model: MarkovPair, *, id_col="doc_id", text_col="text") -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans, n_random. One row per row of ``docs``, ids as they are."""
    need(docs, id_col)
    narrow = docs.select(col(id_col).alias("doc_id"), col(text_col).alias("text"))
    found, name = with_spans(narrow, model)
    spans = F.col(name)
    base = F.filter(spans, lambda s: s["kind"] != "random")
    count = lambda k: F.size(F.filter(spans, lambda s: s["kind"] == k)).cast("long").alias(f"n_{k}")
    return found.select("doc_id", count("assign"), count("access"), count("hex"), F.sha2(as_text(base), 256).alias("base_sha256"), as_text(spans).alias("spans"), count("random"))


def redact(docs: DataFrame, model: MarkovPair, *, text_col="text", mask: str = MASK) -> DataFrame:
    """``docs`` with every span of the text replaced by ``mask`` (overlapping spans by one); null texts stay null."""
    found, name = with_spans(docs, model, text_col=text_col)
    text = col(text_col)
    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("out"))

    def step(acc: Column, s: Column) -> Column:
        gap = F.substring(text, acc["at"] + 1, s["start"] - acc["at"])
        out = F.when(s["start"] >= acc["at"], F.concat(acc["out"], F.array(gap, F.lit(mask)))).otherwise(acc["out"])
        return F.struct(F.greatest(acc["at"], s["end"]).alias("at"), out.alias("out"))

    clean = F.aggregate(F.col(name), start, step, lambda acc: F.array_join(F.concat(acc["out"], F.array(F.substring(text, acc["at"] + 1, F.length(text)))), ""))
    return found.withColumn(text_col, F.when(text.isNull() | (F.size(name) == 0), text).otherwise(clean)).drop(name)


__all__ = ["ACCESS", "ASSIGN", "HEX", "WORD", "MarkovPair", "matches", "redact", "scan", "train", "with_spans"]
