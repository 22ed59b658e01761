"""Near-duplicate grouping: SuperMinHash signatures, banding, verification on full shingle sets, union of verified links.

SuperMinHash gives each element a random permutation of the signature's places, made one place at a time, and at step j
the value j plus a fraction. A place keeps its least value. Once every place of a set holds a value below j + 1, later
steps can change nothing, so large sets stop after the first steps. All sets of a chunk take a step together.

Equal sets become one class before banding. In a band's bucket every class is paired with the bucket's centre, the class
that meets most others over all bands (of a group of copies that is the original or close to it), so such a group costs
one pair a copy and band, not all pairs. After those links are verified and joined to components, what is left is exact:
the classes of buckets that still hold more than one component are joined by their rarest shingles, which finds every
pair of them that could be linked. A link is lost only if no band agrees, which with the 25 bands of 5 has probability of about
5e-5 at 80 % similarity and below 1e-6 at 85 %.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.components import connected_components
from ..plans.lineage import cut
from .common import bitmap, col, free_name, need, slices, slot
from .shingles import mix, sets_of

BANDS, ROWS = 25, 5
#: Classes that share one copy of a centre's text while they are compared with it.
STAR = 256

_U = np.uint64


def signatures(hashes: np.ndarray, ends: np.ndarray, places: int) -> np.ndarray:
    """SuperMinHash values, one row a set: (step << 32) + fraction, least first. Empty sets keep the largest value."""
    n = len(ends)
    sizes = np.diff(ends, prepend=0)
    best = np.full((n, places), np.iinfo(np.int64).max, np.int64)
    element, owner = hashes, np.repeat(np.arange(n), sizes)
    order: np.ndarray | None = None
    for j in range(places):
        if not len(element):
            break
        drawn = mix(element + _U((j + 1) * 0x9E3779B97F4A7C15 % (1 << 64)))
        fraction = (drawn >> _U(32)).astype(np.int64)
        pick = j + ((drawn & _U(0xFFFFFFFF)) * _U(places - j) >> _U(32)).astype(np.int64)
        if j == 0:
            place = pick
        else:
            rows = np.arange(len(element))
            place = order[rows, pick].astype(np.int64)
            order[rows, pick] = order[:, j]
        np.minimum.at(best.reshape(-1), owner * places + place, (j << 32) + fraction)
        waiting = (best.max(axis=1) >= (j + 1) << 32)[owner]
        if j == 0:
            first = pick[waiting]
            order = np.tile(np.arange(places, dtype=np.uint8), (len(first), 1))
            order[np.arange(len(first)), first] = 0
        elif not waiting.all():
            order = order[waiting]
        element, owner = element[waiting], owner[waiting]
    return best


def fingerprints(hashes: np.ndarray, ends: np.ndarray) -> list[bytes]:
    """16 bytes for each set: sums of two scramblings of its elements."""
    starts = np.concatenate([[0], ends[:-1]]).astype(np.int64)
    out = np.zeros((len(ends), 2), _U)
    full = np.flatnonzero(ends > starts)
    if len(full):
        out[full, 0] = np.add.reduceat(mix(hashes ^ _U(0x1234567)), starts[full])
        out[full, 1] = np.add.reduceat(mix(hashes ^ _U(0xABCDEF01)), starts[full])
    raw = out.astype(">u8").tobytes()
    return [raw[16 * i : 16 * i + 16] for i in range(len(ends))]


def _sign(bands: int, rows: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 1):
            for first, hashes, ends in sets_of(batch.column(1)):
                best = signatures(hashes, ends, bands * rows).astype(_U)
                key = np.zeros((len(ends), bands), _U) + np.arange(bands, dtype=_U)
                for r in range(rows):
                    key = mix(key * _U(0x9E3779B97F4A7C15) + best[:, r::rows][:, :bands])
                sizes = np.diff(ends, prepend=0)
                filled = np.where(sizes > 0, bands, 0)
                lists = pa.ListArray.from_arrays(np.concatenate([[0], np.cumsum(filled)]).astype(np.int32), pa.array(key[sizes > 0].reshape(-1).view(np.int64)))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(first, len(ends)), pa.array(sizes.astype(np.int64)), pa.array(fingerprints(hashes, ends), pa.binary()), lists], ["d_id", "d_n", "d_class", "d_bands"])

    return run


def signed(docs: DataFrame, id_col: str, text_col: str, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """d_id, d_n (set size), d_class (16 bytes that stand for the set), d_bands."""
    narrow = docs.select(col(id_col).alias("d_id"), col(text_col).cast("string").alias("d_text"))
    return narrow.mapInArrow(_sign(bands, rows), f"d_id {narrow.schema['d_id'].dataType.simpleString()}, d_n long, d_class binary, d_bands array<long>")


def _compare(percent: int):
    """Rows in order of centre; the centre's own text leads each run of rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, mine = None, np.zeros(0, _U)
        for batch in slices(batches, 3):
            a, salt, b = (batch.column(i).to_pylist() for i in (0, 1, 2))
            found_a, found_b = [], []
            for first, hashes, ends in sets_of(batch.column(3)):
                marks, begin = fingerprints(hashes, ends), 0
                for i, end in enumerate(ends, first):
                    own, begin = hashes[begin:end], int(end)
                    if marks[i - first] != b[i]:
                        continue  # another row with the same id
                    if a[i] == b[i]:
                        key, mine = (a[i], salt[i]), own
                    elif key == (a[i], salt[i]):
                        both = len(np.intersect1d(mine, own, assume_unique=True))
                        if 100 * both >= percent * (len(mine) + len(own) - both):
                            found_a.append(a[i])
                            found_b.append(b[i])
            yield pa.RecordBatch.from_arrays([pa.array(found_a, pa.binary()), pa.array(found_b, pa.binary())], ["u", "v"])

    return run


def class_texts(wanted: DataFrame, classes: DataFrame, docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """wanted(w_class) -> h_class, t_text: the text of each class's first document (and of rows that share its id).

    Texts that cannot be wanted are dropped before the shuffle by a bitmap over hashed ids. When it is full it only
    stops filtering.
    """
    home = cut(wanted.join(classes.select(F.col("d_class").alias("h_class"), "d_first"), F.col("w_class") == F.col("h_class")).select("h_class", "d_first"))
    texts = (
        docs.select(col(id_col).alias("t_id"), col(text_col).cast("string").alias("t_text")).withColumn("t_slot", slot(F.col("t_id")))
        .join(F.broadcast(bitmap(home, "d_first")), F.expr("shiftright(t_slot, 6) = word")).filter(F.expr("getbit(bits, cast(t_slot & 63 AS int)) = 1"))
        .select("t_id", "t_text")
    )
    return texts.join(home, F.col("t_id").eqNullSafe(F.col("d_first"))).select("h_class", "t_text")


def verified(pairs: DataFrame, classes: DataFrame, docs: DataFrame, id_col: str, text_col: str, percent: int) -> DataFrame:
    """Of the pairs (a, b) of classes those with 100 * intersection >= percent * union, as (u, v)."""
    # cut, so that the join reads two plain shuffles, of which adaptive execution can split a large group's part
    by_centre = cut(pairs.groupBy("a").agg(F.count(F.lit(1)).alias("n")).select(F.col("a").alias("c"), F.ceil(F.col("n") / STAR).cast("int").alias("runs")))
    salted = cut(pairs.join(by_centre, F.col("a") == F.col("c")).select("a", "b", F.pmod(F.xxhash64("b"), F.col("runs")).cast("int").alias("salt")))
    wanted = salted.unionByName(salted.select("a", F.col("a").alias("b"), "salt").distinct())
    held = class_texts(wanted.select(F.col("b").alias("w_class")).distinct(), classes, docs, id_col, text_col)
    rows = wanted.join(held, F.col("b") == F.col("h_class")).select("a", "salt", "b", "t_text", (F.col("a") != F.col("b")).alias("later"))
    dealt = rows.repartition(F.col("a"), F.col("salt")).sortWithinPartitions("a", "salt", "later")
    return dealt.select("a", "salt", "b", "t_text").mapInArrow(_compare(percent), "u binary, v binary")


def _spell(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches, 1):
        names = batch.column(0)
        for first, hashes, ends in sets_of(batch.column(1)):
            marks = fingerprints(hashes, ends)
            right = np.array([marks[i] == names[first + i].as_py() for i in range(len(ends))], bool)
            per = np.diff(ends, prepend=0)
            of = np.repeat(np.arange(len(ends)), per)
            use = right[of]
            yield pa.RecordBatch.from_arrays([names.take(pa.array(first + of[use])), pa.array(hashes[use].view(np.int64))], ["s_class", "shingle"])


def _rest(shared: DataFrame, comps: DataFrame, classes: DataFrame, docs: DataFrame, id_col: str, text_col: str, percent: int) -> DataFrame:
    """Pairs of classes of different components, both of buckets with several components, that could still be linked.

    One of the two lies outside the largest component of some bucket. The shingles of these classes are put in one
    order, rarest first. Linked classes share their first common shingle at a place early enough in both: of n shingles
    at most n - place + 1 can still be common. So the classes meet by their early shingles only, and a shingle that many
    copies share is early in few of them. No pair that could be linked is left out.
    """
    tagged = shared.join(comps.select(F.col("id").alias("k_id"), F.col("comp")), F.col("d_class") == F.col("k_id"), "left").select("bucket", "d_class", F.coalesce("comp", "d_class").alias("comp"))
    per = tagged.groupBy("bucket", "comp").agg(F.count(F.lit(1)).alias("n"))
    top = per.groupBy("bucket").agg(F.count(F.lit(1)).alias("comps"), F.max_by("comp", F.struct("n", "comp")).alias("top")).filter("comps > 1").select(F.col("bucket").alias("t_bucket"), "top")
    open_ = tagged.join(top, F.col("bucket") == F.col("t_bucket")).groupBy(F.col("d_class").alias("o_class"), "comp").agg(F.max(F.col("comp") != F.col("top")).alias("outside"))
    open_ = cut(open_.join(classes.select("d_class", F.col("d_n").alias("size")), F.col("o_class") == F.col("d_class")).drop("d_class"))
    # distinct, since a class has one text for each repeated row of its first document
    spelled = cut(class_texts(open_.select(F.col("o_class").alias("w_class")), classes, docs, id_col, text_col).mapInArrow(_spell, "s_class binary, shingle long").distinct())
    common = spelled.groupBy("shingle").agg(F.count(F.lit(1)).alias("often")).withColumnRenamed("shingle", "c_shingle")
    place = F.row_number().over(Window.partitionBy("s_class").orderBy("often", "shingle"))
    early = (
        spelled.join(common, F.col("shingle") == F.col("c_shingle")).withColumn("place", place).join(open_, F.col("s_class") == F.col("o_class"))
        .withColumn("left", F.col("size") - F.col("place") + 1).filter((F.col("often") > 1) & (100 * F.col("left") >= percent * F.col("size")))
    )
    early = cut(early.select("shingle", "s_class", "comp", "outside", "size", "left"))
    a = early.filter("outside").select(F.col("shingle").alias("a_shingle"), F.col("s_class").alias("a"), F.col("comp").alias("a_comp"), F.col("size").alias("a_size"), F.col("left").alias("a_left"))
    b = early.withColumnRenamed("s_class", "b")
    met = a.join(
        b,
        (F.col("a_shingle") == F.col("shingle")) & (F.col("a_comp") != F.col("comp")) & (~F.col("outside") | (F.col("a") < F.col("b")))
        & ((100 + percent) * F.least("a_left", "left") >= percent * (F.col("a_size") + F.col("size"))),
    )
    return met.select("a", "b").distinct()


def group(docs: DataFrame, *, id_col="doc_id", text_col="text", percent: int = 85, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """d_id, d_n, d_class, component_id, d_first: one row for each row of ``docs``.

    A document's set holds its distinct five-word shingles (A-Z lowered); component_id is the smallest id reachable
    over links. Null, empty and blank texts have the empty set and stand alone. Rows with equal texts are linked,
    repeated rows too; rows that share an id but not a text are separate. A null id counts as larger than any other:
    it is the component's id only where no row has one. Further columns may have any names.
    """
    need(docs, id_col, text_col)
    marked = cut(signed(docs, id_col, text_col, bands, rows))
    some = marked.filter("d_n > 0")
    classes = cut(some.groupBy("d_class").agg(F.min("d_id").alias("d_first"), F.any_value("d_n").alias("d_n"), F.any_value("d_bands").alias("d_bands")))
    banded = classes.select("d_class", F.explode("d_bands").alias("bucket"))
    counts = banded.groupBy("bucket").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").withColumnRenamed("bucket", "c_bucket")
    shared = cut(banded.join(counts, F.col("bucket") == F.col("c_bucket")).select("bucket", "d_class", "n"))
    weights = shared.groupBy("d_class").agg(F.sum("n").alias("weight")).withColumnRenamed("d_class", "w_class")
    centres = shared.join(weights, F.col("d_class") == F.col("w_class")).groupBy("bucket").agg(F.max_by("d_class", F.struct("weight", "d_class")).alias("a")).withColumnRenamed("bucket", "m_bucket")
    star = cut(shared.join(centres, F.col("bucket") == F.col("m_bucket")).filter("d_class <> a").select("a", F.col("d_class").alias("b")).distinct())
    links = cut(verified(star, classes, docs, id_col, text_col, percent))
    comps = connected_components(links, "u", "v")
    rest = cut(_rest(shared, comps, classes, docs, id_col, text_col, percent).join(star.union(star.select("b", "a")), ["a", "b"], "left_anti"))
    if not rest.isEmpty():
        more = cut(verified(rest, classes, docs, id_col, text_col, percent))
        if not more.isEmpty():
            comps = connected_components(links.unionByName(more), "u", "v")
    comps = comps.select(F.col("id").alias("k_id"), "comp")
    named = classes.select("d_class", "d_first").join(comps, F.col("d_class") == F.col("k_id"), "left").select("d_class", "d_first", F.coalesce("comp", "d_class").alias("comp"))
    least = named.groupBy("comp").agg(F.min("d_first").alias("least")).withColumnRenamed("comp", "l_comp")
    answer = named.join(least, F.col("comp") == F.col("l_comp")).select(F.col("d_class").alias("n_class"), "least", "d_first")
    grouped = some.join(answer, F.col("d_class") == F.col("n_class")).select("d_id", "d_n", "d_class", F.col("least").alias("component_id"), "d_first")
    alone = marked.filter("d_n = 0").select("d_id", "d_n", "d_class", F.col("d_id").alias("component_id"), F.col("d_id").alias("d_first"))
    return grouped.unionByName(alone)


def keep_one(docs: DataFrame, *, id_col="doc_id", text_col="text", percent: int = 80, **options) -> DataFrame:
    """The rows of ``docs`` that stand for their group: one row of each component, and every row without words.

    Null, empty and blank texts stay. Of repeated rows (same id and text) one stays; rows that share an id but not a
    text are separate, and both stay if either stands for its group. Further columns may have any names.

    What goes is decided on ids. Rows whose id cannot be among the dropped or repeated ones pass without a shuffle; a
    bitmap over hashed ids tells them apart. Only the others meet the exact list, and only repeated ids are ranked.
    """
    groups = cut(group(docs, id_col=id_col, text_col=text_col, percent=percent, **options).select("d_id", "component_id"))
    of_id = groups.groupBy("d_id").agg(F.count(F.lit(1)).alias("rows"), F.max(F.col("d_id").eqNullSafe(F.col("component_id"))).alias("stays"))
    touched = cut(of_id.filter("rows > 1 OR NOT stays").select(F.col("d_id").alias(free_name(docs, "t_id")), (F.col("rows") > 1).alias(free_name(docs, "t_again")), F.col("stays").alias(free_name(docs, "t_stays"))))
    t_id, again, stays = touched.columns
    at, bits, word, row = (free_name(docs, x) for x in ("t_slot", "t_bits", "t_word", "t_row"))
    marks = bitmap(touched, t_id).select(F.col("word").alias(word), F.col("bits").alias(bits))
    seen = docs.withColumn(at, slot(col(id_col))).join(F.broadcast(marks), F.shiftright(at, 6) == F.col(word), "left")
    maybe = F.coalesce(F.getbit(F.col(bits), F.col(at).bitwiseAND(F.lit(63)).cast("int")) == 1, F.lit(False))
    names = [col(c) for c in docs.columns]
    free = seen.filter(~maybe).select(*names)
    met = seen.filter(maybe).select(*names).join(touched, col(id_col).eqNullSafe(F.col(t_id)), "left").filter(F.coalesce(F.col(stays), F.lit(True)))
    single = met.filter(~F.coalesce(F.col(again), F.lit(False))).select(*names)
    words = F.regexp_like(F.coalesce(col(text_col).cast("string"), F.lit("")), F.lit(r"[^\x20\x09-\x0D]"))
    place = Window.partitionBy(col(id_col), F.xxhash64(col(text_col).cast("string"))).orderBy(F.lit(0))
    ranked = met.filter(F.col(again)).withColumn(row, F.when(words, F.row_number().over(place)).otherwise(1)).filter(F.col(row) == 1).select(*names)
    return free.unionByName(single).unionByName(ranked)
