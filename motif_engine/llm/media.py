"""Cropped and edited copies of images by local descriptors.

Corners are found at several scales, each gets an orientation from its patch's intensity centroid, and 256 comparisons
of smoothed pixel pairs, turned by that orientation, make its descriptor. Descriptors of different images meet in eight
hash tables over 32 of the bits each; a meeting counts if the Hamming distance over all bits is small, in the first
table only of those that bring the two together. Two images are linked if enough of their meetings agree on one
transform: scale and turn of a meeting place all others, and a similarity fitted to those that lie near enough there
must put enough of them within a few pixels: VOTES, and SHARE of what the image with fewer described squares has, so
that a logo or a corner in common links nothing.

Byte-equal images share a name, the first 60 bits of their SHA-256, so that no image is shuffled. The tables are dealt
one after another, each by key and sorted. Each entry is paired with the first one of its key and with the BACK before
it, in a stream that holds no bucket in memory; for buckets of up to BACK + 1 entries these are all pairs. The links of
these meetings are joined to components. What is left is exact: in larger buckets that still hold more than one
component, every entry outside the largest one is compared with all entries of other components, and the pairs of
images that meet there are counted over all their meetings.
"""

from __future__ import annotations

import hashlib
import math
import struct
import zlib
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.components import connected_components
from ..plans.lineage import cut, discard, stored
from .common import bitmap, col, give_back, need, slot

SCALES = (1.0, 0.84, 0.71)
#: Corners kept in each square of CELL pixels of each scale, the strongest first, so that their number grows with the
#: image and every crop holds its share: part of what a descriptor set is.
CORNERS, CELL = 8, 48
HALF = 13  # half a patch
TABLES, BITS = 8, 256
#: Largest Hamming distance of a meeting; meetings that must agree; the shift (pixels) that counts as one.
DISTANCE, VOTES, SHIFT = 36, 5, 6
#: Meetings that must agree, as a share of the squares (2 * SHIFT pixels) that hold corners of the image that has fewer.
SHARE = 0.15
#: What scale and turn of one meeting may be wrong by, as a share of the distance from it; turns in steps of 1/256.
SLACK, STEPS = 0.25, 256
#: Entries before one that it is paired with in the first pass; entries of a large bucket that are compared in one place.
BACK, BLOCK = 3, 1024
WORDS = ("w1", "w2", "w3", "w4")


def decode(data: bytes | None) -> np.ndarray | None:
    """Grey values (float32) of a binary PGM or PPM, or of an 8-bit PNG without interlacing; None for anything else."""
    if not data:
        return None
    try:
        if data[:2] in (b"P5", b"P6"):
            return _netpbm(data)
        if data[:8] == b"\x89PNG\r\n\x1a\n":
            return _png(data)
    except (ValueError, IndexError, KeyError, struct.error, zlib.error):
        return None
    return None


def _netpbm(data: bytes) -> np.ndarray | None:
    fields, at = [], 2
    while len(fields) < 3:
        while data[at : at + 1].isspace():
            at += 1
        if data[at : at + 1] == b"#":
            at = data.index(b"\n", at)
            continue
        end = at
        while data[end : end + 1].isdigit():
            end += 1
        fields.append(int(data[at:end]))
        at = end
    w, h, top = fields
    planes = 3 if data[:2] == b"P6" else 1
    if top > 255 or not w or not h:
        return None
    raw = np.frombuffer(data, np.uint8, w * h * planes, at + 1).reshape(h, w, planes)
    return raw.mean(axis=2, dtype=np.float32)


def _png(data: bytes) -> np.ndarray | None:
    at, body, palette, head = 8, b"", None, None
    while at < len(data):
        n, kind = struct.unpack(">I4s", data[at : at + 8])
        part = data[at + 8 : at + 8 + n]
        if kind == b"IHDR":
            head = struct.unpack(">IIBBBBB", part)
        elif kind == b"PLTE":
            palette = np.frombuffer(part, np.uint8).reshape(-1, 3)
        elif kind == b"IDAT":
            body += part
        at += 12 + n
    w, h, depth, colour, _, _, lace = head
    if depth != 8 or lace:
        return None
    planes = {0: 1, 2: 3, 3: 1, 4: 2, 6: 4}[colour]
    raw, stride = np.frombuffer(zlib.decompress(body), np.uint8).reshape(h, 1 + w * planes), w * planes
    out = np.zeros((h, stride), np.int32)
    for y in range(h):
        mode, row = raw[y, 0], raw[y, 1:].astype(np.int32)
        up = out[y - 1] if y else np.zeros(stride, np.int32)
        if mode in (0, 2):
            out[y] = (row + (up if mode == 2 else 0)) & 255
            continue
        for x in range(stride):
            a, b, c = (out[y, x - planes] if x >= planes else 0), up[x], (up[x - planes] if x >= planes else 0)
            if mode == 1:
                guess = a
            elif mode == 3:
                guess = (a + b) // 2
            else:
                p = a + b - c
                guess = min((a, b, c), key=lambda v, p=p: abs(p - v))
            out[y, x] = (row[x] + guess) & 255
    grey = out.reshape(h, w, planes).astype(np.float32)
    if colour == 3:
        return palette[grey[:, :, 0].astype(int)].mean(axis=2, dtype=np.float32)
    return grey[:, :, : planes - (colour in (4, 6))].mean(axis=2)


def encode_pgm(image: np.ndarray) -> bytes:
    h, w = image.shape
    return b"P5 %d %d 255\n" % (w, h) + np.clip(np.rint(image), 0, 255).astype(np.uint8).tobytes()


def _box(x: np.ndarray, r: int) -> np.ndarray:
    """Mean over squares of side 2r + 1, edges repeated; x is (images, height, width)."""
    p = np.pad(x, ((0, 0), (r + 1, r), (r + 1, r)), mode="edge").cumsum(1, dtype=np.float64).cumsum(2)
    n = 2 * r + 1
    return ((p[:, n:, n:] - p[:, :-n, n:] - p[:, n:, :-n] + p[:, :-n, :-n]) / (n * n)).astype(np.float32)


def _resize(x: np.ndarray, scale: float) -> np.ndarray:
    if scale == 1.0:
        return x
    h, w = max(1, int(x.shape[1] * scale)), max(1, int(x.shape[2] * scale))
    ys, xs = (np.arange(h) + 0.5) / scale - 0.5, (np.arange(w) + 0.5) / scale - 0.5
    y0, x0 = np.clip(ys.astype(int), 0, x.shape[1] - 2 if x.shape[1] > 1 else 0), np.clip(xs.astype(int), 0, x.shape[2] - 2 if x.shape[2] > 1 else 0)
    y1, x1 = np.minimum(y0 + 1, x.shape[1] - 1), np.minimum(x0 + 1, x.shape[2] - 1)
    fy, fx = (ys - y0).astype(np.float32)[None, :, None], (xs - x0).astype(np.float32)[None, None, :]
    top = x[:, y0][:, :, x0] * (1 - fx) + x[:, y0][:, :, x1] * fx
    low = x[:, y1][:, :, x0] * (1 - fx) + x[:, y1][:, :, x1] * fx
    return top * (1 - fy) + low * fy


_PAIRS = np.clip(np.random.default_rng(5).normal(0, HALF / 2.2, (BITS, 2, 2)), -HALF * 0.7, HALF * 0.7)  # within the patch at any turn
_TURNS = 24
_ANGLES = np.arange(_TURNS) * 2 * np.pi / _TURNS
_TURNED = np.stack([np.rint(_PAIRS @ np.array([[np.cos(a), -np.sin(a)], [np.sin(a), np.cos(a)]])).astype(np.int64) for a in _ANGLES])
_GRID = np.mgrid[-HALF : HALF + 1, -HALF : HALF + 1]
_DISC = (_GRID**2).sum(0) <= HALF * HALF


def describe(images: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Same-sized images (n, height, width) -> image number, y, x (of the full size), scale number, turn (1/STEPS), 32 bytes of bits."""
    out = []
    for level, scale in enumerate(SCALES):
        x = _box(_resize(images.astype(np.float32), scale), 1)
        n, h, w = x.shape
        if h <= 2 * HALF + 2 or w <= 2 * HALF + 2:
            continue
        gy, gx = np.gradient(x, axis=(1, 2))
        a, b, c = _box(gx * gx, 2), _box(gy * gy, 2), _box(gx * gy, 2)
        corner = a * b - c * c - 0.05 * (a + b) ** 2
        best = corner.copy()
        for dy in range(-2, 3):
            for dx in range(-2, 3):
                best = np.maximum(best, np.roll(corner, (dy, dx), (1, 2)))
        ok = (corner >= best) & (corner > 1.0)
        m = HALF + 1
        ok[:, :m] = ok[:, -m:] = ok[:, :, :m] = ok[:, :, -m:] = False
        rows, cols = -(-h // CELL), -(-w // CELL)
        strength = np.pad(np.where(ok, corner, -1), ((0, 0), (0, rows * CELL - h), (0, cols * CELL - w)), constant_values=-1)
        strength = strength.reshape(n, rows, CELL, cols, CELL).swapaxes(2, 3).reshape(n, rows * cols, CELL * CELL)
        top = np.argpartition(-strength, CORNERS - 1, axis=2)[:, :, :CORNERS]
        i, cell, rank = np.nonzero(np.take_along_axis(strength, top, 2) > 0)
        place = top[i, cell, rank]
        y, xx = cell // cols * CELL + place // CELL, cell % cols * CELL + place % CELL
        patch = x[i[:, None, None], y[:, None, None] + _GRID[0], xx[:, None, None] + _GRID[1]] * _DISC
        angle = np.arctan2((patch * _GRID[0]).sum((1, 2)), (patch * _GRID[1]).sum((1, 2)))
        turn = np.rint(angle / (2 * np.pi) * _TURNS).astype(np.int64) % _TURNS
        p = _TURNED[turn]
        first = x[i[:, None], y[:, None] + p[:, :, 0, 0], xx[:, None] + p[:, :, 0, 1]]
        second = x[i[:, None], y[:, None] + p[:, :, 1, 0], xx[:, None] + p[:, :, 1, 1]]
        fine = np.rint(angle / (2 * np.pi) * STEPS).astype(np.int64) % STEPS
        out.append((i, (y + 0.5) / scale - 0.5, (xx + 0.5) / scale - 0.5, np.full(len(i), level), fine, np.packbits(first < second, axis=1)))
    if not out:
        z = np.zeros(0, np.int64)
        return z, z.astype(float), z.astype(float), z, z, np.zeros((0, BITS // 8), np.uint8)
    return tuple(np.concatenate([o[j] for o in out]) for j in range(6))


def _described(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        seen: set[int] = set()
        for i in range(0, batch.num_rows, 128):
            shapes: dict[tuple[int, int], list[tuple[int, np.ndarray]]] = {}
            for data in batch.column(0).slice(i, 128).to_pylist():
                name = int(hashlib.sha256(data).hexdigest()[:15], 16) if data else None
                image = decode(data) if name is not None and name not in seen else None
                if image is not None:
                    seen.add(name)
                    shapes.setdefault(image.shape, []).append((name, image))
            for same in shapes.values():
                which, y, x, level, turn, bits = describe(np.stack([im for _, im in same]))
                names = np.array([j for j, _ in same], np.int64)[which]
                words = bits.view(">u8").astype(np.uint64).view(np.int64).reshape(-1, len(WORDS))
                square = np.unique(np.stack([which, np.round(y / (2 * SHIFT)), np.round(x / (2 * SHIFT))]).astype(np.int64), axis=1)[0]
                squares = np.minimum(np.bincount(square, minlength=len(same)), 2047)[which]
                at = squares << 52 | np.rint(y).astype(np.int64) << 32 | np.rint(x).astype(np.int64) << 12 | level << 8 | turn
                yield pa.RecordBatch.from_arrays([pa.array(names), pa.array(at), *map(pa.array, words.T)], ["m_id", "point", *WORDS])
    give_back()


def _half(t: int, side: str = "") -> Column:
    """The 32 bits of table ``t``."""
    w = F.col(side + WORDS[t // 2])
    return F.shiftrightunsigned(w, 32) if t % 2 == 0 else w.bitwiseAND(F.lit(0xFFFFFFFF))


def _key(t: int) -> Column:
    return F.lit(t << 32).bitwiseOR(_half(t))


def _meet(table: int):
    """Rows of one table sorted by key -> a_id, a_point, b_id, b_point of entries that share a key and not the image, and
    share no key of an earlier table; and for each key of more than BACK + 1 entries the key, 0, -1, 0."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = np.zeros((3 + len(WORDS), 0), np.int64)
        lead, had = held, 0  # the first entry of the last key, and how many entries of that key there were
        for batch in batches:
            fresh = np.stack([c.to_numpy() for c in batch.columns])
            last = held[:3, -1:] if held.shape[1] else np.full((3, 1), -1)
            fresh = fresh[:, (np.concatenate([last, fresh[:3, :-1]], axis=1) != fresh[:3]).any(axis=0)]  # not what was there already
            rows, old = np.concatenate([held, fresh], axis=1), held.shape[1]
            n = rows.shape[1]
            if n == old:
                continue
            key = rows[0]
            starts = np.ones(n, bool)
            starts[1:] = key[1:] != key[:-1]
            begin = np.maximum.accumulate(np.where(starts, np.arange(n), 0))
            place = np.arange(n) - begin
            first = rows[:, begin]
            if lead.shape[1]:
                same = key == lead[0]
                first[:, same] = lead
                place[same] = np.arange(n)[same] - old + had  # entries held from the last batch come out below ``had``
            out = [(first[:, old:], rows[:, old:])]
            for back in range(1, BACK + 1):
                i = np.arange(max(old, back), n)
                i = i[key[i] == key[i - back]]
                out.append((rows[:, i - back], rows[:, i]))
            a, b = (np.concatenate(x, axis=1) for x in zip(*out, strict=True))
            apart = (a[3:] ^ b[3:]).view(np.uint64)
            ok = (a[1] != b[1]) & (np.bitwise_count(apart).sum(axis=0, dtype=np.int64) <= DISTANCE)
            for t in range(table):
                ok &= (apart[t // 2] >> np.uint64(32) if t % 2 == 0 else apart[t // 2] & np.uint64(0xFFFFFFFF)) != 0
            a, b = a[1:3, ok], b[1:3, ok]
            swap = a[0] > b[0]
            large = key[old:][place[old:] == BACK + 1]
            zero = np.zeros(len(large), np.int64)
            columns = [np.where(swap, v, u) for u, v in ((a[0], b[0]), (a[1], b[1]), (b[0], a[0]), (b[1], a[1]))]
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(columns, (large, zero, zero - 1, zero), strict=True)], ["a", "a_point", "b", "b_point"])
            lead, had = first[:, -1:].copy(), int(place[-1]) + 1
            held = rows[:, -BACK:].copy()
        give_back()

    return run


def _rest(points: DataFrame, comps: DataFrame, large: DataFrame) -> DataFrame:
    """All meetings in the buckets ``large`` of images of different components. One of the two lies outside its bucket's largest component."""
    all_tables = points.select(F.explode(F.array(*[_key(t) for t in range(TABLES)])).alias("key"), *points.columns)
    maybe = all_tables.withColumn("at", slot(F.col("key"))).join(F.broadcast(bitmap(large, "l_key")), F.shiftright("at", 6) == F.col("word")).filter(F.getbit("bits", F.col("at").bitwiseAND(F.lit(63)).cast("int")) == 1)
    some = maybe.join(large, F.col("key") == F.col("l_key"), "left_semi").select("key", *points.columns).distinct()
    tagged = stored(some.join(comps.select(F.col("id").alias("k_id"), "comp"), F.col("m_id") == F.col("k_id"), "left").select("key", *points.columns, F.coalesce("comp", "m_id").alias("comp")))
    per = tagged.groupBy("key", "comp").agg(F.count(F.lit(1)).alias("n"))
    top = cut(per.groupBy(F.col("key").alias("t_key")).agg(F.max_by("comp", F.struct("n", "comp")).alias("top"), F.count(F.lit(1)).alias("comps"), F.ceil(F.sum("n") / BLOCK).cast("int").alias("blocks")).filter("comps > 1").drop("comps"))
    entries = stored(tagged.join(top, F.col("key") == F.col("t_key")).withColumn("outside", F.col("comp") != F.col("top")).drop("t_key", "top"))
    discard(tagged)
    one = entries.filter("outside").withColumn("block", F.explode(F.expr("sequence(0, blocks - 1)"))).select(*[F.col(c).alias(f"a_{c}") for c in ("key", "block", "m_id", "point", "comp", *WORDS)])
    other = entries.withColumn("block", F.pmod(F.xxhash64("m_id", "point"), F.col("blocks")).cast("int"))
    apart = sum((F.bit_count(F.col(w).bitwiseXOR(F.col(f"a_{w}"))) for w in WORDS), F.lit(0))
    first_time = F.lit(True)
    for t in range(TABLES - 1):
        first_time = first_time & ((F.shiftright("key", 32) <= t) | (_half(t) != _half(t, "a_")))
    met = one.join(
        other,
        (F.col("a_key") == F.col("key")) & (F.col("a_block") == F.col("block")) & (F.col("a_comp") != F.col("comp")) & (~F.col("outside") | (F.col("a_m_id") < F.col("m_id"))) & (apart <= DISTANCE) & first_time,
    )
    side = lambda c, low: F.when((F.col("a_m_id") < F.col("m_id")) == F.lit(low), F.col(f"a_{c}")).otherwise(F.col(c))
    out = stored(met.select(side("m_id", True).alias("a"), side("point", True).alias("a_point"), side("m_id", False).alias("b"), side("point", False).alias("b_point")))
    discard(entries)
    return out


def links(classes: DataFrame) -> DataFrame:
    """classes(m_image binary) -> a, b, votes: names of images that enough agreeing meetings link; equal images share a name.

    The links join what all links would join, but within a group some of them are left out.
    """
    points = stored(classes.mapInArrow(_described, "m_id long, point long, w1 long, w2 long, w3 long, w4 long"))
    parts = []
    for t in range(TABLES):
        dealt = points.select(_key(t).alias("key"), *points.columns).repartition(F.col("key")).sortWithinPartitions("key", "m_id", "point")
        parts.append(stored(dealt.mapInArrow(_meet(t), "a long, a_point long, b long, b_point long")))
    met = reduce(DataFrame.unionByName, parts)
    meetings, large = met.filter("b >= 0"), cut(met.filter("b < 0").select(F.col("a").alias("l_key")).distinct())
    first = stored(_agreeing(meetings))
    more = _rest(points, connected_components(first, "a", "b"), large)
    discard(points)
    again = meetings.join(more.select("a", "b").distinct(), ["a", "b"], "left_semi").select(*more.columns)
    last = stored(_agreeing(more.unionByName(again)))
    discard(more, *parts)
    return first.unionByName(last)


def _agreeing(meetings: DataFrame) -> DataFrame:
    """a, b, votes of the pairs with enough meetings that agree."""
    met = meetings.groupBy("a", "b").agg(F.collect_set(F.struct(F.col("a_point").alias("p"), F.col("b_point").alias("q"))).alias("met")).filter(F.size("met") >= VOTES)
    return met.select("a", "b", F.col("met.p").alias("p"), F.col("met.q").alias("q")).mapInArrow(_fitted, "a long, b long, votes long")


def _fitted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        p, q = (c.flatten().to_numpy() for c in batch.columns[2:])
        ends = np.cumsum(batch.column(2).value_lengths().to_numpy())
        votes = np.array([agreement(p[i:j], q[i:j]) for i, j in zip(np.r_[0, ends[:-1]], ends, strict=True)], np.int64)
        keep = pa.array(votes >= VOTES)
        yield pa.RecordBatch.from_arrays([batch.column(0).filter(keep), batch.column(1).filter(keep), pa.array(votes).filter(keep)], ["a", "b", "votes"])
    give_back()


def agreement(p: np.ndarray, q: np.ndarray) -> int:
    """Points of either image that one similarity explains, if enough; p and q are the packed points of the meetings.

    Points are complex numbers x + iy. Each meeting is tried in turn: those that it places roughly, with its own scale
    and turn, give the similarity, and all meetings of about that scale and turn are counted anew by it.
    """
    least = max(VOTES, math.ceil(SHARE * min(int(p[0]) >> 52, int(q[0]) >> 52)))
    if min(len(np.unique(p >> 12)), len(np.unique(q >> 12))) < least:
        return 0
    z, w = (((v >> 12 & 0xFFFFF) + 1j * (v >> 32 & 0xFFFFF)).astype(complex) for v in (p, q))
    sizes = np.array(SCALES)
    factor = sizes[q >> 8 & 15] / sizes[p >> 8 & 15] * np.exp(2j * np.pi * ((p & 255) - (q & 255)) / STEPS)
    for i in range(len(p)):
        like = np.abs(factor / factor[i] - 1) <= 1.5 * SLACK
        moved = factor[i] * (w - w[i])
        near = like & (np.abs(z - z[i] - moved) <= SHIFT + SLACK * np.abs(moved))
        for _ in range(3):
            if min(len(np.unique(z[near])), len(np.unique(w[near]))) < least:
                break
            mz, mw = z[near].mean(), w[near].mean()
            spread = (np.abs(w[near] - mw) ** 2).sum()
            turn = ((z[near] - mz) * (w[near] - mw).conj()).sum() / spread
            if abs(turn / factor[i] - 1) > SLACK:
                break
            near = like & (np.abs(z - mz - turn * (w - mw)) <= SHIFT)
        else:
            votes = min(len(np.unique(np.round(v[near] / (2 * SHIFT)))) for v in (z, w))  # squares, so that one corner counts once
            if votes >= least:
                return votes
    return 0


def copies(images: DataFrame, *, id_col="image_id", data_col="image") -> DataFrame:
    """x_id, component_id (smallest id of the group), n_classes (different images of the group), one row per row of ``images``.

    Null, empty and undecodable images, and images without corners, are alone unless byte-equal to another. Null images
    are not equal to each other. Repeated rows are byte-equal copies.
    """
    need(images, id_col, data_col)
    name = F.conv(F.substring(F.sha2(col(data_col), 256), 1, 15), 16, 10).cast("long")
    marked = cut(images.select(col(id_col).cast("long").alias("x_id"), name.alias("m_id")))
    firsts = marked.filter("m_id IS NOT NULL").groupBy("m_id").agg(F.min("x_id").alias("first"))
    found = cut(links(images.select(col(data_col).alias("m_image"))))
    comps = connected_components(found, "a", "b").select(F.col("id").alias("k_id"), F.col("comp").alias("k_comp"))
    named = firsts.join(comps, F.col("m_id") == F.col("k_id"), "left").select("m_id", "first", F.coalesce("k_comp", "m_id").alias("comp"))
    least = named.groupBy("comp").agg(F.min("first").alias("component_id"), F.count(F.lit(1)).alias("n_classes")).withColumnRenamed("comp", "l_comp")
    answer = named.join(least, F.col("comp") == F.col("l_comp")).select(F.col("m_id").alias("n_id"), "component_id", "n_classes")
    out = marked.join(answer, F.col("m_id") == F.col("n_id"), "left")
    return out.select("x_id", F.when(F.col("m_id").isNull(), F.col("x_id")).otherwise(F.col("component_id")).alias("component_id"), F.coalesce("n_classes", F.lit(1)).cast("long").alias("n_classes"))


def edited(image: np.ndarray, kind: int, random: np.random.Generator) -> np.ndarray:
    """Cropped at every side and brightened; with noise; turned by a right angle; or enlarged by a third: by ``kind``."""
    if kind == 0:
        a, b, c, d = random.integers(1, 6, 4)
        return image[a:-b, c:-d] * 1.06 + 4
    if kind == 1:
        return image + random.normal(0, 8, image.shape)
    return np.rot90(image) if kind == 2 else _resize(image[None].astype(np.float32), 4 / 3)[0]


def render(vectors: DataFrame, *, id_col="vec_id", vec_col="embedding", side: int = 16, tile: int = 6) -> DataFrame:
    """Images for tables that have none: image_id, image. Each vector is drawn as tiles of grey, fixed mixtures of its
    components (id * 2), and drawn again as an edited copy (id * 2 + 1), the edits by turns of the id. Null vectors and
    vectors with null or non-finite components give null images."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        mixers: dict[int, np.ndarray] = {}
        for batch in batches:
            for start in range(0, batch.num_rows, 256):
                ids, out = [], []
                part = batch.slice(start, 256)
                for i, v in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True):
                    ids += [None if i is None else 2 * i, None if i is None else 2 * i + 1]
                    if not v or any(x is None or x != x or abs(x) == float("inf") for x in v):
                        out += [None, None]
                        continue
                    if len(v) not in mixers:
                        mixers[len(v)] = np.random.default_rng(9).normal(size=(side * side, len(v)))
                    grey = mixers[len(v)] @ np.array(v)
                    low, high = grey.min(), grey.max()
                    big = np.kron(((grey - low) / (high - low or 1.0) * 200 + 20).reshape(side, side), np.ones((tile, tile)))
                    out += [encode_pgm(big), encode_pgm(edited(big, (i or 0) % 4, np.random.default_rng(abs(i or 0))))]
                yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(out, pa.binary())], ["image_id", "image"])

    need(vectors, id_col, vec_col)
    return vectors.select(col(id_col).cast("long").alias("i"), col(vec_col).cast("array<double>").alias("v")).mapInArrow(run, "image_id long, image binary")
