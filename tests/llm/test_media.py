"""Image copies: noise, deep crops, turns, resizing, and buckets that many images share."""

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from motif_engine.llm import media
from motif_engine.plans.components import connected_components


def drawn(seed, side=96, cell=6):
    """Smooth random shapes, with corners at places that follow no grid."""
    r = np.random.default_rng(seed)
    fine = media._resize(r.uniform(0, 255, (1, side // cell + 2, side // cell + 2)).astype(np.float32), float(cell))[0]
    return np.clip(128 + 2.2 * (fine[:side, :side] - 128), 0, 255)


def groups(spark, pictures):
    rows = [(i, media.encode_pgm(p)) for i, p in enumerate(pictures)]
    return {r.x_id: r.component_id for r in media.copies(spark.createDataFrame(rows, "image_id long, image binary")).collect()}


def found(spark, edit, n=24, **options):
    """Share of the edited copies that join their original and nothing else."""
    originals = [drawn(i, **options) for i in range(n)]
    got = groups(spark, originals + [edit(p, np.random.default_rng(500 + i)) for i, p in enumerate(originals)])
    assert all(got[i] == i and got[n + i] in (i, n + i) for i in range(n))
    return sum(got[n + i] == i for i in range(n)) / n


def noisy(picture, r):
    return picture + r.normal(0, 24, picture.shape)


def test_noisy_copies(spark):
    assert found(spark, noisy) >= 0.95


def test_deep_crops_of_a_large_image(spark):
    dull = lambda p: np.concatenate([p[:, :256], 128 + 0.35 * (p[:, 256:] - 128)], axis=1)
    originals = [dull(drawn(i, side=512)) for i in range(8)]
    got = groups(spark, originals + [p[300:420, 330:450] for p in originals])
    assert [got[8 + i] for i in range(8)] == list(range(8))


def test_partners_anywhere_in_a_large_bucket_are_compared(spark, monkeypatch):
    """100 groups of 3 images, whose points agree with their partners' in one table only, in buckets of all 300."""

    def points(batches):
        for _ in batches:
            r = np.random.default_rng(3)
            words = r.integers(-(2**63), 2**63, (100, 6, 4), dtype=np.int64)
            words[:, :, 0] = words[:, :, 0] & 0xFFFFFFFF | words[0, :, 0] >> 32 << 32
            names = r.permutation(300)
            flips = [np.array([1 << j, 1 << j | 1 << (j + 32), 1 << j | 1 << (j + 32), 1 << j | 1 << (j + 32)]) for j in range(3)]
            rows = [(int(names[3 * c + j]), (20 * y) << 32 | (15 * y) << 12, *(words[c, y] ^ flips[j]).tolist()) for c in range(100) for j in range(3) for y in range(6)]
            yield pa.RecordBatch.from_arrays([pa.array(v, pa.int64()) for v in zip(*rows, strict=True)], ["m_id", "point", *media.WORDS])

    monkeypatch.setattr(media, "_described", points)
    links = media.links(spark.createDataFrame([(b"",)], "m_image binary").coalesce(1)).select("a", "b")
    got = {r.id: r.comp for r in connected_components(links, "a", "b").collect()}
    names = np.random.default_rng(3)
    names.integers(-(2**63), 2**63, (100, 6, 4), dtype=np.int64)
    names = names.permutation(300).reshape(100, 3)
    assert got == {int(i): int(min(group)) for group in names for i in group}


def turned(picture, degrees):
    a, c = np.deg2rad(degrees), (np.array(picture.shape) - 1) / 2
    yy, xx = np.mgrid[: picture.shape[0], : picture.shape[1]] - c[:, None, None]
    y, x = c[0] + np.cos(a) * yy - np.sin(a) * xx, c[1] + np.sin(a) * yy + np.cos(a) * xx
    at = lambda i, j: picture[np.clip(i, 0, picture.shape[0] - 1), np.clip(j, 0, picture.shape[1] - 1)]
    i, j = np.floor(y).astype(int), np.floor(x).astype(int)
    top, low = at(i, j) * (1 - x + j) + at(i, j + 1) * (x - j), at(i + 1, j) * (1 - x + j) + at(i + 1, j + 1) * (x - j)
    return top * (1 - y + i) + low * (y - i)


def test_turned_and_resized_copies(spark):
    def edit(p, r):
        kind = r.integers(4)
        return (np.rot90(p), turned(p, 30), media._resize(p[None].astype(np.float32), 0.75)[0], media._resize(p[None].astype(np.float32), 0.85)[0])[kind]

    assert found(spark, edit, 32) >= 0.9


def plain(pictures):
    """Components over all pairs: descriptors compared one by one, then the same vote."""
    made = []
    for p in pictures:
        i, y, x, level, turn, bits = media.describe(np.asarray(p, np.float32)[None])
        squares = len({(int(a), int(b)) for a, b in zip(np.round(y / (2 * media.SHIFT)), np.round(x / (2 * media.SHIFT)), strict=True)})
        made.append((squares << 52 | np.rint(y).astype(np.int64) << 32 | np.rint(x).astype(np.int64) << 12 | level << 8 | turn, bits))
    label = list(range(len(pictures)))
    for b in range(len(made)):
        for a in range(b):
            met = [
                (s, t)
                for s, u in zip(*made[a], strict=True)
                for t, v in zip(*made[b], strict=True)
                if any((u[4 * k : 4 * k + 4] == v[4 * k : 4 * k + 4]).all() for k in range(media.TABLES)) and np.unpackbits(u ^ v).sum() <= media.DISTANCE
            ]
            if len(met) >= media.VOTES and media.agreement(*(np.array(m, np.int64) for m in zip(*met, strict=True))) and label[a] != label[b]:
                label = [min(label[a], label[b]) if x in (label[a], label[b]) else x for x in label]
    return label


def test_components_are_those_of_all_pairs(spark):
    r = np.random.default_rng(8)
    pictures = [drawn(i) for i in range(5)]
    pictures += [np.clip(pictures[i % 5] + r.normal(0, 6, (96, 96)), 0, 255) for i in range(5)] + [pictures[1][6:, 4:-3], np.rot90(pictures[2])]
    pictures = [np.clip(np.rint(p), 0, 255) for p in pictures]
    got = groups(spark, pictures)
    assert [got[i] for i in range(len(pictures))] == plain(pictures)


def test_a_shared_corner_links_nothing(spark):
    patch = drawn(999)[:48, :48]
    pictures = [drawn(i) for i in range(40)]
    for p in pictures:
        p[:48, :48] = patch
    got = groups(spark, pictures)
    assert [got[i] for i in range(40)] == list(range(40))


def test_odd_images_and_clashing_names(spark):
    rows = [(1, None, 0), (2, b"", 0), (3, b"junk", 0), (4, media.encode_pgm(drawn(3)), 0), (4, media.encode_pgm(drawn(3)), 0), (5, media.encode_pgm(drawn(3)), 1), (6, media.encode_pgm(np.full((4, 4), 9.0)), 0), (None, None, 0)]
    images = spark.createDataFrame(rows, "image_id long, image binary, m_id int").withColumn("key", F.lit(1)).withColumn("first", F.lit(2))
    got = sorted(((r.x_id, r.component_id, r.n_classes) for r in media.copies(images).collect()), key=str)
    assert got == sorted([(1, 1, 1), (2, 2, 1), (3, 3, 1), (4, 4, 1), (4, 4, 1), (5, 4, 1), (6, 6, 1), (None, None, 1)], key=str)
    assert media.copies(images.limit(0)).count() == 0
