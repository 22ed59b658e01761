"""Language identification by a byte convolutional network trained in numpy.

Texts are lowered and cut into windows of fixed length. Filters of several widths run over the one-hot bytes of a
window, each filter keeps its largest activation, and a softmax layer over those gives the window's languages. A text's
distribution is the mean over its windows, weighted by their bytes. Since the input is one-hot, a filter is a sum of
table rows, one for each byte of its width; for prediction the tables of neighbouring bytes are added up beforehand, so
that a filter of width four costs two look-ups.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import LETTER, bucket_of, col, digest, need
from .shingles import as_buffer, chunks

WINDOW = 256
WIDTHS = (2, 3, 4)
FILTERS = 16
UNKNOWN = "und"


@dataclass
class ByteNet:
    labels: list[str]
    tables: list[np.ndarray]  # for each width: (width, 256, FILTERS)
    biases: list[np.ndarray]
    top: np.ndarray  # (all filters, labels)
    top_bias: np.ndarray

    def features(self, windows: np.ndarray) -> tuple[np.ndarray, list[np.ndarray]]:
        """Largest rectified activation of each filter, and where it was."""
        found, places = [], []
        for t, b in zip(self.tables, self.biases, strict=True):
            w, n = len(t), windows.shape[1] - len(t) + 1
            total = t[0][windows[:, :n]]
            for o in range(1, w):
                total += t[o][windows[:, o : o + n]]
            at = total.argmax(axis=1)
            found.append(np.maximum(np.take_along_axis(total, at[:, None, :], 1)[:, 0, :] + b, 0))
            places.append(at)
        return np.concatenate(found, axis=1), places

    def softmax(self, x: np.ndarray) -> np.ndarray:
        z = x @ self.top + self.top_bias
        z = np.exp(z - z.max(axis=1, keepdims=True))
        return z / z.sum(axis=1, keepdims=True)

    def compiled(self) -> Compiled:
        return Compiled(self)


class Compiled:
    """The same network with tables of byte pairs."""

    def __init__(self, net: ByteNet) -> None:
        self.net = net
        self.parts = []
        for t in net.tables:
            steps = []
            for o in range(0, len(t), 2):
                steps.append((o, True, (t[o][:, None, :] + t[o + 1][None, :, :]).reshape(65536, -1).astype(np.float32)) if o + 1 < len(t) else (o, False, t[o].astype(np.float32)))
            self.parts.append(steps)

    def __call__(self, windows: np.ndarray) -> np.ndarray:
        size = windows.shape[1]
        pairs = windows[:, :-1].astype(np.uint16) * np.uint16(256) + windows[:, 1:]
        found = []
        for steps, b in zip(self.parts, self.net.biases, strict=True):
            n = size - (steps[-1][0] + (2 if steps[-1][1] else 1)) + 1
            total = None
            for o, paired, table in steps:
                got = table.take((pairs if paired else windows)[:, o : o + n], axis=0)
                total = got if total is None else np.add(total, got, out=total)
            found.append(np.maximum(total.max(axis=1) + b, 0))
        return self.net.softmax(np.concatenate(found, axis=1))


def fit(windows: np.ndarray, y: np.ndarray, labels: list[str], *, epochs: int = 12, batch: int = 64, rate: float = 0.02, seed: int = 3) -> ByteNet:
    """Adam on the cross entropy; through the maximum only the winning place of each filter gets a gradient."""
    r = np.random.default_rng(seed)
    net = ByteNet(labels, [r.normal(0, 0.1, (w, 256, FILTERS)) for w in WIDTHS], [np.zeros(FILTERS) for _ in WIDTHS], r.normal(0, 0.1, (FILTERS * len(WIDTHS), len(labels))), np.zeros(len(labels)))
    values = [*net.tables, *net.biases, net.top, net.top_bias]
    first, second = [np.zeros_like(v) for v in values], [np.zeros_like(v) for v in values]
    step, k = 0, len(WIDTHS)
    for _ in range(epochs):
        for some in np.array_split(r.permutation(len(windows)), max(1, len(windows) // batch)):
            x, places = net.features(windows[some])
            p = net.softmax(x)
            p[np.arange(len(some)), y[some]] -= 1
            p /= len(some)
            dx = (p @ net.top.T) * (x > 0)
            grads = [np.zeros_like(t) for t in net.tables]
            rows, filters = np.arange(len(some))[:, None], np.arange(FILTERS)[None, :]
            for i, at in enumerate(places):
                part = dx[:, i * FILTERS : (i + 1) * FILTERS]
                for o in range(WIDTHS[i]):
                    np.add.at(grads[i][o], (windows[some][rows, at + o], np.broadcast_to(filters, at.shape)), part)
            grads += [dx[:, i * FILTERS : (i + 1) * FILTERS].sum(0) for i in range(k)] + [x.T @ p, p.sum(0)]
            step += 1
            for v, g, a, b in zip(values, grads, first, second, strict=True):
                a += 0.1 * (g - a)
                b += 0.001 * (g * g - b)
                v -= rate * (a / (1 - 0.9**step)) / (np.sqrt(b / (1 - 0.999**step)) + 1e-8)
    return net


def cut_windows(data: np.ndarray, bounds: np.ndarray, size: int = WINDOW) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(windows padded with spaces, index of each window's text, its bytes). An empty text has none."""
    lengths = np.diff(bounds)
    per = -(-lengths // size)
    ends = np.cumsum(per)
    owner = np.repeat(np.arange(len(lengths)), per)
    inner = np.arange(len(owner)) - (ends - per)[owner]
    begin = bounds[:-1][owner] + inner * size
    used = np.minimum(size, bounds[1:][owner] - begin)
    at = begin[:, None] + np.arange(size)
    inside = np.arange(size) < used[:, None]
    return np.where(inside, data[np.minimum(at, len(data) - 1)] if len(data) else 32, 32).astype(np.uint8), owner, used


def train(docs: DataFrame, *, id_col="doc_id", text_col="text", lang_col="lang", holdout_mod: int = 4, holdout: int = 2, per_language: int = 700, **options) -> ByteNet | None:
    """Fit on at most ``per_language`` texts of each language (first by digest), one window from anywhere in the text.

    Held-out ids, null languages and texts without a letter are left out. None if nothing is left to learn from.
    """
    need(docs, id_col, text_col, lang_col)
    usable = docs.select(col(id_col).alias("id"), col(text_col).cast("string").alias("t"), col(lang_col).cast("string").alias("lang")).filter(F.col("lang").isNotNull() & (bucket_of(F.col("id"), holdout_mod) != holdout))
    counts = {r.lang: r["count"] for r in usable.groupBy("lang").count().collect()}
    if not counts:
        return None
    d = digest(F.col("id"))
    share = F.create_map(*[F.lit(x) for lang, n in counts.items() for x in (lang, min(1.0, 1.3 * per_language / n))])
    drawn = F.conv(F.substring(d, 1, 8), 16, 10).cast("long") / F.lit(4294967296.0) < share[F.col("lang")]
    place = F.floor(F.conv(F.substring(d, 9, 6), 16, 10).cast("long") / F.lit(16777216.0) * F.greatest(F.length("t") - WINDOW, F.lit(1))).cast("int") + 1
    some = usable.filter(drawn).filter(F.regexp_like("t", F.lit(r"\p{L}")))
    piece = some.select("lang", d.alias("d"), F.encode(F.lower(F.substring(F.col("t"), place, F.lit(WINDOW))), "UTF-8").alias("w"))
    rows, had = [], Counter()
    for r in sorted(piece.collect(), key=lambda r: (r.d, bytes(r.w))):  # about 1.3 * per_language windows a language
        had[r.lang] += 1
        if had[r.lang] <= per_language:
            rows.append(r)
    rows = [r for r in rows if r.w]
    if not rows:
        return None
    windows = np.full((len(rows), WINDOW), 32, np.uint8)
    for i, r in enumerate(rows):
        raw = np.frombuffer(bytes(r.w[:WINDOW]), np.uint8)
        windows[i, : len(raw)] = raw
    labels = sorted({r.lang for r in rows})
    return fit(windows, np.array([labels.index(r.lang) for r in rows]), labels, **options)


#: Windows that go through the network at once: the activations stay within the cache.
AT_ONCE = 64


def predict(docs: DataFrame, net: ByteNet | None, *, id_col="doc_id", text_col="text") -> DataFrame:
    """x_id, lang_pred, score: one row per row of ``docs``.

    Null texts and texts without a letter are ``und`` with score 0, as is everything if there is no network. Every
    window of the text counts, however long it is.
    """
    need(docs, id_col, text_col)
    narrow = docs.select(col(id_col).alias("x_id"), F.lower(col(text_col).cast("string")).alias("x_text"), F.coalesce(F.regexp_like(col(text_col).cast("string"), F.lit(r"\p{L}")), F.lit(False)).alias("x_letter"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = net.compiled() if net else None
        for batch in batches:
            data, offsets = as_buffer(batch.column(1))
            letter = batch.column(2).to_numpy(zero_copy_only=False)
            for i, j in chunks(offsets, 1 << 18):
                n = j - i
                pred, best = np.full(n, UNKNOWN, object), np.zeros(n)
                if model:
                    windows, owner, used = cut_windows(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
                    p = np.concatenate([model(windows[k : k + AT_ONCE]) for k in range(0, len(windows), AT_ONCE)]) if len(windows) else np.zeros((0, len(net.labels)))
                    total = np.stack([np.bincount(owner, p[:, c] * used, n) for c in range(p.shape[1])], axis=1)
                    some = (total.sum(axis=1) > 0) & letter[i:j]
                    mean = total[some] / total[some].sum(axis=1, keepdims=True)
                    pred[some], best[some] = np.array(net.labels, object)[mean.argmax(axis=1)], mean.max(axis=1)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(i, n), pa.array(pred, pa.string()), pa.array(np.clip(best, 0, 1))], ["x_id", "lang_pred", "score"])

    return narrow.mapInArrow(run, f"x_id {narrow.schema['x_id'].dataType.simpleString()}, lang_pred string, score double")


__all__ = ["LETTER", "ByteNet", "fit", "predict", "train"]
