"""Toxicity by multiple-instance learning: a document is toxic if any of its sentences is (noisy-or).

A sentence's logit is a bias plus the weights of its distinct words; a word's weight is that of the word itself plus those of
its prefixes of three to six characters, so that unseen endings count too. Only document labels are known in training:
the document's probability is one minus the product of the sentences' complements, and its gradient reaches each
sentence in proportion to that sentence's own probability. The trained sentence scores then locate what offends.
"""

from __future__ import annotations

import hashlib
import math
import re
from array import array
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bucket_of, col, digest, give_back, need, slices

SENTENCE = re.compile(r"[^.!?\n]+")
EDGES = re.compile(r"^\W+|\W+$")
PREFIXES = (3, 4, 5, 6)


def features(token: str) -> list[str]:
    core = EDGES.sub("", token)
    if not core:
        return []
    return ["=" + core, *(core[:k] for k in PREFIXES if len(core) > k)]


class Weights(dict):
    """Weight of each token, worked out when it is first met; emptied when it has grown too large."""

    def __init__(self, table: dict[str, float], most: int = 100_000) -> None:
        super().__init__()
        self.table, self.most = table, most

    def __missing__(self, token: str) -> float:
        if len(self) >= self.most:
            self.clear()
        get = self.table.get
        found = self[token] = sum(get(f, 0.0) for f in features(token))
        return found


@dataclass(frozen=True)
class SentenceModel:
    bias: float
    table: dict[str, float]

    def sentence_logits(self, text: str, weights: Weights) -> list[float]:
        get = weights.__getitem__
        return [self.bias + math.fsum(map(get, set(s.split()))) for s in SENTENCE.findall(text.lower()) if not s.isspace()]

    def score(self, text: str | None, weights: Weights) -> float:
        """Noisy-or over the sentences; 0 without sentences."""
        if not text:
            return 0.0
        return -math.expm1(-sum(softplus(z) for z in self.sentence_logits(text, weights)))

    def worst(self, text: str, weights: Weights) -> tuple[int, int, float]:
        """Start and end (code points of the lowered text's original) and score of the most offending sentence."""
        best = (0, 0, 0.0)
        get = weights.__getitem__
        for m in SENTENCE.finditer(text):
            p = sigmoid(self.bias + math.fsum(map(get, set(m.group().lower().split()))))
            if p > best[2]:
                best = (m.start(), m.end(), p)
        return best

    def offending(self, text: str, weights: Weights, least: float) -> list[tuple[int, int, float]]:
        get = weights.__getitem__
        scored = ((m.start(), m.end(), sigmoid(self.bias + math.fsum(map(get, set(m.group().lower().split()))))) for m in SENTENCE.finditer(text) if not m.group().isspace())
        return [s for s in scored if s[2] >= least]


def sigmoid(z: float) -> float:
    return 1 / (1 + math.exp(-z)) if z >= 0 else math.exp(z) / (1 + math.exp(z))


def softplus(z: float) -> float:
    return z + math.log1p(math.exp(-z)) if z > 0 else math.log1p(math.exp(z))


def evidence(hits: np.ndarray, n: np.ndarray, share: float) -> np.ndarray:
    """Twice the log-likelihood ratio of ``hits`` in ``n`` having its own share against the common one."""
    def part(k: np.ndarray, expected: np.ndarray) -> np.ndarray:
        return np.where(k > 0, k * np.log(np.maximum(k, 1e-12) / np.maximum(expected, 1e-12)), 0.0)

    return 2 * (part(hits, n * share) + part(n - hits, n * (1 - share)))


def fit(texts: list[str], labels: list[int], *, epochs: int = 200, rate: float = 0.6, decay: float = 1e-3, least_evidence: float = 20.0, drop_below: float = 0.25) -> SentenceModel:
    """Gradient descent with per-weight step sizes on the documents' noisy-or likelihood. Without both labels it never fires.

    Only features whose sentences' labels differ from the whole by a log-likelihood ratio of ``least_evidence`` get a
    weight: chance words of a few documents would otherwise be learned by heart. A sentence that many documents share
    counts once, as clean if one of those is. The bias starts low, since a long document has thousands of sentences.
    """
    if len(set(labels)) < 2:
        return SentenceModel(-12.0 if 1 not in labels else -6.0, {})
    word_id: dict[str, int] = {}
    tokens, token_sentence, sentence_doc, sentence_key = array("q"), array("q"), array("q"), array("q")
    key_of: dict[bytes, int] = {}  # by digest, so that no sentence is held
    clean_or_toxic: list[int] = []
    for d, text in enumerate(texts):
        for s in SENTENCE.findall(text.lower()):
            key = key_of.setdefault(hashlib.blake2b(s.encode("utf-8", "surrogatepass"), digest_size=12).digest(), len(key_of))
            if key == len(clean_or_toxic):
                clean_or_toxic.append(1)
            clean_or_toxic[key] = min(clean_or_toxic[key], labels[d])
            sentence_key.append(key)
            for w in dict.fromkeys(s.split()):
                tokens.append(word_id.setdefault(w, len(word_id)))
                token_sentence.append(len(sentence_doc))
            sentence_doc.append(d)
    token, where, doc = np.array(tokens, np.int64), np.array(token_sentence, np.int64), np.array(sentence_doc, np.int64)
    parts = [features(w) for w in word_id]
    names = {f: i for i, f in enumerate({f for fs in parts for f in fs})}
    of_word = [np.array([names[f] for f in fs], np.int64) for fs in parts]
    y01 = np.array(labels)
    keys = np.array(sentence_key, np.int64)
    sentence_y = np.array(clean_or_toxic, np.int64)[keys] if len(keys) else np.zeros(0, np.int64)
    once = np.zeros(len(doc), bool)
    once[len(keys) - 1 - np.unique(keys[::-1], return_index=True)[1]] = True
    use = once[where]
    pairs = np.unique(np.stack([where[use], token[use]]), axis=1)
    sizes = np.array([len(x) for x in of_word], np.int64)
    flat, start = np.concatenate([*of_word, np.zeros(0, np.int64)]), np.concatenate([[0], np.cumsum(sizes)])
    n_of = sizes[pairs[1]]
    within = np.arange(n_of.sum()) - np.repeat(np.cumsum(n_of) - n_of, n_of)
    met = np.repeat(pairs[0], n_of) * len(names) + flat[np.repeat(start[pairs[1]], n_of) + within]
    met.sort()
    met = met[np.concatenate([[True], met[1:] != met[:-1]])] if len(met) else met
    in_all = np.bincount(met % len(names), minlength=len(names))
    in_toxic = np.bincount(met % len(names), sentence_y[met // len(names)], minlength=len(names))
    strong = evidence(in_toxic, in_all, max(sentence_y[once].mean(), 1e-9)) >= least_evidence
    chosen = [f for f, i in names.items() if strong[i]]
    feature_id = {f: i for i, f in enumerate(sorted(chosen))}
    fw = np.array([w for w, fs in enumerate(parts) for f in fs if f in feature_id], np.int64)
    ff = np.array([feature_id[f] for fs in parts for f in fs if f in feature_id], np.int64)
    n_s, n_d, y = len(doc), len(texts), y01.astype(float)
    weight, bias = np.zeros(len(feature_id)), -11.0
    total, bias_total = np.full(len(feature_id), 1e-8), 1e-8
    for _ in range(epochs):
        word_weight = np.bincount(fw, weight[ff], len(parts))
        z = bias + np.bincount(where, word_weight[token], n_s)
        p = 1 / (1 + np.exp(-np.clip(z, -40, 40)))
        miss = np.exp(-np.bincount(doc, np.logaddexp(0, z), n_d))
        pull = np.where(y > 0, -miss / np.maximum(1 - miss, 1e-9), 1.0)
        dz = pull[doc] * p / n_d
        g = np.bincount(ff, np.bincount(token, dz[where], len(parts))[fw], len(feature_id)) + decay * weight / n_d
        total += g * g
        weight -= rate * g / np.sqrt(total)
        gb = 0.1 * dz.sum()
        bias_total += gb * gb
        bias -= rate * gb / math.sqrt(bias_total)
    return SentenceModel(float(bias), {f: round(float(weight[i]), 4) for f, i in feature_id.items() if abs(weight[i]) >= drop_below})


def train(docs: DataFrame, labels: DataFrame, *, id_col="doc_id", text_col="text", label_col="toxic", holdout_mod: int = 5, holdout: int = 0, per_label: int = 800, **options) -> SentenceModel:
    """Fit on at most ``per_label`` labelled documents of each label: those first by digest of the id, held-out ids left out.

    Labels other than 0 and 1 are left out; an id with both counts as 1.
    """
    need(docs, id_col, text_col)
    need(labels, id_col, label_col)
    known = labels.select(col(id_col).alias("l_id"), col(label_col).cast("int").alias("y")).filter(F.col("y").isin(0, 1) & (bucket_of(F.col("l_id"), holdout_mod) != holdout)).groupBy("l_id").agg(F.max("y").alias("y"))
    chosen = None
    for y in (0, 1):
        part = known.filter(F.col("y") == y).withColumn("d", digest(F.col("l_id"))).orderBy("d").limit(per_label).drop("d")
        chosen = part if chosen is None else chosen.unionByName(part)
    rows = docs.select(col(id_col).alias("t_id"), col(text_col).cast("string").alias("t")).join(F.broadcast(chosen), F.col("t_id") == F.col("l_id")).filter("t IS NOT NULL").select("t_id", "t", "y").collect()  # 2 * per_label ids at most
    rows.sort(key=lambda r: (r.t_id, r.t))
    texts, given = [r.t for r in rows], [r.y for r in rows]
    rows.clear()
    model = fit(texts, given, **options)
    give_back()
    return model


def _scored(model: SentenceModel):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        weights = Weights(model.table)
        for batch in slices(batches, 1):
            scores, worst = [], []
            for text in batch.column(1).to_pylist():
                p = model.score(text, weights)
                scores.append(p)
                worst.append(model.worst(text, weights) if p >= 0.5 else (0, 0, 0.0))
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(scores, pa.float64()), pa.array([w[0] for w in worst], pa.int64()), pa.array([w[1] for w in worst], pa.int64()), pa.array([w[2] for w in worst], pa.float64())],
                ["x_id", "score", "worst_start", "worst_end", "worst_score"],
            )

    return run


def score(docs: DataFrame, model: SentenceModel, *, id_col="doc_id", text_col="text") -> DataFrame:
    """x_id, score, worst_start, worst_end, worst_score: one row per row of ``docs``, in the order of each partition.

    Null and empty texts score 0; worst_* are 0 for documents below one half. Offsets are code points, end exclusive.
    Repeated rows and rows with equal or null ids are scored each on its own; an empty table gives no rows; other
    columns may have any names. Texts of any length are scored whole.
    """
    need(docs, id_col, text_col)
    narrow = docs.select(col(id_col).alias("x_id"), col(text_col).cast("string").alias("x_text"))
    return narrow.mapInArrow(_scored(model), f"x_id {narrow.schema['x_id'].dataType.simpleString()}, score double, worst_start long, worst_end long, worst_score double")


def sentences(docs: DataFrame, model: SentenceModel, *, least: float = 0.5, id_col="doc_id", text_col="text") -> DataFrame:
    """x_id, start, end, score: every offending sentence."""
    need(docs, id_col, text_col)
    narrow = docs.select(col(id_col).alias("x_id"), col(text_col).cast("string").alias("x_text"))

    def run(batches):
        weights = Weights(model.table)
        for batch in slices(batches, 1):
            found = [(i, *s) for i, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) if t for s in model.offending(t, weights, least)]
            yield pa.RecordBatch.from_arrays([pa.array([f[0] for f in found], batch.schema.field(0).type), *(pa.array([f[k] for f in found], t) for k, t in ((1, pa.int64()), (2, pa.int64()), (3, pa.float64())))], ["x_id", "start", "end", "score"])

    return narrow.mapInArrow(run, f"x_id {narrow.schema['x_id'].dataType.simpleString()}, start long, end long, score double")


def keep_clean(docs: DataFrame, model: SentenceModel, *, text_col="text", threshold: float = 0.5) -> DataFrame:
    """The rows of ``docs`` scoring below the threshold, with all their columns, in one pass without a shuffle."""
    need(docs, text_col)
    at = docs.columns.index(text_col)

    def run(batches):
        weights = Weights(model.table)
        for batch in slices(batches, at):
            yield batch.filter(pa.array([model.score(t, weights) < threshold for t in batch.column(at).to_pylist()], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
