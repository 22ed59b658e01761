"""Personal data: four patterns, and a skip-chain conditional random field that carries their labels further.

The field's nodes are the words that hold a digit or an at sign; every other word is outside by definition, so nothing
is lost by leaving it out. Neighbouring words share a chain potential; words of one document that are equal, or whose
digits are equal, share a skip potential, each with the next one of its kind. Words inside a base span are fixed to its
label. Loopy sum-product messages then give the others their marginals, and confident runs become added spans. The
weights come from the pseudo-likelihood of a bounded sample of documents, labelled by the patterns.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import col, need, sample_rows

KINDS = ("email", "ip", "card", "phone")
# The base patterns, as the contract states them.
EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
LOCAL = frozenset("abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789._%+-")
MARK = re.compile(r"[0-9@]")
SPACE = re.compile(r"[\x20\x09-\x0D]")
NOT_DIGIT = re.compile(r"[^0-9]")
EDGES = "()[]{}<>\"'.,;:!?|*$%&#"

Span = tuple[str, int, int]


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if i % 2 == 0 else (2 * d - 9 if d > 4 else 2 * d)
    return total % 10 == 0


def emails(text: str) -> list[tuple[int, int]]:
    """The matches of EMAIL, found from the at signs: a local part is the longest run before one, after the last match."""
    found, free, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > free and text[start - 1] in LOCAL:
            start -= 1
        m = DOMAIN.match(text, at + 1) if start < at else None
        if m:
            found.append((start, m.end()))
            free = m.end()
        else:
            free = at + 1
        at = text.find("@", free)
    return found


def base_spans(text: str | None) -> list[Span]:
    """Spans of the four patterns by start, then kind; null and empty texts have none."""
    if not text or not MARK.search(text):
        return []
    out: list[Span] = [("email", a, b) for a, b in emails(text)] if "@" in text else []
    for m in IP.finditer(text):
        if all(int(p) <= 255 if len(p) < 5 else not p.lstrip("0") or int(p[-9:]) <= 255 and not p[:-9].strip("0") for p in m.group().split(".")):
            out.append(("ip", m.start(), m.end()))
    for m in CARD.finditer(text):
        if m.end() - m.start() >= 14 and 14 <= len(d := NOT_DIGIT.sub("", m.group())) <= 19 and luhn(d):
            out.append(("card", m.start(), m.end()))
    if "+" in text:
        for m in PHONE.finditer(text):
            if 10 <= len(NOT_DIGIT.sub("", m.group())) <= 15:
                out.append(("phone", m.start(), m.end()))
    return sorted(out, key=lambda s: (s[1], KINDS.index(s[0])))


def nodes(text: str) -> list[tuple[int, int]]:
    """Places of the words that hold a digit or an at sign."""
    found, end, m = [], 0, MARK.search(text)
    while m:
        start = m.start()
        while start > end and not SPACE.match(text, start - 1):
            start -= 1
        stop = SPACE.search(text, m.end())
        end = stop.start() if stop else len(text)
        found.append((start, end))
        m = MARK.search(text, end)
    return found


def shape(word: str) -> list[float]:
    """Features of one word; nothing here looks at the base spans."""
    core = word.strip(EDGES)
    digits = NOT_DIGIT.sub("", core)
    n, dots = len(digits), core.count(".")
    name, at, host = core.partition("@")
    parts = core.split(".")
    quad = len(parts) == 4 and all(p.isdigit() and p.isascii() for p in parts)
    return [
        1.0, float(bool(at)), float(bool(at) and bool(name) and "." in host.strip(".") and "@" not in host), float(quad), float(quad and all(len(p) < 4 and int(p) < 256 for p in parts)),
        float(word.startswith("+")), float("(" in word and ")" in word), float(1 <= n <= 2), float(n == 3), float(4 <= n <= 6), float(n == 7), float(8 <= n <= 13), float(14 <= n <= 19),
        float(14 <= n <= 19 and luhn(digits)), float(n > 19), float(n == len(core)), float(any(c.isalpha() for c in core)), float("-" in core), float(dots > 0), float(len(core) > 30),
    ]


def alike(word: str) -> str:
    """Words with equal keys are linked: the digits if there are seven or more, else the word without its edges."""
    digits = NOT_DIGIT.sub("", word)
    return digits if len(digits) >= 7 and "@" not in word else word.strip(EDGES).lower()


@dataclass
class Graph:
    """The words of many documents: features, fixed labels (-1: free), chain and skip edges (pairs of word numbers)."""

    x: np.ndarray
    fixed: np.ndarray
    chain: np.ndarray
    skip: np.ndarray
    owner: list[int]
    place: list[tuple[int, int]]


def graph(texts: list[str | None], bases: list[list[Span]]) -> Graph:
    rows, fixed, chain, skip, owner, place = [], [], [], [], [], []
    for t, (text, base) in enumerate(zip(texts, bases, strict=True)):
        if not text:
            continue
        last, b = {}, 0
        for start, end in nodes(text):
            i = len(rows)
            word = text[start:end]
            rows.append(shape(word))
            while b < len(base) and base[b][2] <= start:
                b += 1
            over = [s for s in base[b : b + 8] if s[1] < end and start < s[2]]
            fixed.append(KINDS.index(over[0][0]) + 1 if over else -1)
            if owner and owner[-1] == t and start - place[-1][1] < 4 and text[place[-1][1] : start].isspace():
                chain.append((i - 1, i))
            key = alike(word)
            if len(key) > 3:
                if key in last:
                    skip.append((last[key], i))
                last[key] = i
            owner.append(t)
            place.append((start, end))
    pairs = lambda e: np.array(e, np.int64).reshape(-1, 2)
    return Graph(np.array(rows, float).reshape(-1, N_FEATURES), np.array(fixed, np.int64), pairs(chain), pairs(skip), owner, place)


N_FEATURES, N_LABELS = len(shape("1")), len(KINDS) + 1


@dataclass(frozen=True)
class Field:
    node: np.ndarray  # (features, labels)
    chain: np.ndarray  # (label, next label)
    skip: np.ndarray  # symmetric

    def marginals(self, g: Graph, rounds: int = 8) -> np.ndarray:
        """Loopy sum-product in the log domain, all edges at once, ``rounds`` rounds with half damping."""
        own = g.x @ self.node
        held = g.fixed >= 0
        own[held] = -50.0
        own[held, g.fixed[held]] = 50.0
        edges = np.concatenate([g.chain, g.skip])
        if len(edges):
            potential = np.concatenate([np.repeat(self.chain[None], len(g.chain), 0), np.repeat(self.skip[None], len(g.skip), 0)])
            source, target = np.concatenate([edges[:, 0], edges[:, 1]]), np.concatenate([edges[:, 1], edges[:, 0]])
            potential = np.concatenate([potential, potential.transpose(0, 2, 1)])
            back = np.concatenate([np.arange(len(edges)) + len(edges), np.arange(len(edges))])
            message = np.zeros((len(source), N_LABELS))
            for _ in range(rounds):
                belief = own + self._sum(message, target, len(own))
                out = _log_sum((belief[source] - message[back])[:, :, None] + potential)
                out -= out.max(axis=1, keepdims=True)
                message = 0.5 * message + 0.5 * out
            own = own + self._sum(message, target, len(own))
        own -= own.max(axis=1, keepdims=True)
        p = np.exp(own)
        return p / p.sum(axis=1, keepdims=True)

    @staticmethod
    def _sum(message: np.ndarray, target: np.ndarray, n: int) -> np.ndarray:
        return np.stack([np.bincount(target, message[:, k], n) for k in range(N_LABELS)], axis=1)


def _log_sum(x: np.ndarray) -> np.ndarray:
    top = x.max(axis=1, keepdims=True)
    return np.log(np.exp(x - top).sum(axis=1)) + top[:, 0, :]


def fit(texts: list[str], *, epochs: int = 300, rate: float = 0.5, decay: float = 1e-4) -> Field:
    """Pseudo-likelihood: each word's label given its neighbours' labels, as the base spans have them."""
    g = graph(texts, [base_spans(t) for t in texts])
    y = np.where(g.fixed >= 0, g.fixed, 0)
    n = max(len(y), 1)
    w, a, s = np.zeros((N_FEATURES, N_LABELS)), np.zeros((N_LABELS, N_LABELS)), np.zeros((N_LABELS, N_LABELS))
    w[0, 0] = 1.0
    total = [np.full_like(v, 1e-6) for v in (w, a, s)]
    one = np.eye(N_LABELS)
    (i, j), (k, m) = (g.chain.T if len(g.chain) else np.zeros((2, 0), np.int64)), (g.skip.T if len(g.skip) else np.zeros((2, 0), np.int64))
    for _ in range(epochs if len(y) else 0):
        z = g.x @ w
        np.add.at(z, j, a[y[i]])
        np.add.at(z, i, a[:, y[j]].T)
        np.add.at(z, m, s[y[k]])
        np.add.at(z, k, s[y[m]])
        z -= z.max(axis=1, keepdims=True)
        p = np.exp(z)
        p /= p.sum(axis=1, keepdims=True)
        d = (p - one[y]) / n
        grads = [g.x.T @ d, np.zeros_like(a), np.zeros_like(s)]
        np.add.at(grads[1], y[i], d[j])
        np.add.at(grads[1].T, y[j], d[i])
        np.add.at(grads[2], y[k], d[m])
        np.add.at(grads[2], y[m], d[k])
        grads[2] = grads[2] + grads[2].T
        for v, gr, t in zip((w, a, s), grads, total, strict=True):
            gr = gr + decay * v / N_LABELS
            t += gr * gr
            v -= rate * gr / np.sqrt(t)
    return Field(w, a, s)


def train(docs: DataFrame, *, id_col="doc_id", text_col="text", most: int = 4000, **options) -> Field:
    """Fit on a sample of about ``most`` documents (low digest of the id); those without a digit or at sign add nothing."""
    need(docs, id_col, text_col)
    some = sample_rows(docs, id_col, most).select(col(id_col).alias("i"), col(text_col).cast("string").alias("t")).filter(F.regexp_like("t", F.lit("[0-9@]")))
    return fit(sorted(r.t for r in some.collect()), **options)


def spans_of(texts: list[str | None], field: Field, least: float = 0.95) -> list[tuple[list[Span], list[Span]]]:
    """(base spans, added spans) of each text; an added span overlaps no base span."""
    bases = [base_spans(t) for t in texts]
    g = graph(texts, bases)
    added: list[list[Span]] = [[] for _ in texts]
    if len(g.owner) and (g.fixed < 0).any():
        p = field.marginals(g)
        label, sure = p.argmax(axis=1), p.max(axis=1)
        for i in np.flatnonzero((g.fixed < 0) & (label > 0) & (sure >= least)):
            t, (start, end) = g.owner[i], g.place[i]
            word = texts[t][start:end]
            start += len(word) - len(word.lstrip(EDGES))
            end = start + len(word.strip(EDGES))
            kind = KINDS[label[i] - 1]
            before = added[t][-1] if added[t] else None
            if before and before[0] == kind and texts[t][before[2] : start].strip(" ()") == "" and kind in ("card", "phone"):
                added[t][-1] = (kind, before[1], end)
            elif end > start:
                added[t].append((kind, start, end))
    return list(zip(bases, added, strict=True))


def line(spans: list[Span]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in sorted(spans, key=lambda s: (s[1], KINDS.index(s[0]), s[2])))


#: Texts that share one graph.
AT_ONCE = 512


def scan(docs: DataFrame, field: Field, *, id_col="doc_id", text_col="text", least: float = 0.95) -> DataFrame:
    """doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans, n_added: one row per row of ``docs``.

    Counts and digest are of the base spans, ``spans`` holds the added ones too. Null and empty texts have none.
    """
    need(docs, id_col, text_col)
    narrow = docs.select(col(id_col).alias("doc_id"), col(text_col).cast("string").alias("x_text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(0, batch.num_rows, AT_ONCE):
                part = batch.slice(i, AT_ONCE)
                found = spans_of(part.column(1).to_pylist(), field, least)
                counts = [pa.array([sum(s[0] == k for s in base) for base, _ in found], pa.int64()) for k in KINDS]
                marks = [hashlib.sha256(line(base).encode()).hexdigest() for base, _ in found]
                yield pa.RecordBatch.from_arrays([part.column(0), *counts, pa.array(marks, pa.string()), pa.array([line(b + a) for b, a in found], pa.string()), pa.array([len(a) for _, a in found], pa.int64())], ["doc_id", *(f"n_{k}" for k in KINDS), "base_sha256", "spans", "n_added"])

    return narrow.mapInArrow(run, f"doc_id {narrow.schema['doc_id'].dataType.simpleString()}, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_added long")


def redact(docs: DataFrame, field: Field, *, text_col="text", least: float = 0.95) -> DataFrame:
    """``docs`` with each span replaced by its kind in brackets; overlapping spans become one, named after the first."""
    need(docs, text_col)
    at = docs.columns.index(text_col)

    def mask(text: str | None, spans: list[Span]) -> str | None:
        if not spans:
            return text
        out, end = [], 0
        for kind, a, b in sorted(spans, key=lambda s: (s[1], KINDS.index(s[0]))):
            if a >= end:
                out += [text[end:a], f"[{kind.upper()}]"]
            end = max(end, b)
        return "".join([*out, text[end:]])

    def run(batches):
        for batch in batches:
            for i in range(0, batch.num_rows, AT_ONCE):
                part = batch.slice(i, AT_ONCE)
                texts = part.column(at).to_pylist()
                clean = [mask(t, base + more) for t, (base, more) in zip(texts, spans_of(texts, field, least), strict=True)]
                yield part.set_column(at, part.schema.field(at), pa.array(clean, part.schema.field(at).type))

    return docs.mapInArrow(run, docs.schema)
