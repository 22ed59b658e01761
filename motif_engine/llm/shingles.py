"""Hashed word shingles of Arrow text columns, computed on the UTF-8 bytes without a Python object for each word.

Words are maximal runs of bytes other than ASCII white space, with A-Z lowered. A word's hash is a polynomial over its
bytes modulo 2**64, read off one running sum of the whole buffer; a shingle's hash combines those of its five words.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

WIDTH = 5
#: Bytes of text that are worked on at once.
CHUNK = 1 << 20

_U = np.uint64
_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit words (shift, multiply, shift, multiply, shift)."""
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


_BASE = 0x5851F42D4C957F2D
_VALUE = mix(np.arange(1, 257, dtype=_U))
_VALUE[ord("A") : ord("Z") + 1] = _VALUE[ord("a") : ord("z") + 1]
_ROLE = mix(np.arange(1001, 1001 + WIDTH, dtype=_U)) | _U(1)


def _powers(n: int, base: int) -> np.ndarray:
    out = np.ones(n, _U)
    if n > 1:
        out[1:] = _U(base)
        np.multiply.accumulate(out, out=out)
    return out


class _Powers:
    """Powers of the base and of its inverse, grown as needed."""

    def __init__(self) -> None:
        self.up = self.down = np.ones(0, _U)

    def upto(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            self.up, self.down = _powers(n, _BASE), _powers(n, pow(_BASE, -1, 1 << 64))
        return self.up[:n], self.down[:n]


_POWERS = _Powers()


def as_buffer(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a string array; null counts as empty."""
    texts = texts.cast(pa.large_string()).fill_null("") if texts.null_count else texts.cast(pa.large_string())
    _, off, data = texts.buffers()
    offsets = np.frombuffer(off, np.int64)[texts.offset : texts.offset + len(texts) + 1]
    return (np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)), offsets


def chunks(offsets: np.ndarray, most: int = CHUNK) -> Iterator[tuple[int, int]]:
    """Runs of texts of about ``most`` bytes; a longer text is a run of its own."""
    i, n = 0, len(offsets) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + most, "right")) - 1)
        yield i, j
        i = j


def word_hashes(data: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hash of each word, index of its text); bounds are the texts' ends within ``data``, from 0."""
    n = len(data)
    if not n:
        return np.zeros(0, _U), np.zeros(0, np.int64)
    word = ~_SPACE[data]
    fresh = np.zeros(n + 1, bool)
    fresh[bounds[:-1][bounds[:-1] < n]] = True
    start = word.copy()
    start[1:] &= ~word[:-1] | fresh[1:n]
    stop = word.copy()
    stop[:-1] &= ~word[1:] | fresh[1:n]
    first, last = np.flatnonzero(start), np.flatnonzero(stop) + 1
    up, down = _POWERS.upto(n)
    run = np.zeros(n + 1, _U)
    np.cumsum(_VALUE[data] * up, out=run[1:])
    return mix((run[last] - run[first]) * down[first] + (last - first).astype(_U)), np.searchsorted(bounds, first, "right") - 1


def shingle_sets(data: np.ndarray, bounds: np.ndarray, width: int = WIDTH) -> tuple[np.ndarray, np.ndarray]:
    """(hashes, ends): the sorted distinct shingles of each text one after another, and where each text's end.

    A text with fewer words than ``width`` has its whole sequence as one shingle; without words it has none.
    """
    words, owner = word_hashes(data, bounds)
    n_texts = len(bounds) - 1
    per_text = np.bincount(owner, minlength=n_texts)
    ends = np.cumsum(per_text)
    if len(words) >= width:
        k = len(words) - width + 1
        full = owner[:k] == owner[width - 1 :]
        at = np.flatnonzero(full)
        total = np.zeros(len(at), _U)
        for i in range(width):
            total += words[at + i] * _ROLE[i % len(_ROLE)]
        hashes, whose = mix(total), owner[at]
    else:
        hashes, whose = np.zeros(0, _U), np.zeros(0, np.int64)
    short = np.flatnonzero((per_text > 0) & (per_text < width))
    if len(short):
        extra = np.array([np.sum(words[ends[t] - per_text[t] : ends[t]] * _ROLE[: per_text[t]], dtype=_U) + _U(per_text[t]) for t in short], _U)
        hashes, whose = np.concatenate([hashes, mix(extra)]), np.concatenate([whose, short])
    order = np.lexsort((hashes, whose))
    hashes, whose = hashes[order], whose[order]
    keep = np.ones(len(hashes), bool)
    keep[1:] = (hashes[1:] != hashes[:-1]) | (whose[1:] != whose[:-1])
    return hashes[keep], np.cumsum(np.bincount(whose[keep], minlength=n_texts))


def sets_of(texts: pa.Array) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(index of the first text, hashes, ends) for runs of texts."""
    data, offsets = as_buffer(texts)
    for i, j in chunks(offsets):
        yield i, *shingle_sets(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
