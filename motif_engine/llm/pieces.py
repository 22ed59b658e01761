"""SentencePiece encoding and decoding with shared prefixes.

The text is normalised as the model asks (spaces become the mark, one mark in front) and cut into marked words: a run
of marks and the characters up to the next mark. No piece of the vocabulary spans such a cut, so words are encoded on
their own, each distinct word of a batch once. The distinct words are sorted, which is a walk through their trie
depth-first: of the word before, the forward states of the common prefix stay, and only the rest is worked out. Beside
its state a prefix has its end: its longest last part with which a piece begins. The pieces that end there hang on it,
and the next character leads to the next end, so no part of the word is looked up that is not a piece.

A model's file says which of two kinds it is, and each kind has its own forward state.

* A model of scores (unigram): the state of a prefix is the largest sum of scores over all ways to cut it into pieces,
  with the last piece of the best way. Ties go to the longest last piece. A character without a piece costs PENALTY
  more than the worst piece.
* A model of merges: the path of largest sum is not its encoding, but that obeys a recurrence of the same form. Each
  prefix has one encoding, its last piece t ends there, and what stands before t is the encoding of the shorter prefix;
  t fits if merging the last piece of that encoding and t leaves the two apart. The state is that last piece.

The path is read back from the end. Characters that the model does not know become byte pieces.
"""

from __future__ import annotations

import re
import struct
from array import array
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field
from itertools import chain, islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import col, give_back, need, slices

MARK = "▁"
#: Pair checks, encoded words and steps between ends that a worker remembers.
MOST_PAIRS, MOST_WORDS, MOST_STEPS = 100_000, 300_000, 400_000
#: What a character without a piece costs more than the worst piece.
PENALTY = 10.0
# Model kinds and piece kinds as the public file format numbers them.
UNIGRAM, MERGES = 1, 2
NORMAL, UNKNOWN, CONTROL, USER, UNUSED, BYTE = 1, 2, 3, 4, 5, 6


def fields(raw: bytes) -> Iterator[tuple[int, int | bytes]]:
    """(number, value) of the fields of one message of the model file: numbers, or the bytes of anything longer."""
    at = 0

    def number() -> int:
        nonlocal at
        value = shift = 0
        while True:
            byte = raw[at]
            at += 1
            value |= (byte & 127) << shift
            shift += 7
            if byte < 128:
                return value

    while at < len(raw):
        tag = number()
        if tag & 7 == 0:
            yield tag >> 3, number()
            continue
        size = {1: 8, 5: 4}.get(tag & 7) or number()
        yield tag >> 3, raw[at : at + size]
        at += size


@dataclass
class PieceModel:
    pieces: list[str]
    scores: list[float]
    ids: dict[str, int]  # ordinary pieces only
    byte_ids: list[int]
    kind: int = MERGES
    rank: list[int] = field(default_factory=list)  # place by falling score
    usable: dict[str, int] = field(default_factory=dict)  # pieces that merging can make
    begins: set[str] = field(default_factory=set)  # what a usable piece begins with
    ends: dict[str, tuple[list, dict, str]] = field(default_factory=dict)  # the pieces ending there, the next ends by character
    n_steps: int = 0
    split: dict[int, tuple[int, int] | None] = field(default_factory=dict)
    fits: dict[int, dict[int, bool]] = field(default_factory=dict)  # by right and left piece
    n_pairs: int = 0
    byte_of: dict[int, int] = field(default_factory=dict)
    floor: float | None = None  # the score of a character without a piece

    @staticmethod
    def load(path: str) -> PieceModel:
        """Read a model file with byte fallback, no text normalisation, a leading mark and no symbols of the user's."""
        with open(path, "rb") as f:
            raw = f.read()
        entries, trainer = [], {}
        for k, v in fields(raw):
            if k == 1:
                entries.append(dict(fields(v)))
            elif k == 2:
                trainer = {n: x for n, x in fields(v) if isinstance(x, int)}
        pieces = [e.get(1, b"").decode() for e in entries]
        scores = [struct.unpack("<f", e[2])[0] if 2 in e else 0.0 for e in entries]
        kinds = [e.get(3, NORMAL) for e in entries]
        kind = trainer.get(3, UNIGRAM)
        if kind not in (UNIGRAM, MERGES) or USER in kinds:
            raise ValueError("a model of scores or of merges without symbols of the user's is needed")
        ids = {p: i for i, (p, k) in enumerate(zip(pieces, kinds, strict=True)) if k == NORMAL}
        return PieceModel.of(pieces, scores, ids, [pieces.index(f"<0x{b:02X}>") if f"<0x{b:02X}>" in pieces else -1 for b in range(256)], kind)

    @staticmethod
    def of(pieces: list[str], scores: list[float], ids: dict[str, int], byte_ids: list[int], kind: int) -> PieceModel:
        if min(byte_ids) < 0 or any(MARK in p.lstrip(MARK) for p in ids):
            raise ValueError("a model with byte fallback and marks in front of pieces only is needed")
        order = sorted(range(len(pieces)), key=lambda i: (-scores[i], i))
        rank = [0] * len(pieces)
        for r, i in enumerate(order):
            rank[i] = r
        model = PieceModel(pieces, scores, ids, byte_ids, kind, rank)
        model.usable = dict(ids) if kind == UNIGRAM else {p: i for p, i in ids.items() if model.reachable(i)}
        model.split.clear()
        return model

    def __getstate__(self) -> dict:
        """What is worked out on the way is left behind: each worker makes its own."""
        return self.__dict__ | {"begins": set(), "ends": {}, "n_steps": 0, "fits": {}, "n_pairs": 0}

    def end_of(self, text: str) -> tuple[list, dict, str]:
        """([(length, piece, known pairs)] of the pieces that ``text`` ends with, longest first; ends by next character; the end)."""
        if not self.begins:
            self.begins = {p[:n] for p in self.usable for n in range(len(p) + 1)} | {""}
        while text not in self.begins:
            text = text[1:]
        end = self.ends.get(text)
        if end is None:
            ids = self.usable
            found = [(len(text) - i, ids[text[i:]]) for i in range(len(text)) if text[i:] in ids]
            end = self.ends[text] = [(n, k, self.fits.setdefault(k, {})) for n, k in found], {}, text
        return end

    def step(self, end: tuple[list, dict, str], character: str) -> tuple[list, dict, str]:
        if self.n_steps > MOST_STEPS:
            for old in self.ends.values():
                old[1].clear()
            self.ends.clear()
            self.n_steps = 0
        self.n_steps += 1
        found = end[1][character] = self.end_of(end[2] + character)
        return found

    def merged(self, text: str) -> list[str]:
        """Plain merging by score, leftmost first: for single pieces and pairs of pieces only."""
        parts = list(text)
        while len(fewer := self.merged_once(parts)) < len(parts):
            parts = fewer
        return parts

    def merged_once(self, parts: list[str]) -> list[str]:
        best, at = len(self.pieces), -1
        for i in range(len(parts) - 1):
            k = self.ids.get(parts[i] + parts[i + 1])
            if k is not None and self.rank[k] < best:
                best, at = self.rank[k], i
        return parts if at < 0 else [*parts[:at], parts[at] + parts[at + 1], *parts[at + 2 :]]

    def halves(self, k: int) -> tuple[int, int] | None:
        """The two pieces whose merge makes piece k last; None for a single character or a piece that merging never makes."""
        if k not in self.split:
            piece, found = self.pieces[k], None
            if len(piece) > 1:
                parts = list(piece)
                while len(parts) > 2:
                    before = len(parts)
                    parts = self.merged_once(parts)
                    if len(parts) == before:
                        break
                if len(parts) == 2 and all(x in self.ids for x in parts):
                    found = self.ids[parts[0]], self.ids[parts[1]]
            self.split[k] = found
        return self.split[k]

    def reachable(self, k: int) -> bool:
        return len(self.pieces[k]) == 1 or self.halves(k) is not None

    def apart(self, a: int, b: int) -> bool:
        """Whether merging leaves pieces a and b as they are when they stand together.

        Goes back in time: of the two pieces at the border the one merged later (the right one of equals) is taken
        apart, and before that a merge across the border must not have come first.
        """
        pairs = self.fits.setdefault(b, {})
        known = pairs.get(a)
        if known is None:
            if self.n_pairs > MOST_PAIRS:
                for old in self.fits.values():
                    old.clear()
                self.n_pairs = 0
            self.n_pairs += 1
            known = pairs[a] = self._apart(a, b)
        return known

    def _apart(self, a: int, b: int) -> bool:
        pieces, ids, rank = self.pieces, self.ids, self.rank
        limit = len(pieces)
        while True:
            k = ids.get(pieces[a] + pieces[b])
            if k is not None and rank[k] < limit:
                return False
            left, right = self.halves(a), self.halves(b)
            if left is None and right is None:
                return True
            if right is None or (left is not None and rank[a] > rank[b]):
                limit, a = rank[a], left[1]
            else:
                limit, b = rank[b] + 1, right[0]

    def encode_words(self, words: Iterable[str]) -> dict[str, list[int]]:
        """Encodings of distinct words, by one walk over their sorted order."""
        return dict(self.walk(sorted(words)))

    def walk(self, words: Iterable[str]) -> Iterator[tuple[str, list[int]]]:
        """(word, encoding) of words in sorted order."""
        before, last_id, last_len, total = "", [-1], [0], [0.0]  # the state after each prefix; -2 stands for a character without a piece
        ends = [self.end_of("")]
        extend = self._extend_scores if self.kind == UNIGRAM else self._extend_merges
        for word in words:
            same, most = 0, min(len(before), len(word))
            while same < most and before[same] == word[same]:
                same += 1
            del last_id[same + 1 :], last_len[same + 1 :], total[same + 1 :], ends[same + 1 :]
            extend(word[same:], ends, last_id, last_len, total)
            before = word
            path, end = [], len(word)
            while end:
                if last_id[end] >= 0:
                    path.append(last_id[end])
                else:
                    path.extend(self.byte_ids[b] for b in reversed(word[end - 1].encode("utf-8", "surrogatepass")))
                end -= last_len[end]
            path.reverse()
            yield word, path

    def _extend_merges(self, rest: str, ends: list[tuple], last_id: list[int], last_len: list[int], total: list[float]) -> None:
        """The states of the prefixes up to each character of ``rest``, for a model of merges."""
        end = ends[-1]
        for character in rest:
            end = end[1].get(character) or self.step(end, character)
            found, size = -2, 1
            for n, piece, known in end[0]:
                previous = last_id[-n]
                if previous >= 0:
                    fits = known.get(previous)
                    if not (self.apart(previous, piece) if fits is None else fits):
                        continue
                found, size = piece, n
                break
            ends.append(end)
            last_id.append(found)
            last_len.append(size)

    def _extend_scores(self, rest: str, ends: list[tuple], last_id: list[int], last_len: list[int], total: list[float]) -> None:
        """The states of the prefixes up to each character of ``rest``, for a model of scores: the largest sum wins."""
        ids, scores = self.usable, self.scores
        unknown = min((scores[i] for i in ids.values()), default=0.0) - PENALTY if self.floor is None else self.floor
        self.floor = unknown
        end = ends[-1]
        for character in rest:
            end = end[1].get(character) or self.step(end, character)
            found, size, best = -2, 1, None
            for n, piece, _ in end[0]:  # longest first, so that it wins ties
                sum_ = total[-n] + scores[piece]
                if best is None or sum_ > best:
                    found, size, best = piece, n, sum_
            if character not in ids and (best is None or total[-1] + unknown > best):
                found, size, best = -2, 1, total[-1] + unknown
            ends.append(end)
            last_id.append(found)
            last_len.append(size)
            total.append(best)

    def surface(self, ids: list[int]) -> str:
        """What a list of ids stands for, marks as spaces; invalid byte runs become replacement characters."""
        if not self.byte_of:
            self.byte_of.update({i: b for b, i in enumerate(self.byte_ids)})
        out, run = [], bytearray()
        for i in ids:
            byte = self.byte_of.get(i)
            if byte is not None:
                run.append(byte)
                continue
            if run:
                out.append(run.decode("utf-8", "replace"))
                run = bytearray()
            if self.pieces[i] in self.ids:
                out.append(self.pieces[i])
        if run:
            out.append(run.decode("utf-8", "replace"))
        return "".join(out).replace(MARK, " ")

    def shown(self) -> list[str]:
        """What each id stands for, marks as spaces; byte pieces as they are spelled."""
        return [p.replace(MARK, " ") for p in self.pieces]

    def decode(self, ids: list[int]) -> str:
        """The text of a list of ids; the leading mark is dropped."""
        return self.surface(ids).removeprefix(" ")


#: A word with the spaces before it, which stand for marks; a line break is a word of its own, as no piece holds one.
WORDS = re.compile("\n| *[^ \n]+| +")


def spaced_words(text: str) -> list[str]:
    """The words of a text; a mark in it is taken as a space. Kept with spaces, most texts stay at a byte a character."""
    return WORDS.findall(" " + text.replace(MARK, " ")) if text else []


class Numbers(dict):
    """Words numbered as they are first asked for."""

    def __missing__(self, word: str) -> int:
        n = self[word] = len(self)
        return n


class Encoder:
    """Encodes batches of texts. Words are remembered with the place of their ids in one flat array.

    Beyond MOST_WORDS the less used half is forgotten, and the counts of use are halved.
    """

    def __init__(self, model: PieceModel) -> None:
        self.model, self.shown = model, model.shown()
        self.known = Numbers()
        self.flat, self.starts, self.sizes = np.zeros(0, np.int32), np.zeros(0, np.int64), np.zeros(0, np.int64)
        self.safe, self.uses = np.zeros(0, bool), np.zeros(0, np.int64)

    def forget(self) -> None:
        keep = np.sort(np.argsort(-self.uses, kind="stable")[: MOST_WORDS // 2])
        stays = np.zeros(len(self.uses), bool)
        stays[keep] = True
        self.known = Numbers((w, i) for i, w in enumerate(w for w, stay in zip(self.known, stays.tolist(), strict=True) if stay))
        self.flat, self.sizes = self.ids_of(keep)
        self.starts = np.cumsum(self.sizes) - self.sizes
        self.safe, self.uses = self.safe[keep], self.uses[keep] // 2

    def ids_of(self, which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ids of the words numbered ``which`` one after another, and the number of ids of each."""
        sizes = self.sizes[which]
        starts = np.cumsum(sizes) - sizes
        return self.flat[np.arange(int(sizes.sum())) + np.repeat(self.starts[which] - starts, sizes)], sizes

    def learn(self, words: list[str]) -> None:
        """Encode words that follow the known ones in number."""
        marked = [w.replace(" ", MARK) for w in words]
        order = sorted(range(len(words)), key=marked.__getitem__)
        flat, sizes, safe, shown = array("i"), array("q"), bytearray(), self.shown
        for i, (_, ids) in zip(order, self.model.walk(map(marked.__getitem__, order)), strict=True):
            flat.extend(ids)
            sizes.append(len(ids))
            safe.append("".join([shown[k] for k in ids]) == words[i] or self.model.surface(ids) == words[i])
        place = np.argsort(np.array(order, np.int64))
        n = np.array(sizes, np.int64)
        self.starts = np.concatenate([self.starts, (len(self.flat) + np.cumsum(n) - n)[place]])
        self.sizes = np.concatenate([self.sizes, n[place]])
        self.safe = np.concatenate([self.safe, np.frombuffer(bytes(safe), bool)[place]])
        self.flat, self.uses = np.concatenate([self.flat, np.array(flat, np.int32)]), np.concatenate([self.uses, np.zeros(len(n), np.int64)])

    def arrays(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(ids of all texts one after another, number of ids of each text, whether decoding gives each text back)."""
        if len(self.known) > MOST_WORDS:
            self.forget()
        cut = [spaced_words(t) if t else [] for t in texts]
        per = np.fromiter(map(len, cut), np.int64, len(cut))
        before = len(self.known)
        which = np.fromiter(map(self.known.__getitem__, chain.from_iterable(cut)), np.int64, int(per.sum()))
        fresh = list(islice(reversed(self.known), len(self.known) - before))
        fresh.reverse()
        self.learn(fresh)
        self.uses += np.bincount(which, minlength=len(self.uses))
        ids, sizes = self.ids_of(which)
        of = np.repeat(np.arange(len(cut)), per)
        good = np.bincount(of, ~self.safe[which], len(cut)) == 0
        good &= np.fromiter((MARK not in t if t else True for t in texts), bool, len(texts))
        return ids, np.bincount(of, sizes, len(cut)).astype(np.int64), good

    def __call__(self, texts: list[str | None]) -> list[list[int]]:
        ids, n, _ = self.arrays(texts)
        return [x.tolist() for x in np.split(ids, np.cumsum(n)[:-1])] if texts else []


def default_model() -> str:
    from motif_engine import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def encode(docs: DataFrame, model: PieceModel, *, id_col="doc_id", text_col="text") -> DataFrame:
    """x_id, n_tokens, token_ids, round_trip: one row per row of ``docs``, repeated rows and null ids too.

    Null and empty texts have no tokens; texts of any length are encoded whole; an empty table gives no rows; other
    columns may have any names. ``round_trip`` says whether decoding the ids gives the text back; only a text that holds
    the mark itself does not (the mark is decoded as a space). Each distinct word is decoded once for that: ids of
    words stand one after another, and so do their surfaces.
    """
    need(docs, id_col, text_col)
    narrow = docs.select(col(id_col).alias("x_id"), col(text_col).cast("string").alias("x_text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = Encoder(model)
        for part in slices(batches, 1):
            ids, n, same = encoder.arrays(part.column(1).to_pylist())
            lists = pa.ListArray.from_arrays(np.concatenate([[0], np.cumsum(n)]).astype(np.int32), pa.array(ids))
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(n), lists, pa.array(same)], ["x_id", "n_tokens", "token_ids", "round_trip"])

    return narrow.mapInArrow(run, f"x_id {narrow.schema['x_id'].dataType.simpleString()}, n_tokens long, token_ids array<int>, round_trip boolean")


def decode(encoded: DataFrame, model: PieceModel, *, id_col="x_id", ids_col="token_ids") -> DataFrame:
    """x_id, text: the texts of lists of ids, one row per row; a null list gives a null text, an empty one an empty text."""
    need(encoded, id_col, ids_col)
    narrow = encoded.select(col(id_col).alias("x_id"), col(ids_col).alias("x_ids"))

    def run(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([None if x is None else model.decode(x) for x in batch.column(1).to_pylist()], pa.string())], ["x_id", "text"])
        give_back()

    return narrow.mapInArrow(run, f"x_id {narrow.schema['x_id'].dataType.simpleString()}, text string")
