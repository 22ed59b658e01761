"""Searches of which every worker holds the whole graph: 64 sources at a time, a bit each, and nothing is shuffled.

A step looks up, for the neighbours of the nodes just met, what their own neighbours hold, so the adjacency has to be symmetric.
"""

from __future__ import annotations

from collections.abc import Callable, Generator, Iterator
from itertools import count
from typing import NamedTuple

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Neighbours that are looked up at once.
LOOKUPS = 1 << 20
#: Sets of bits that are spread to single ones at once.
SETS = 1 << 13
ONE = np.uint64(1) << np.arange(64, dtype=np.uint64)
NONE = np.uint64(0)
Steps = Generator[tuple[int, np.ndarray, np.ndarray], np.ndarray | None, None]


class Lists(NamedTuple):
    """The i-th node's neighbours are the places near[begin[i]:begin[i + 1]]."""

    begin: np.ndarray
    near: np.ndarray

    def sizes(self, at: np.ndarray) -> np.ndarray:
        return self.begin[at + 1] - self.begin[at]

    def of(self, at: np.ndarray) -> np.ndarray:
        sizes = self.sizes(at)
        return self.near[np.arange(sizes.sum()) + np.repeat(self.begin[at] - np.cumsum(sizes) + sizes, sizes)]

    def gather(self, held: np.ndarray, at: np.ndarray) -> np.ndarray:
        """For each of ``at`` the bits that any of its neighbours holds."""
        out, sizes = np.zeros(len(at), np.uint64), self.sizes(at)
        some = np.flatnonzero(sizes)
        ends = np.cumsum(sizes[some])
        for i in np.split(some, np.unique(np.searchsorted(ends, np.arange(LOOKUPS, ends[-1], LOOKUPS)))) if len(some) else ():
            if len(i):
                out[i] = np.bitwise_or.reduceat(held[self.of(at[i])], np.cumsum(sizes[i]) - sizes[i])
        return out


class Graph(NamedTuple):
    """ids, rising, with their lists; ``groups``: the groups of each id and the ids of each group."""

    ids: np.ndarray
    lists: Lists
    groups: tuple[Lists, Lists] | None = None

    def places(self, nodes: np.ndarray) -> np.ndarray:
        """-1 for a node that is not there."""
        if not len(self.ids):
            return np.full(len(nodes), -1)
        at = np.minimum(np.searchsorted(self.ids, nodes), len(self.ids) - 1)
        return np.where(self.ids[at] == nodes, at, -1)


def _listed(df: DataFrame, key: str, value: str) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
    """The keys, rising, the sizes of their lists, and the lists' values in parts."""
    rows = df.select(F.col(key).cast("long").alias("k"), F.col(value).cast("long").alias("v")).dropna()
    t = rows.groupBy("k").agg(F.collect_list("v").alias("v")).orderBy("k").toArrow()
    keys, lists = t.column("k").to_numpy(), t.column("v").chunks
    return keys, np.concatenate([x.value_lengths().to_numpy() for x in lists] or [np.zeros(0, np.int64)]), [x.flatten().to_numpy() for x in lists]


def _placed(ids: np.ndarray, listed: tuple[np.ndarray, np.ndarray, list[np.ndarray]], names: np.ndarray) -> Lists:
    """The lists of ids, their values as places in names."""
    keys, sizes, values = listed
    begin = np.zeros(len(ids) + 1, np.int64)
    begin[np.searchsorted(ids, keys) + 1] = sizes
    return Lists(np.cumsum(begin), np.concatenate([np.searchsorted(names, x).astype(np.int32) for x in values] or [np.zeros(0, np.int32)]))


def graph(w: DataFrame, groups: DataFrame | None = None) -> Broadcast:
    """w(u, v), symmetric, for every worker. The nodes of a group of groups(node, comp) are as joined by all their pairs."""
    joined = _listed(w, "u", "v")
    ids, both = joined[0], None
    if groups is not None:
        mine, members = _listed(groups, "node", "comp"), _listed(groups, "comp", "node")
        ids = np.union1d(ids, mine[0])
        both = (_placed(ids, mine, members[0]), _placed(members[0], members, ids))
    return w.sparkSession.sparkContext.broadcast(Graph(ids, _placed(ids, joined, ids), both))


def over(held: Broadcast, asked: DataFrame, search: Callable[[Graph, np.ndarray], tuple[np.ndarray, ...]], schema: str) -> DataFrame:
    """What search(graph, rows of asked) returns for each 64 of the rows of numbers, near ones together."""
    names = [x.split()[0] for x in schema.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = np.stack([c.to_numpy() for c in batch.columns], axis=1)
            for i in range(0, len(rows), 64):
                for found in search(held.value, rows[i : i + 64]):
                    yield pa.RecordBatch.from_arrays([pa.array(x) for x in found], names)

    parts = 2 * asked.sparkSession.sparkContext.defaultParallelism
    near = asked.select(*[F.col(c).cast("long") for c in asked.columns]).dropna().distinct()
    return near.repartitionByRange(parts, *near.columns).sortWithinPartitions(*near.columns).mapInArrow(run, schema)


def steps(graph: Graph, sources: np.ndarray, max_depth: int | None = None) -> Steps:
    """(depth, at, bits) for each depth from 1 at which a node is met: the places that up to 64 sources meet first there, and which do.

    Sent back, bits narrow these nodes to those of the same order that are searched from.
    """
    lists, n, places = graph.lists, len(graph.ids), graph.places(sources)
    now, seen = np.zeros(n, np.uint64), np.zeros(n, np.uint64)
    np.bitwise_or.at(now, places[places >= 0], ONE[: len(places)][places >= 0])
    at = np.unique(places[places >= 0])
    seen[at] = now[at]
    shared = None if graph.groups is None else np.zeros(len(graph.groups[1].begin) - 1, np.uint64)
    for depth in count(1) if max_depth is None else range(1, max_depth + 1):
        open_ = np.bitwise_or.reduce(now[at], initial=NONE)
        next_ = np.unique(lists.of(at))
        if shared is not None:
            groups, members = graph.groups
            met = np.unique(groups.of(at))
            shared[met] = members.gather(now, met)
            next_ = np.union1d(next_, members.of(met))
        next_ = next_[(~seen[next_] & open_) != 0]
        bits = lists.gather(now, next_)
        if shared is not None:
            bits |= groups.gather(shared, next_)
            shared[met] = 0
        bits &= ~seen[next_]
        now[at] = 0
        at, bits = next_[bits != 0], bits[bits != 0]
        if not len(at):
            return
        seen[at] |= bits
        going = yield depth, at, bits
        if going is not None:
            at, bits = at[going != 0], going[going != 0]
        now[at] = bits


def spread(bits: np.ndarray, n: int) -> np.ndarray:
    """A row of n truth values for each set of bits."""
    return np.unpackbits(bits.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")[:, :n].astype(bool)


def counted(bits: np.ndarray, n: int) -> np.ndarray:
    """How many of the sets have each of the first n bits."""
    return sum((spread(bits[i : i + SETS], n).sum(axis=0) for i in range(0, len(bits), SETS)), np.zeros(n, np.int64))


def levels(max_depth: int | None) -> Callable:
    """src, node, dist of all nodes met."""

    def search(graph: Graph, rows: np.ndarray) -> Iterator[tuple[np.ndarray, ...]]:
        src = rows[:, 0]
        for depth, at, bits in steps(graph, src, max_depth):
            for i in range(0, len(at), SETS):
                node, who = np.nonzero(spread(bits[i : i + SETS], len(src)))
                yield src[who], graph.ids[at[i + node]], np.full(len(who), depth, np.int32)

    return search


def sizes(max_depth: int | None) -> Callable:
    """src, dist, n: how many nodes are met."""

    def search(graph: Graph, rows: np.ndarray) -> Iterator[tuple[np.ndarray, ...]]:
        src = rows[:, 0]
        for depth, _, bits in steps(graph, src, max_depth):
            n = counted(bits, len(src))
            yield src[n > 0], np.full((n > 0).sum(), depth, np.int32), n[n > 0].astype(np.int64)

    return search


def farthest(max_depth: int | None) -> Callable:
    """src, ecc: the last depth at which a node is met."""

    def search(graph: Graph, rows: np.ndarray) -> Iterator[tuple[np.ndarray, ...]]:
        src, last = rows[:, 0], np.zeros(len(rows), np.int32)
        for depth, _, bits in steps(graph, src, max_depth):
            last[(np.bitwise_or.reduce(bits) & ONE[: len(src)]) != 0] = depth
        yield src[last > 0], last[last > 0]

    return search


def expanded(graph: Graph, rows: np.ndarray) -> Iterator[tuple[np.ndarray, ...]]:
    """s, t, expanded: the nodes from which a step is taken until t is met or no node is left."""
    s, t = rows[:, 0], rows[:, 1]
    spent, one, to = np.ones(len(s), np.int64), ONE[: len(s)], graph.places(t)
    walk = steps(graph, s)
    step = next(walk, None)
    going = np.bitwise_or.reduce(one)
    while step is not None and going:
        _, at, bits = step
        bits = bits & going
        i = np.minimum(np.searchsorted(at, to), len(at) - 1)
        there = (at[i] == to) & (bits[i] & one != 0)
        going &= ~np.bitwise_or.reduce(one[there], initial=NONE)
        bits &= going
        spent += counted(bits, len(s))
        try:
            step = walk.send(bits)
        except StopIteration:
            step = None
    yield s, t, spent


def guided(held: Broadcast, asked: DataFrame, plain: DataFrame, diameter: int) -> DataFrame:
    """s, t, expanded as in ``expanded``, each search guided by plain(t, node, dist) as in distance.single_pair."""

    def run(key: tuple, pairs: pd.DataFrame, far: pd.DataFrame) -> pd.DataFrame:
        graph: Graph = held.value
        dist, to = np.full(len(graph.ids), -1, np.int64), graph.places(np.array([key[0]]))[0]
        nodes, steps_ = far["node"].to_numpy(np.int64), far["dist"].to_numpy(np.int64)
        at = graph.places(nodes)
        dist[at[at >= 0]] = steps_[at >= 0]
        from_ = dict(zip(nodes.tolist(), steps_.tolist(), strict=True))
        least = -(-dist // diameter)
        out = [_one(graph, s, int(p), int(to), dist, least, from_.get(s)) for s, p in zip(pairs["s"].tolist(), graph.places(pairs["s"].to_numpy(np.int64)), strict=True)]
        return pd.DataFrame({"s": pairs["s"], "t": pairs["t"], "expanded": out})

    far = plain.select(*[F.col(c).cast("long") for c in ("t", "node", "dist")]).dropna()
    return asked.groupBy("t").cogroup(far.groupBy("t")).applyInPandas(run, "s long, t long, expanded long")


def _one(graph: Graph, s: int, place: int, to: int, dist: np.ndarray, least: np.ndarray, limit: int | None) -> int:
    """The nodes from which the guided search of one pair takes a step."""
    if place < 0:
        return 1
    if limit is not None:
        at = np.array([place])
        for left in range(limit - 1, -1, -1):
            at = np.unique(graph.lists.of(at))
            at = at[dist[at] == left]
        if to not in at:
            limit = None
    walk = steps(graph, np.array([s]))
    step, spent = next(walk, None), 1
    while step is not None:
        depth, at, bits = step
        if limit is not None:
            bits = np.where((dist[at] >= 0) & (least[at] + depth <= limit), bits, NONE)
        if bits[at == to].any():
            break
        spent += int((bits != 0).sum())
        try:
            step = walk.send(bits)
        except StopIteration:
            step = None
    return spent
