"""Motifs searched around blocks of nodes: no table of partial instances is shuffled or stored.

Nodes of near ids form a block. The neighbour lists of all nodes that an instance around the block can hold are gathered
once a block, and one task searches them as sets of bits (as sets of numbers where the gathered part is large).
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.catalog import Motif
from ..plans.lineage import stored
from ..sources.io import both_ways

#: Gathered nodes up to which a set of them is held as bits.
WIDE = 32768
#: Rows that are passed on at once.
ROWS = 65536
PAIRS = "u long, v long"
Block = tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]


def gathered(adj: DataFrame, radius: int, bits: int) -> DataFrame:
    """block, u, near: for each block of 2^bits ids the neighbour lists of all nodes within ``radius`` steps, by block."""
    lists = stored(adj.groupBy(F.col("u").cast("long").alias("u")).agg(F.collect_list(F.col("v").cast("long")).alias("near")))
    around = lists.select(F.shiftright("u", bits).alias("block"), "u")
    for _ in range(radius):
        around = around.join(lists, "u").select("block", F.explode("near").alias("u")).unionByName(around).distinct()
    parts = 4 * int(adj.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return around.join(lists, "u").select("block", "u", "near").repartition(parts, "block").sortWithinPartitions("block")


def _blocks(batches: Iterator[pa.RecordBatch], bits: int) -> Iterator[Block]:
    """Of each block: ids, rising; the places of its own nodes; a list of pairs of places, node and neighbour, by node."""

    def made(parts: list[pa.RecordBatch]) -> Block:
        t = pa.Table.from_batches(parts)
        u, near = t.column("u").to_numpy(), t.column("near").combine_chunks()
        own, sizes = u >> bits == t.column("block")[0].as_py(), near.value_lengths().to_numpy()
        flat = near.flatten().to_numpy()
        ids = np.unique(np.concatenate([u, flat[np.repeat(own, sizes)]]))
        at = np.minimum(np.searchsorted(ids, flat), len(ids) - 1)
        inside = ids[at] == flat
        return ids, np.sort(np.searchsorted(ids, u[own])), np.repeat(np.searchsorted(ids, u), sizes)[inside], at[inside]

    held: list[pa.RecordBatch] = []
    for batch in batches:
        block = batch.column(0).to_numpy()
        starts = [0, *(np.flatnonzero(block[1:] != block[:-1]) + 1).tolist(), len(block)]
        for i, j in zip(starts[:-1], starts[1:], strict=True):
            if i == j:
                continue
            if held and held[0].column(0)[0].as_py() != int(block[i]):
                yield made(held)
                held = []
            held.append(batch.slice(i, j - i))
    if held:
        yield made(held)


def _sets(n: int, node: np.ndarray, near: np.ndarray, wide: int) -> list:
    """The neighbours of each of n places."""
    order = np.argsort(node, kind="stable")
    ends = np.searchsorted(node[order], np.arange(n + 1))
    near = near[order]
    if n > wide:
        return [frozenset(near[ends[i] : ends[i + 1]].tolist()) for i in range(n)]
    out, row = [], np.zeros(n, bool)
    for i in range(n):
        row[near[ends[i] : ends[i + 1]]] = True
        out.append(int.from_bytes(np.packbits(row, bitorder="little").tobytes(), "little"))
        row[:] = False
    return out


def _one(n: int, wide: int) -> Callable:
    return (lambda i: frozenset((i,))) if n > wide else (lambda i: 1 << i)


def _less(a, b):
    return a & ~b if isinstance(a, int) else a - b


def _above(x, i: int):
    return x >> (i + 1) << (i + 1) if isinstance(x, int) else frozenset(v for v in x if v > i)


def _each(x) -> Iterator[int]:
    if not isinstance(x, int):
        yield from x
        return
    while x:
        low = x & -x
        yield low.bit_length() - 1
        x ^= low


def _places(x) -> np.ndarray:
    if not isinstance(x, int):
        return np.array(sorted(x), np.int64)
    return np.flatnonzero(np.unpackbits(np.frombuffer(x.to_bytes(x.bit_length() // 8 + 1, "little"), np.uint8), bitorder="little"))


def _passed(found: Iterator[tuple[np.ndarray, np.ndarray]]) -> Iterator[pa.RecordBatch]:
    held, n = [], 0
    for pair in found:
        held.append(pair)
        n += len(pair[0])
        if n >= ROWS:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*held, strict=True)], ["u", "v"])
            held, n = [], 0
    if n:
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*held, strict=True)], ["u", "v"])


def in_cliques(ahead: DataFrame, k: int = 3, wide: int = WIDE) -> DataFrame:
    """u, v, once each and u < v: edges of a clique of k. ahead(a, b): each edge from its end of lower degree, so that lists stay short."""

    def found(batches):
        for ids, own, node, near in _blocks(batches, 10):
            out, one = _sets(len(ids), node, near, wide), _one(len(ids), wide)
            marks: dict = {}

            def grow(members: list[int], common) -> None:
                """``common``: what can follow the members, each of which precedes and is joined with the next ones."""
                if len(members) < k - 1:
                    for v in _each(common):
                        if more := common & out[v]:
                            grow([*members, v], more)
                    return
                rest = common
                for a in reversed(members):
                    marks[a] = marks[a] | rest if a in marks else rest
                    rest = rest | one(a)

            for u in own.tolist():
                grow([u], out[u])
            for u, x in marks.items():
                v = ids[_places(x)]
                yield np.minimum(ids[u], v), np.maximum(ids[u], v)

    lists = gathered(ahead.select(F.col("a").alias("u"), F.col("b").alias("v")), 1, 10)
    return lists.mapInArrow(lambda batches: _passed(found(batches)), PAIRS).distinct()


def role_pairs(m: Motif) -> list[tuple[int, int, list[tuple[list[int], list[int]]]]]:
    """(steps apart, whether joined, how the other nodes are placed) for each pair of roles, one of those that a symmetry
    exchanges. A node is placed by the places of those before it that it is joined with, at least one, and is not."""
    swaps, seen, out = m.automorphisms(), set(), []
    for a in range(m.n):
        far = m.distances(a)
        for b in range(m.n):
            if a == b or (a, b) in seen:
                continue
            seen |= {(p[a], p[b]) for p in swaps}
            placed, steps = [a, b], []
            while len(placed) < m.n:
                new = max((x for x in range(m.n) if x not in placed), key=lambda x: (sum(y in m.neighbours(x) for y in placed), -x))
                touch = [i for i, y in enumerate(placed) if y in m.neighbours(new)]
                steps.append((touch, [i for i in range(len(placed)) if i not in touch]))
                placed.append(new)
            out.append((far[b], b in m.neighbours(a), steps))
    return sorted(out, key=lambda x: x[0])


def in_instances(edges: DataFrame, m: Motif, bits: int = 7, wide: int = WIDE) -> DataFrame:
    """u, v, once each and u < v: nodes that share an induced instance. A pair's search ends at its first instance."""
    plans = role_pairs(m)

    def found(batches):
        for ids, own, node, near in _blocks(batches, bits):
            n = len(ids)
            joined, one = _sets(n, node, near, wide), _one(n, wide)
            closed = [x | one(i) for i, x in enumerate(joined)]

            def first(placed: list[int], steps, k: int = 0):
                touch, avoid = steps[k]
                some = joined[placed[touch[0]]]
                for i in touch[1:]:
                    some = some & joined[placed[i]]
                for i in avoid:
                    some = _less(some, closed[placed[i]])
                if not some:
                    return None
                if k == len(steps) - 1:
                    return [*placed, next(_each(some))]
                for x in _each(some):
                    got = first([*placed, x], steps, k + 1)
                    if got:
                        return got
                return None

            for u in own.tolist():
                balls = [one(u)]
                for _ in range(m.diameter):
                    ball = balls[-1]
                    for x in _each(_less(ball, balls[-2]) if len(balls) > 1 else ball):
                        ball = ball | joined[x]
                    balls.append(ball)
                done = one(u)
                for apart, touching, steps in plans:
                    some = _above(balls[apart], u)
                    some = _less(some & joined[u] if touching else _less(some, closed[u]), done)
                    while some:
                        v = next(_each(some))
                        got = first([u, v], steps) if steps else [u, v]
                        for x in got or ():
                            done = done | one(x)
                        some = _less(_less(some, one(v)), done)
                v = ids[_places(_above(done, u))]
                yield np.full(len(v), ids[u]), v

    return gathered(both_ways(edges), m.diameter, bits).mapInArrow(lambda batches: _passed(found(batches)), PAIRS)


def five_cycles(edges: DataFrame, bits: int = 4) -> DataFrame:
    """x0..x4, rising: the nodes of every induced cycle of five, found at its smallest node.

    Two neighbours of that node that are not joined close a cycle with each edge between a node next to the first only
    and a node next to the second only.
    """

    def run(batches):
        for ids, own, node, near in _blocks(batches, bits):
            n = len(ids)
            order = np.lexsort((near, node))
            node, near = node[order], near[order]
            ends = np.searchsorted(node, np.arange(n + 1))
            of = lambda i: near[ends[i] : ends[i + 1]]  # noqa: B023, E731
            held, rows = [], 0
            for u in own.tolist():
                side = of(u)
                side = side[side > u]
                if len(side) < 2:
                    continue
                # the larger nodes next to the sides, numbered anew, without those next to u
                lists = [of(x) for x in side.tolist()]
                ring = np.unique(np.concatenate(lists))
                ring = ring[ring > u]
                ring = ring[~np.isin(ring, side)]
                if not len(ring):
                    continue
                touch = np.stack([np.isin(ring, x, assume_unique=True) for x in lists])
                beside = np.stack([np.isin(side, x, assume_unique=True) for x in lists])
                heads = [of(x) for x in ring.tolist()]
                place = np.full(n, -1)
                place[ring] = np.arange(len(ring))
                a = np.repeat(np.arange(len(ring)), [len(x) for x in heads])
                b = place[np.concatenate(heads)]
                a, b = a[b >= 0], b[b >= 0]
                # an edge of the ring from a to b; the first side touches a alone, the second b alone
                start = np.searchsorted(a, np.arange(len(ring) + 1))
                for i in range(len(side)):
                    mine = touch[i]
                    edge = np.concatenate([np.arange(start[x], start[x + 1]) for x in np.flatnonzero(mine).tolist()] or [np.zeros(0, np.int64)])
                    edge = edge[~mine[b[edge]]]
                    p, q = a[edge], b[edge]
                    later = np.arange(i + 1, len(side))
                    later = later[~beside[i, i + 1 :]]
                    if not len(p) or not len(later):
                        continue
                    step = max(1, 4_000_000 // len(p))
                    for k in range(0, len(later), step):
                        j, e = np.nonzero(touch[np.ix_(later[k : k + step], q)] & ~touch[np.ix_(later[k : k + step], p)])
                        if not len(j):
                            continue
                        s, t, x, y = np.int32(side[i]), side[later[k + j]].astype(np.int32), ring[p[e]].astype(np.int32), ring[q[e]].astype(np.int32)
                        x, y = np.minimum(x, y), np.maximum(x, y)  # s < t as it is
                        s, x = np.minimum(s, x), np.maximum(s, x)
                        t, y = np.minimum(t, y), np.maximum(t, y)
                        x, t = np.minimum(x, t), np.maximum(x, t)
                        held.append((np.full(len(s), u, np.int32), s, x, t, y))
                        rows += len(s)
                        if rows >= ROWS:
                            yield from told(ids, held)
                            held, rows = [], 0
            if rows:
                yield from told(ids, held)

    def told(ids, held):
        columns = [np.concatenate(x) for x in zip(*held, strict=True)]
        for i in range(0, len(columns[0]), 4 * ROWS):
            yield pa.RecordBatch.from_arrays([pa.array(ids[x[i : i + 4 * ROWS]]) for x in columns], [f"x{i}" for i in range(5)])

    return gathered(both_ways(edges), 2, bits).mapInArrow(run, ", ".join(f"x{i} long" for i in range(5)))
