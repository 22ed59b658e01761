"""Nearest neighbours by cosine with collision-counting hashing.

Unit vectors are projected on random lines; each line keeps its projections sorted. A query opens a window of width
w * R around its own projection on every line (so no bucket border can part it from its neighbours), and widens all
windows together by raising R (virtual rehashing: nothing is hashed again, the window only takes in the next stretch of
the sorted array). A vector that falls into enough windows is verified by its exact cosine. The search stops once the
k-th verified distance is well below R, since then every nearer vector has almost surely been counted often enough.

Vectors of different lengths are never compared, so each length has cells of its own: directions found by k-means on a
bounded sample, about one for BLOCK vectors. Every vector goes to the cell of its nearest direction, and large cells
are dealt to blocks. A query first searches its own cell. Any other cell lies within an angle of its direction, which
bounds the cosine that it can offer; only cells that could still improve the query's k-th result are searched as well.
So routing loses nothing, and what a query costs depends on how well the vectors part into directions. A cell's queries
are dealt to groups, and each pair of a block and a group is searched on its own.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.lineage import cut
from .common import col, digest, need

BLOCK, QUERIES = 16384, 1024
LINES = 64
#: Window width at R = 1, and the share of lines that must agree; a vector at distance R is in a window with chance 0.83.
WIDTH, SHARE = 2.72, 0.71
FIRST_R, STEP, SLACK = 0.35, 1.12, 1.0


class SortedLines:
    """The projections of unit vectors on LINES random lines, sorted line by line."""

    def __init__(self, unit: np.ndarray, seed: int = 11) -> None:
        self.unit = unit
        self.lines = np.random.default_rng(seed).normal(size=(unit.shape[1], LINES))
        p = unit @ self.lines
        self.order = np.argsort(p, axis=0, kind="stable").T.astype(np.int32).copy()
        self.sorted = np.take_along_axis(p, self.order.T.astype(np.int64), axis=0).T.copy()

    def search(self, queries: np.ndarray, k: int, skip: list[np.ndarray]) -> list[tuple[np.ndarray, np.ndarray]]:
        """(row numbers, cosines) of the verified rows that can be among the k nearest of each query; ``skip`` are its own rows."""
        n, m = len(self.unit), LINES
        at = queries @ self.lines
        need_hits = math.ceil(SHARE * m)
        radii = [FIRST_R * STEP**i for i in range(64)]
        low = high = None
        out = []
        bounds: list[tuple[np.ndarray, np.ndarray]] = []

        def windows(step: int) -> tuple[np.ndarray, np.ndarray]:
            while len(bounds) <= step:
                half = WIDTH * radii[len(bounds)] / 2
                bounds.append(tuple(np.stack([np.searchsorted(self.sorted[j], at[:, j] + side * half, "left" if side < 0 else "right") for j in range(m)], axis=1) for side in (-1, 1)))
            return bounds[step]

        for q in range(len(queries)):
            hits = np.zeros(n, np.int64)
            done = np.zeros(n, bool)
            done[skip[q]] = True
            rows, cosines = [np.zeros(0, np.int64)], [np.zeros(0)]
            low = high = np.zeros(m, np.int64)
            for step, r in enumerate(radii):
                lo, hi = (b[q] for b in windows(step))
                if step == 0:
                    parts = [self.order[j, lo[j] : hi[j]] for j in range(m)]
                else:
                    parts = [self.order[j, a:b] for j in range(m) for a, b in ((lo[j], low[j]), (high[j], hi[j])) if b > a]
                low, high = lo, hi
                if parts:
                    hits += np.bincount(np.concatenate(parts), minlength=n)
                fresh = np.flatnonzero((hits >= need_hits) & ~done)
                if len(fresh):
                    done[fresh] = True
                    rows.append(fresh)
                    cosines.append(self.unit[fresh] @ queries[q])
                found = np.concatenate(cosines)
                if len(found) >= k:
                    kth = np.partition(found, len(found) - k)[len(found) - k]
                    if math.sqrt(max(0.0, 2 - 2 * kth)) * SLACK <= r:
                        break
                if (hi - lo).min() == n:
                    break
            out.append((np.concatenate(rows), np.concatenate(cosines)))
        return out


def cosine(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Cosines of one vector with rows, each sum taken in order of the components."""
    dot, na, nb = np.zeros(len(b)), 0.0, np.zeros(len(b))
    for d in range(len(a)):
        dot += b[:, d] * a[d]
        na += a[d] * a[d]
        nb += b[:, d] * b[:, d]
    return dot / (math.sqrt(na) * np.sqrt(nb))


def _block(k: int):
    def run(points: pd.DataFrame, queries: pd.DataFrame) -> pd.DataFrame:
        names = ["query_id", "vec_id", "score"]
        if not len(points) or not len(queries):
            return pd.DataFrame({n: pd.Series(dtype=t) for n, t in zip(names, ("int64", "int64", "float64"), strict=True)})
        x, y = np.array(points["v"].tolist(), float), np.array(queries["v"].tolist(), float)
        ids, asked = points["id"].to_numpy(), queries["id"].to_numpy()
        by_id = np.argsort(ids, kind="stable")
        own = [by_id[a:b] for a, b in zip(np.searchsorted(ids[by_id], asked, "left"), np.searchsorted(ids[by_id], asked, "right"), strict=True)]
        got: list[tuple[int, int, float]] = []
        for i, (rows, near) in enumerate(SortedLines(unit(x)).search(unit(y), k, own)):
            if len(near) > k:
                rows = rows[near >= np.partition(near, len(near) - k)[len(near) - k] - 1e-9]
            exact = cosine(y[i], x[rows])
            best = np.lexsort((ids[rows], -exact))[:k]
            got += [(int(asked[i]), int(ids[rows[b]]), float(exact[b])) for b in best]
        return pd.DataFrame(got, columns=names)

    return run


def usable(vectors: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    """id, v (doubles): without null ids, null or zero vectors, and null or non-finite components."""
    v = vectors.select(col(id_col).cast("long").alias("id"), col(vec_col).cast("array<double>").alias("v")).filter("id IS NOT NULL AND v IS NOT NULL AND size(v) > 0")
    return v.filter(F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf")))) & F.exists("v", lambda x: x != 0))


def unit(v: np.ndarray) -> np.ndarray:
    v = v / np.abs(v).max(axis=1, keepdims=True)
    return v / np.sqrt((v * v).sum(axis=1, keepdims=True))


def directions(sample: np.ndarray, cells: int, rounds: int = 8) -> np.ndarray:
    """Unit directions by k-means on unit vectors; equal vectors are drawn as starts only once."""
    starts = np.unique(sample, axis=0)
    at = starts[np.random.default_rng(3).permutation(len(starts))[:cells]]
    for _ in range(rounds):
        mine = (sample @ at.T).argmax(axis=1)
        sums = np.zeros_like(at)
        np.add.at(sums, mine, sample)
        size = np.sqrt((sums * sums).sum(axis=1, keepdims=True))
        at = np.where(size > 1e-12, sums / np.maximum(size, 1e-12), at)
    return at


def cells_of(rows: DataFrame, block: int, most_cells: int = 1024, sample: int = 16384) -> dict[int, tuple[int, np.ndarray | None]]:
    """Vector length -> number of its first cell, directions (None: one cell). The driver holds ``sample`` vectors of a length at most (about)."""
    out, first = {}, 0
    for r in rows.groupBy(F.size("v").alias("n")).agg(F.count(F.lit(1)).alias("rows")).orderBy("n").collect():  # one row a length
        cells, at = min(most_cells, math.ceil(r.rows / block)), None
        if cells > 1:
            drawn = F.conv(F.substring(digest(F.col("id")), 1, 8), 16, 10).cast("long") / F.lit(4294967296.0) < min(1.0, sample / r.rows)
            got = [x.v for x in rows.filter((F.size("v") == r.n) & drawn).select("v").collect()]
            at = directions(unit(np.array(got, float)), cells) if got else None
        out[r.n] = (first, at)
        first += 1 if at is None else len(at)
    return out


def _routed(cells: dict[int, tuple[int, np.ndarray | None]]):
    """id, v -> id, v, cell, near (cosine with the cell's direction; 1 where a length has one cell)."""

    def run(parts):
        for part in parts:
            cell, near = np.zeros(len(part), np.int64), np.ones(len(part))
            sizes = part["v"].map(len).to_numpy()
            for n in np.unique(sizes):
                first, at = cells[int(n)]
                here = np.flatnonzero(sizes == n)
                cell[here] = first
                if at is not None:
                    cosines = unit(np.stack(part["v"].to_numpy()[here]).astype(float)) @ at.T
                    best = cosines.argmax(axis=1)
                    cell[here], near[here] = first + best, cosines[np.arange(len(here)), best]
            yield part.assign(cell=cell, near=near)

    return run


def _others(cells: dict[int, tuple[int, np.ndarray | None]], widest: dict[int, float]):
    """id, v, cell, kth -> id, v, cell: the other cells that can hold a cosine above the query's k-th."""

    def run(parts):
        for part in parts:
            ids, vs, to = [], [], []
            for i, v, own, kth in zip(part["id"], part["v"], part["cell"], part["kth"], strict=True):
                first, at = cells[len(v)]
                if at is None:
                    continue
                angle = np.arccos(np.clip(at @ unit(np.array(v, float)[None])[0], -1, 1))
                reach = np.array([widest.get(first + j, -1.0) for j in range(len(at))])  # -1: an empty cell
                best = np.where(reach < 0, -2.0, np.cos(np.maximum(0.0, angle - reach)))
                for j in np.flatnonzero(best >= kth - 1e-9):
                    if first + j != own:
                        ids.append(i), vs.append(v), to.append(first + int(j))
            yield pd.DataFrame({"id": pd.Series(ids, dtype="int64"), "v": vs, "cell": pd.Series(to, dtype="int64")})

    return run


def _searched(points: DataFrame, queries: DataFrame, k: int, block: int, group: int) -> DataFrame:
    """query_id, vec_id, score: the k best of each query in each block of the cells it is sent to. points(id, v, cell), queries(id, v, cell)."""
    of_points = points.groupBy("cell").agg(F.ceil(F.count(F.lit(1)) / block).cast("int").alias("blocks"))
    plan = cut(queries.groupBy("cell").agg(F.ceil(F.count(F.lit(1)) / group).cast("int").alias("groups")).join(of_points, "cell"))  # one row a cell
    deal = lambda n, salt: F.pmod(F.xxhash64("id", "v", F.lit(salt)), F.col(n)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    x = points.join(F.broadcast(plan), "cell").withColumn("b", deal("blocks", 1)).withColumn("g", every("groups")).select("id", "v", "cell", "b", "g")
    q = queries.join(F.broadcast(plan), "cell").withColumn("g", deal("groups", 2)).withColumn("b", every("blocks")).select(*[F.col(c).alias(c) for c in ("id", "v", "cell", "b", "g")])
    return x.groupBy("cell", "b", "g").cogroup(q.groupBy("cell", "b", "g")).applyInPandas(_block(k), "query_id long, vec_id long, score double")


def search(vectors: DataFrame, *, id_col="vec_id", vec_col="embedding", every: int = 50, k: int = 5, block: int = BLOCK, group: int = QUERIES) -> DataFrame:
    """query_id, rank (from 1), vec_id, score: for each row whose id ``every`` divides, its k nearest other rows.

    Nearest by cosine of the vectors as they are, ties to the smaller id. Only vectors of the query's length are
    candidates. Rows that share the query's id are its own and no candidates; repeated queries of one id and vector give
    one answer. A query with fewer candidates gets all of them. Vectors that usable() drops take no part; an empty table
    gives no rows; other columns may have any names.
    """
    need(vectors, id_col, vec_col)
    rows = usable(vectors, id_col, vec_col)
    cells = cells_of(rows, block)
    points = cut(rows.mapInPandas(_routed(cells), "id long, v array<double>, cell long, near double"))
    asked = cut(points.filter(F.pmod("id", F.lit(every)) == 0).select("id", "v", "cell").distinct())
    found = cut(_searched(points, asked, k, block, group))
    if any(at is not None for _, at in cells.values()):
        widest = {r.cell: math.acos(max(-1.0, min(1.0, r.near))) for r in points.groupBy("cell").agg(F.min("near").alias("near")).collect()}  # one row a cell
        place = Window.partitionBy("query_id").orderBy(F.desc("score"))
        kth = found.withColumn("r", F.row_number().over(place)).filter(F.col("r") == k).select(F.col("query_id").alias("k_id"), "score")
        open_ = asked.join(kth, F.col("id") == F.col("k_id"), "left").select("id", "v", "cell", F.coalesce("score", F.lit(-1.0)).alias("kth"))
        more = cut(open_.mapInPandas(_others(cells, widest), "id long, v array<double>, cell long"))
        found = found.unionByName(_searched(points, more, k, block, group))
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return found.withColumn("rank", rank.cast("int")).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
