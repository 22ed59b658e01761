"""The layered orbit index: shapes around every seed, only the new nodes of each layer stored."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans import orbits
from ..plans.catalog import Motif
from ..plans.lineage import cut
from ..sources.io import both_ways
from .enumerate import shape_rows


@dataclass
class OrbitIndex:
    """rows(seed, layer, shape_id, key, parent_key, new_nodes); shapes deeper than ``layers`` are grown when asked for."""

    edges: DataFrame
    rows: DataFrame | None
    nodes: list[orbits.LatticeNode]
    layers: int
    distances: DataFrame | None = None
    components: DataFrame | None = None
    bridges: DataFrame | None = None
    sources: dict[int, int | None] | None = None  # the shape that each stored shape was grown from; None is the seed alone

    def number(self, shape: orbits.Shape) -> int:
        return next(n.number for n in self.nodes if n.shape == shape)

    def members(self, shape: orbits.Shape, seeds: DataFrame | None = None) -> DataFrame:
        """x0..x{n-1} of a stored shape: its own new nodes joined with its ancestors' by parent key."""
        own = self.rows.filter((F.col("shape_id") == self.number(shape)) & (F.col("layer") == shape.depth))
        if seeds is not None:
            own = own.join(seeds.select(F.col("id").alias("seed")), "seed", "left_semi")
        old = [a for a, d in enumerate(shape.layers) if d < shape.depth]
        if shape.depth == 1:
            return own.select(F.col("seed").alias("x0"), *[F.element_at("new_nodes", i + 1).alias(f"x{i + 1}") for i in range(shape.n - 1)])
        parent, _ = orbits.growth(shape)
        above = self.members(parent, seeds).withColumn("up_key", _key(parent.n))
        met = own.join(above, (F.col("seed") == F.col("x0")) & (F.col("parent_key") == F.col("up_key")))
        # new_nodes holds the child's numbers of the parent's nodes first, so that any of its symmetries can be read back
        parts = [F.element_at(F.array(*[F.col(f"x{i}") for i in range(parent.n)]), F.element_at("parent_places", a + 1)).alias(f"y{a}") for a in range(len(old))]
        fresh = [F.element_at("new_nodes", i + 1).alias(f"y{len(old) + i}") for i in range(shape.n - len(old))]
        return met.select(*parts, *fresh).select(*[F.col(f"y{i}").alias(f"x{i}") for i in range(shape.n)])

    def lookup(self, m: Motif, seeds: DataFrame | None = None, only: Iterable[int] | None = None) -> DataFrame:
        """seed, orbit, members: instances of the motif around each seed, stored shapes read and the others grown from the nearest stored one."""
        adj = both_ways(self.edges)
        start = adj.select(F.col("u").alias("x0")).distinct()
        if seeds is not None:
            start = start.join(seeds.select(F.col("id").alias("x0")), "x0", "left_semi")
        out = None
        for o in orbits.detect(m):
            if only is not None and o.number not in only:
                continue
            stored = {}
            top = o.shape.within(min(self.layers, o.depth)) if self.layers else None
            if top is not None:
                stored[top] = self.members(top, seeds)
            rows = shape_rows(adj, o.shape, start, stored)
            part = rows.select(F.col("x0").alias("seed"), F.lit(o.number).alias("orbit"), F.array_sort(F.array(*[F.col(f"x{i}") for i in range(o.shape.n)])).alias("members"))
            out = part if out is None else out.unionByName(part)
        return out

    def neighbours(self, m: Motif, seeds: DataFrame) -> DataFrame:
        """seed, node: nodes that share an instance with a seed. Looking those up in turn is switching the seed."""
        return self.lookup(m, seeds).select("seed", F.explode("members").alias("node")).filter("seed <> node").distinct()

    def attach_distances(self, landmarks: DataFrame | None = None, max_depth: int | None = None) -> None:
        """Plain distances beside the index: from every node, or from landmarks(id) only."""
        from .distance import all_pairs

        self.distances = all_pairs(both_ways(self.edges), landmarks, max_depth)

    def attach_components(self, m: Motif) -> None:
        from . import adjacency, fragments

        w = adjacency.build(self.edges, m)
        self.components = cut(fragments.components(self.edges, w))
        self.bridges = cut(fragments.bridges(self.edges, self.components))

    def save(self, path: str) -> None:
        self.rows.write.mode("overwrite").partitionBy("layer", "shape_id").parquet(path)

    def load(self, spark: SparkSession, path: str) -> OrbitIndex:
        return OrbitIndex(self.edges, spark.read.parquet(path), self.nodes, self.layers, self.distances, self.components, self.bridges, self.sources)


def _key(n: int):
    return F.xxhash64(*[F.col(f"x{i}") for i in range(n)])


def build(edges: DataFrame, found: Iterable[Motif], layers: int | None = None) -> OrbitIndex:
    """Materialise the shapes of the motifs' orbits for all seeds, layer after layer, down to ``layers`` (all if None).

    A shape grows from its parent, or from the sibling before it if that has fewer rows and lacks but one node. A key
    identifies a row among those of its seed and shape only, so 64 bits are enough at any size of the graph. A layer
    without rows ends its branch.
    """
    nodes = orbits.lattice(list(found))
    deepest = max(n.shape.depth for n in nodes)
    layers = deepest if layers is None else min(layers, deepest)
    adj = both_ways(edges)
    start = cut(adj.select(F.col("u").alias("x0")).distinct())
    stored: dict[int | None, DataFrame] = {None: start}
    counts: dict[int | None, int] = {None: start.count()}
    sources: dict[int, int | None] = {}
    out = None
    for node in nodes:
        shape = node.shape
        if shape.depth > layers:
            continue
        sources[node.number] = chosen = orbits.choose_source(node, counts, nodes)
        old = sum(d < shape.depth for d in shape.layers)
        grown = _from_parent(adj, stored[chosen], shape) if chosen == node.parent else _from_sibling(adj, stored[chosen], shape, nodes[chosen].shape)
        rows = cut(grown.select(*[F.col(f"y{i}").alias(f"x{i}") for i in range(shape.n)], "parent_key", "parent_places"))
        stored[node.number], counts[node.number] = rows, rows.count()
        layer = rows.select(
            F.col("x0").alias("seed"), F.lit(shape.depth).alias("layer"), F.lit(node.number).alias("shape_id"), _key(shape.n).alias("key"), "parent_key", "parent_places",
            F.array(*[F.col(f"x{i}") for i in range(old, shape.n)]).alias("new_nodes"),
        )
        out = layer if out is None else out.unionByName(layer)
    return OrbitIndex(edges, out, nodes, layers, sources=sources)


def _from_parent(adj: DataFrame, base: DataFrame, shape: orbits.Shape) -> DataFrame:
    """y0..y{n-1}, parent_key, parent_places: the shape's instances, the whole last layer grown on its parent's rows."""
    parent, ways = orbits.growth(shape)
    parts = None
    for way in ways:
        # where each old node of the child stands in the parent's numbering
        places = [0] * parent.n
        for i in range(parent.n):
            places[way.to_child[i]] = i + 1
        grown = shape_rows_from(adj, base.select(*[f"x{i}" for i in range(parent.n)]), way).select(
            *[F.col(f"x{i}").alias(f"y{way.to_child[i]}") for i in range(shape.n)], _key(parent.n).alias("parent_key"), F.array(*[F.lit(p) for p in places]).alias("parent_places")
        )
        parts = grown if parts is None else parts.unionByName(grown)
    return parts


def _from_sibling(adj: DataFrame, base: DataFrame, shape: orbits.Shape, sibling: orbits.Shape) -> DataFrame:
    """The same from the rows of a sibling that lacks one node; both hang on the same rows of the same parent."""
    ways, lacking = orbits.widening(shape, sibling)
    old = [a for a, d in enumerate(shape.layers) if d < shape.depth]
    parts = None
    for way in ways:
        at, added = way.to_child, way.to_child[-1]
        grown = shape_rows_from(adj, base, way).select(
            *[F.col(f"x{i}").alias(f"y{a}") for i, a in enumerate(at)], "parent_key", F.array(*[F.element_at("parent_places", at.index(a) + 1) for a in old]).alias("parent_places")
        )
        for v in lacking - {added}:
            grown = grown.filter(F.col(f"y{added}") < F.col(f"y{v}"))
        parts = grown if parts is None else parts.unionByName(grown)
    return parts


def shape_rows_from(adj: DataFrame, base: DataFrame, way: orbits.Growth) -> DataFrame:
    from .enumerate import _grow

    for s in way.steps:
        base = _grow(base, adj, s, s.new)
    return base


def cost(index: OrbitIndex) -> DataFrame:
    """layer, n_rows, n_values: what each layer holds (values: new nodes and keys)."""
    return index.rows.groupBy("layer").agg(F.count(F.lit(1)).alias("n_rows"), F.sum(F.size("new_nodes") + 3).alias("n_values"))
