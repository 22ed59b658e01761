"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import shutil
import sys
import tempfile
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    from motif_engine.operators import adjacency, cluster, distance, fragments, links, ranking
    from motif_engine.operators import enumerate as enum
    from motif_engine.plans import catalog
    from motif_engine.plans.lineage import cut
    from motif_engine.queries.graph import link_pairs, some_nodes, some_pairs
    from motif_engine.sources import graphs
    from motif_engine.sources.io import both_ways

    work = tempfile.mkdtemp(prefix="bench_")
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").config("spark.local.dir", work).config("spark.sql.warehouse.dir", f"{work}/warehouse").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    spark.sparkContext.setCheckpointDir(f"{work}/checkpoints")
    times: dict[str, float] = {}
    rows: dict[str, int] = {}

    def run(name, make):
        began = time.perf_counter()
        df = make()
        rows[name] = df.count()
        times[name] = round(time.perf_counter() - began, 3)

    triangle = catalog.motif("triangle")
    run("graph_copart", lambda: graphs.copart(spark, SF_DIR))
    edges = cut(graphs.copart(spark, SF_DIR))
    run("triangles", lambda: enum.triangles(edges))
    run("four_cliques", lambda: enum.cliques(edges, 4))
    run("motif_adjacency", lambda: adjacency.build(edges, triangle))
    w = cut(adjacency.build(edges, triangle))
    run("components", lambda: fragments.components(edges, w))
    comp = cut(fragments.components(edges, w))
    run("bridges", lambda: fragments.bridges(edges, comp))
    whole = cut(fragments.bridged(w, fragments.bridges(edges, comp)))
    run("bridged_distance_500_pairs", lambda: fragments.bridged_distance(edges, w, some_pairs(edges, 500), comp))
    run("plain_distance_500_pairs", lambda: distance.pairs(both_ways(edges), some_pairs(edges, 500)))
    run("cluster_k15_500_seeds", lambda: cluster.motif_knn(whole, some_nodes(edges, 500, "seed"), 15))
    pairs = cut(graphs.first_by_digest(link_pairs(edges), ["x", "y"], 500))
    run("motif_katz_500_pairs", lambda: links.motif_katz(pairs, links.with_bridges(enum.incidence(enum.triangles(edges)), fragments.bridges(edges, comp))))
    run("katz_500_pairs", lambda: links.katz(pairs, both_ways(edges)))
    run("adamic_adar_500_pairs", lambda: links.adamic_adar(pairs, both_ways(edges)))
    heavy = cut(graphs.cosupp(spark, SF_DIR, 2.5))
    hw = fragments.apply(heavy, cut(adjacency.build(heavy, triangle)), "bridges")
    run("motif_betweenness_100_pivots", lambda: ranking.motif_betweenness(hw, pivots=some_nodes(heavy, 100, "id")))
    run("motif_pagerank", lambda: ranking.motif_pagerank(heavy, adjacency.build(heavy, triangle, counts=True), heavy.select(F.explode(F.array("src", "dst")).alias("id")).distinct()))
    spark.stop()
    shutil.rmtree(work, ignore_errors=True)
    print(json.dumps({"metric": "total_seconds", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "rows": rows, "sf": os.path.basename(SF_DIR.rstrip("/")).removeprefix("sf")}))


if __name__ == "__main__":
    main()
