import math

from pyspark.sql import functions as F

from motif_engine.functions import measures
from motif_engine.plans.components import connected_components


def test_auc_draws_follow_the_exact_value(spark):
    rows = [("m", i, i + 100, i % 3 == 0, float(i % 7)) for i in range(60)]
    df = spark.createDataFrame(rows, "method string, x long, y long, is_link boolean, score double")
    pos, neg = [r[4] for r in rows if r[3]], [r[4] for r in rows if not r[3]]
    want = sum((p > n) + 0.5 * (p == n) for p in pos for n in neg) / len(pos) / len(neg)
    assert abs(measures.exact_auc(df).first().auc - want) < 1e-12
    drawn = measures.paired_auc(df, 4000).first()
    assert drawn.n_draws == 4000 and abs(drawn.auc - want) < 0.05


def test_ndcg(spark):
    rel = spark.createDataFrame([(1, 3.0), (2, 2.0), (3, 0.0), (9, 1.0)], "node long, rel double")
    best = spark.createDataFrame([("a", 1, 0.9), ("a", 2, 0.8), ("a", 9, 0.5), ("a", 3, 0.1), ("a", 77, 5.0)], "method string, node long, score double")
    assert abs(measures.ndcg(best, rel, [2]).first().ndcg - 1) < 1e-12
    worst = best.withColumn("score", -F.col("score")).filter("node <> 77")
    assert abs(measures.ndcg(worst, rel, [2]).first().ndcg - (1 / math.log2(3)) / (3 + 2 / math.log2(3))) < 1e-12


def test_cluster_quality(spark):
    c = spark.createDataFrame([(1, 2, 1), (1, 3, 2), (1, 4, 3)], "seed long, node long, pos int")
    com = spark.createDataFrame([(1, "a"), (2, "a"), (4, "a"), (3, "b"), (5, "a")], "node long, community_id string")
    r = measures.cluster_quality(c, com, [2, 3]).orderBy("k").collect()
    assert abs(r[0].precision - 0.5) < 1e-12 and abs(r[0].recall - 1 / 4) < 1e-12
    assert abs(r[1].f1 - 4 / 7) < 1e-12
    asked = spark.createDataFrame([(1,), (5,), (77,)], "seed long")  # 5 has a community and no cluster, 77 neither
    half = measures.cluster_quality(c, com, [2], asked).first()
    assert half.n_queries == 2 and abs(half.precision - 0.25) < 1e-12


def test_matched_pairs_make_plain_distance_useless(spark, small):
    from motif_engine.operators import links
    from motif_engine.sources import graphs
    from motif_engine.sources.io import both_ways

    training, held = measures.holdout(graphs.copart(spark, small))
    pairs = measures.matched_pairs(training, held).cache()
    n = {(r.stratum, r.is_link): r["count"] for r in pairs.groupBy("stratum", "is_link").count().collect()}
    assert n and all(n[k, True] == n[k, False] for k, _ in n)
    scored = links.inverse_distance(pairs.select("x", "y"), both_ways(training)).join(pairs, ["x", "y"]).withColumn("method", F.lit("d"))
    assert abs(measures.exact_auc(scored).first().auc - 0.5) < 1e-9
    assert measures.relative_gain(1.5, 1.0) == 0.5


def test_components_of_a_long_path_and_strings(spark):
    path = spark.createDataFrame([(i, i + 1) for i in range(200)] + [(500, 501)], "src long, dst long")
    got = {r.id: r.comp for r in connected_components(path).collect()}
    assert set(got.values()) == {0, 500} and got[200] == 0
    named = spark.createDataFrame([("b", "a"), ("c", "b")], "src string, dst string")
    assert {r.comp for r in connected_components(named).collect()} == {"a"}
    assert connected_components(path.limit(0)).count() == 0


def test_times(spark):
    assert measures.time_queries(lambda a, b: None, [(1, 2), (3, 4)]) < 1 and measures.time_queries(lambda a, b: None, []) == 0
    rows = spark.createDataFrame([("a", 1.0, 10), ("a", 4.0, 30), ("b", 2.0, 5)], "method string, seconds double, nodes long")
    assert {r.method: r.seconds for r in measures.weighted_time(rows).collect()} == {"a": 3.25, "b": 2.0}


def test_exact_auc_over_many_ranges(spark):
    import random

    r = random.Random(2)
    rows = [("m" if i % 2 else "k", i, -i, r.random() < 0.4, round(r.random(), 2)) for i in range(1200)]
    df = spark.createDataFrame(rows, "method string, x long, y long, is_link boolean, score double")
    for got in measures.exact_auc(df, parts=16).collect():
        pos, neg = ([x[4] for x in rows if x[0] == got.method and x[3] == link] for link in (True, False))
        assert abs(got.auc - sum((p > n) + 0.5 * (p == n) for p in pos for n in neg) / len(pos) / len(neg)) < 1e-9
