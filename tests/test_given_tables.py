"""Queries whose data was made up once: each reads a given table now."""

from motif_engine.queries import graph_queries


def test_graphs_grow_over_orders(spark, tmp_path):
    # keys with gaps, on both sides of 0, repeated and null
    keys = [-9000, -3, 0, 5, 5, None, *range(4090, 4100), *range(10**12, 10**12 + 290)]
    spark.createDataFrame([(k,) for k in keys], "o_orderkey long").write.parquet(str(tmp_path / "orders.parquet"))
    row = graph_queries()["graph_growth"](spark, str(tmp_path)).first()
    assert row.last == 303 and 303 <= row.n_edges <= 606
    series = graph_queries()["efficiency_growth_series"](spark, str(tmp_path)).collect()
    assert [r.n_nodes for r in series] == [200, 304, 304] and series[0].n_edges < series[1].n_edges == row.n_edges


def test_catalogs_list_what_orders_hold(spark, tmp_path):
    # the largest order has four distinct parts
    lines = [(1, 7), (1, 8), (1, 8), (2, 1), (2, 2), (2, 3), (2, 4), (2, None), (None, 5)]
    spark.createDataFrame(lines, "l_orderkey long, l_partkey long").write.parquet(str(tmp_path / "lineitem.parquet"))
    assert {tuple(r) for r in graph_queries()["motif_catalog"](spark, str(tmp_path)).collect()} == {(2, 1, 1), (3, 2, 5), (4, 6, 25)}
    assert {tuple(r) for r in graph_queries()["motif_orbit_catalog"](spark, str(tmp_path)).collect()} == {(2, 1), (3, 3), (4, 11)}
