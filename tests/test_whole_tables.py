"""Registered queries take the whole table, however it is stored."""

import numpy as np

from matplan.workloads import algorithms, matrices, relational
from matplan.workloads import fixtures as fx


def test_streams_over_unordered_files(spark, tmp_path):
    """The batch result, from a table in several files whose times overlap."""
    ev = spark.read.parquet("/root/testdata/sf0.01/events.parquet")
    ev.repartition(4, "event_id").write.parquet(f"{tmp_path}/events.parquet")
    ev.createOrReplaceTempView("whole_events")
    pairs = "SELECT a.event_id, b.event_id FROM whole_events a JOIN whole_events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts - INTERVAL 1 HOUR AND a.ts WHERE a.event_type = 'purchase' AND b.event_type = 'view'"
    want = sorted(map(tuple, spark.sql(pairs).collect()))
    assert want and sorted(map(tuple, algorithms.stream_interval_join(spark, str(tmp_path)).collect())) == want
    assert algorithms.stream_dedupe(spark, str(tmp_path)).first().n == ev.select("event_type", "user_id").distinct().count()


def test_products_of_all_rows(spark):
    """Cells of the whole product against numpy."""
    sf, b = "/root/testdata/sf0.01", np.array([[1.0, 2.0], [-1.0, 0.0], [0.0, 3.0]])
    cells = spark.read.parquet(f"{sf}/part.parquet").selectExpr("p_partkey", *[f"CAST({c} AS DOUBLE) AS c{k}" for k, c in enumerate(fx.PART3)]).collect()
    want = {(r[0], j): v for r in cells for j, v in enumerate(np.array(r[1:]) @ b)}
    for name in ("mat_product", "product_cell_join", "product_tile_join"):
        got = {(r.i, r.j): r.v for r in matrices.QUERIES[name](spark, sf).collect()}
        assert all(abs(got.get(k, 0.0) - v) < 1e-6 for k, v in want.items()) and set(got) <= set(want), name


def test_rows_from_all_cells(spark):
    """Every order, with all its parts."""
    sf, want = "/root/testdata/sf0.01", {}
    for r in spark.read.parquet(f"{sf}/lineitem.parquet").select("l_orderkey", "l_partkey").collect():
        want.setdefault(r[0], []).append(r[1])
    got = {r.l_orderkey: r.parts for r in relational.QUERIES["rows_from_cells"](spark, sf).collect()}
    assert got == {k: ",".join(map(str, sorted(v))) for k, v in want.items()}
