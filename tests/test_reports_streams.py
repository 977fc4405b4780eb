"""Report files, the simulated source and streams."""

import datetime

import pytest
from pyspark.sql import functions as F

from edgeldp.functions import formulas
from edgeldp.sources import reports
from edgeldp.streaming import online

T0 = datetime.datetime(2024, 1, 1, 12)


def test_edge_lists(spark, tmp_path):
    (tmp_path / "graph.txt").write_text("# a comment\n10\t20\n20 10\n20 30\n30 30\n\n7  10\n")
    g = reports.read_edge_list(spark, str(tmp_path / "graph.txt"))
    assert [(r.node_id, r["rank"]) for r in g.nodes.orderBy("rank").collect()] == [(7, 1), (10, 2), (20, 3), (30, 4)]
    assert sorted(map(tuple, g.edges.collect())) == [(1, 2), (2, 3), (3, 4)]


def test_stored_reports_by_epoch(spark, tmp_path):
    path = str(tmp_path / "reports")
    first = [(1, 2), (1, 3), (reports.BLOCK_ROWS + 5, reports.BLOCK_ROWS + 6)]
    reports.write_reports(spark.createDataFrame(first, "u long, v long"), path, 0)
    reports.write_reports(spark.createDataFrame([(4, 5)], "u long, v long"), path, 1)
    assert sorted(map(tuple, reports.read_reports(spark, path, 0).collect())) == first
    assert [tuple(r) for r in reports.read_reports(spark, path, 1).collect()] == [(4, 5)]
    assert reports.read_reports(spark, path, 2).count() == 0


def test_json_reports(spark, tmp_path):
    (tmp_path / "r.json").write_text('{"node_id": 2, "epoch": 0, "d_noisy": 1.5, "partners": [1, 3]}\n{"node_id": 3, "epoch": 0, "d_noisy": 0.5, "partners": []}\n')
    edges, degrees = reports.read_json_reports(spark, str(tmp_path / "r.json"))
    assert sorted(map(tuple, edges.collect())) == [(1, 2), (2, 3)]
    assert {r["rank"]: r.d_noisy for r in degrees.collect()} == {2: 1.5, 3: 0.5}


def test_simulated_source(spark):
    spark.dataSource.register(reports.ReportSource)
    n, eps = 301, 2.0
    rows = spark.read.format("ldp_reports").option("n", n).option("eps", eps).load()
    pairs, q = n * (n - 1) // 2, 1 / (1 + 2.718281828**eps)
    got = rows.collect()
    assert len(set(map(tuple, got))) == len(got) and all(1 <= r.u < r.v <= n for r in got)
    assert len(got) == pytest.approx(pairs * q, abs=5 * (pairs * q) ** 0.5)


def _stream(spark, tmp_path, rows, schema):
    path = str(tmp_path / "in")
    spark.createDataFrame(rows, schema).coalesce(1).write.parquet(path)
    return spark.readStream.schema(schema).parquet(path)


def _drain(df, tmp_path, name, mode="append"):
    query = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / "at")).trigger(availableNow=True).start()
    query.awaitTermination(120)
    return df.sparkSession.table(name).collect()


def test_a_user_counts_once_in_an_epoch(spark, tmp_path):
    rows = [(T0, 1, 0, 1.0), (T0, 1, 0, 9.0), (T0, 1, 1, 2.0), (T0, 2, 0, 3.0)]
    stream = _stream(spark, tmp_path, rows, "ts timestamp, node_id long, epoch long, d_noisy double")
    got = _drain(online.first_reports(stream), tmp_path, "first_reports")
    assert sorted((r.node_id, r.epoch) for r in got) == [(1, 0), (1, 1), (2, 0)]


def test_windowed_counts_match_the_batch(spark, tmp_path):
    rows = [(T0 + datetime.timedelta(minutes=25 * k), k + 1, 10) for k in range(6)]
    schema = "ts timestamp, ones long, pairs long"
    want = online.windowed_edges(spark.createDataFrame(rows, schema), 2.0).collect()
    got = _drain(online.windowed_edges(_stream(spark, tmp_path, rows, schema), 2.0), tmp_path, "windowed", "complete")
    assert sorted(map(tuple, got)) == sorted(map(tuple, want)) and sum(r.ones for r in got) == 21


def test_reports_beyond_the_budget_are_refused(spark, tmp_path):
    rows = [(1, e, 1.0) for e in range(4)] + [(2, 0, 2.5), (2, 1, 1.0)]
    schema = "node_id long, epoch long, epsilon double"
    want = {(1, 0): True, (1, 1): True, (1, 2): True, (1, 3): False, (2, 0): True, (2, 1): False}
    batch = online.within_budget(spark.createDataFrame(rows, schema), 3.0)
    assert {(r.node_id, r.epoch): r.accepted for r in batch.collect()} == want
    got = _drain(online.within_budget(_stream(spark, tmp_path, rows, schema), 3.0), tmp_path, "budgets")
    assert {(r.node_id, r.epoch): r.accepted for r in got} == want


def test_sql_functions_agree_with_columns(spark):
    formulas.register(spark)
    row = spark.range(1).select(formulas.debias(F.lit(30.0), 100.0, 2.0).alias("c")).first()
    assert spark.sql("SELECT ldp_debias(30, 100, 2) AS c").first().c == pytest.approx(row.c)
