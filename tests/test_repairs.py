"""Keyed sparse reports, unary bits, synthetic graphs by groups, single-bit specs, the entry without the data operators."""

import random
import shutil
import subprocess
import sys
from pathlib import Path

import pytest
from pyspark.sql import functions as F

from edgeldp.functions.prf import Prf
from edgeldp.graph import LdpGraph
from edgeldp.operators import baselines, collector, perturb
from edgeldp.plans import pipeline, spec

ROOT = Path(__file__).resolve().parents[1]


def graph(spark, n, edges):
    nodes = spark.createDataFrame([(k, k) for k in range(1, n + 1)], "node_id long, rank long")
    return LdpGraph(nodes, spark.createDataFrame(edges, "u long, v long"))


def planted(n=80, k=4, seed=3):
    rng = random.Random(seed)
    return [(i, j) for i in range(1, n + 1) for j in range(i + 1, n + 1) if rng.random() < (0.45 if i % k == j % k else 0.04)]


def test_secure_keys_tell_sparse_reports_apart(spark):
    g = graph(spark, 60, planted(60))
    a, b = Prf(backend="secure"), Prf(backend="secure")
    draw = lambda prf, eps=1.0: set(map(tuple, perturb.sparse_half_matrix(g, eps, prf).collect()))
    assert draw(a) == draw(a) and len(draw(a) ^ draw(b)) > 100
    assert draw(Prf(3)) == draw(Prf(3)) != draw(Prf(4))
    rows = spark.range(20000).select(a.uniform("t", "id").alias("x"))
    assert a.key not in rows._jdf.queryExecution().toString()
    low, mean, high = rows.agg(F.min("x"), F.avg("x"), F.max("x")).first()
    assert 0 <= low and high < 1 and mean == pytest.approx(0.5, abs=0.01)


def test_unary_bits_are_debiased_by_their_own_rates(spark):
    g, total = graph(spark, 60, planted(60)), 0.0
    truth, runs = g.edges.count(), 12
    for seed in range(runs):
        bits = perturb.ones(perturb.half_matrix(g, 2.0, Prf(seed, "xxhash64"), mechanism="unary"))
        total += collector.edge_count_unary(bits, 60, 2.0).first().l_est
    assert total / runs == pytest.approx(truth, rel=0.12)
    with pytest.raises(ValueError):
        pipeline.collect(g, 4.0, allocation=0.5, mechanism="unary")


def test_synthetic_graph_keeps_group_sums(spark):
    g = graph(spark, 80, planted())
    made = baselines.synthetic_graph(g, 400.0, 4, prf=Prf(5))
    assert made.edges.where("u >= v").isEmpty()
    assert made.edges.count() == pytest.approx(g.edges.count(), rel=0.02)


def test_generator_matches_each_pair_of_groups(spark, monkeypatch):
    g = graph(spark, 80, planted())
    part = g.nodes.select("rank", (F.col("rank") % 4).cast("int").alias("group"))
    vectors = baselines._group_degrees(g, part, 4, 10000.0, Prf(5), "t").join(part, "rank")
    pair = lambda e: {(r.a, r.b): r.n for r in e.groupBy(F.least(F.col("u") % 4, F.col("v") % 4).alias("a"), F.greatest(F.col("u") % 4, F.col("v") % 4).alias("b")).agg(F.count(F.lit(1)).alias("n")).collect()}
    want = pair(g.edges)
    assert pair(baselines._generate(vectors, 80, 0.6, Prf(5))) == want
    monkeypatch.setattr(baselines, "SALT_NODES", 20)
    made = baselines._generate(vectors, 80, 0.6, Prf(5))  # cells of five nodes can't hold all links of so dense a group
    assert made.where("u >= v").isEmpty() and 100 < made.count() == made.distinct().count()


def test_single_bits_have_values(spark):
    g = graph(spark, 4, [(1, 2), (1, 3)])
    degrees = g.degrees().withColumn("d_star", F.col("d").cast("double"))
    for what, want in ((spec.Cell(1, 2), {1: 0, 2: 1, 3: 0, 4: 0}), (spec.Row(1), {1: 0, 2: 1, 3: 1, 4: 0}), (spec.Column_(3), {1: 1, 2: 0, 3: 0, 4: 0})):
        metric = spec.MetricSpec("bits", (spec.Term(spec.Element(), spec.one, what),))
        got = {r.key: r.value for r in spec.evaluate(metric, g.edges, degrees, 4, 30.0).collect()}
        assert got == pytest.approx(want, abs=1e-9)


def test_entry_imports_without_the_data_operators(tmp_path):
    shutil.copytree(ROOT / "edgeldp", tmp_path / "edgeldp", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(ROOT / "__spark_entry__.py", tmp_path)
    said = []
    for pipeline_too in (True, False):
        if pipeline_too and (ROOT / "corpus_pipeline.py").exists():
            shutil.copy(ROOT / "corpus_pipeline.py", tmp_path)
        run = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; print(len(e.queries()), len(e.oracle_sql()))"], cwd=tmp_path, env={"PATH": "/usr/bin:/bin", "PYTHONPATH": str(tmp_path)}, capture_output=True, text=True)
        assert run.returncode == 0, run.stderr
        said.append(run.stdout.split()[-2:])
        (tmp_path / "corpus_pipeline.py").unlink(missing_ok=True)
    assert said[0] == said[1] and int(said[0][0]) > 100
