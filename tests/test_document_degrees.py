"""Degrees of documents without their edges."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from edgeldp.sources import builders


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.mark.parametrize("most", [2, 4, 50])
def test_degrees_of_documents_without_edges(spark, monkeypatch, most):
    """F20."""
    monkeypatch.setattr(builders, "LINE_DOCS", most)
    rng = np.random.default_rng(3)
    line = [f"line number {k} that is long enough" for k in range(40)]
    texts = [(i, "\n".join(line[int(k)] for k in rng.zipf(1.4, rng.integers(0, 5)) % 40)) for i in range(120)]
    texts += [(500 + i, "\n".join(line[:2])) for i in range(9)] + [(600, None), (601, ""), (602, "short\nshort"), (700, line[30]), (None, line[0])]
    docs = spark.createDataFrame(texts, "doc_id long, text string")
    g = builders.line_graph(docs)
    got = builders.line_degrees(docs)
    assert rows(got) == rows(g.nodes.join(g.degrees(), "rank").select("node_id", "rank", "d"))
    of = {i: {x for x in (t or "").split("\n") if len(x) >= 20} for i, t in texts if i is not None}
    assert {r.node_id: r.d for r in got.collect()} == {i: sum(j != i and bool(of[i] & of[j]) for j in of) for i in of}


def test_document_edges_are_not_made(spark, monkeypatch):
    """there may be as many as the square of the documents."""
    from edgeldp.queries import collection

    monkeypatch.setattr(builders, "line_graph", None)
    found = collection.graph_document_all(spark, "/root/testdata/sf0.001")
    assert found.count() == 200 and found.agg(F.sum("d")).first()[0] % 2 == 0
