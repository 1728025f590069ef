"""Degrees of sharing graphs, counted without edges, against the edges."""

import random

import pytest

from edge_credit.sources import degrees, graphs


def counted(edges):
    into = {}
    for r in edges.collect():
        into[r.dst] = into.get(r.dst, 0) + 1
    return into


@pytest.mark.parametrize("many", [0, 3, 100])
def test_degrees_are_those_of_the_edges(spark, monkeypatch, many):
    monkeypatch.setattr(degrees, "MANY", many)
    r = random.Random(3)
    rows = [(f"k{int(r.random() ** 3 * 30)}", n) for n in range(60) for _ in range(r.randint(0, 4))] + [(k, n) for n in range(60, 75) for k in ("k1", "k9")] + [("alone", 99), (None, 5), (None, 6), ("k1", None)]
    pairs = spark.createDataFrame(rows, "key string, node long")
    got = {x.node_id: x.in_degree for x in degrees.shared_degree(pairs, "key", "node").collect()}
    assert got == counted(graphs.sharing(pairs, "key", "node")) and len(got) > 60


def test_copies_of_documents_make_no_edges(spark, tmp_path):
    """20,000 documents with one line: 400 million edges, which the count must not make."""
    from edge_credit import workloads

    spark.range(20_000).selectExpr("id AS doc_id", "'a line that each of these documents has' AS text").write.parquet(str(tmp_path / "documents.parquet"))
    got = workloads.queries()["graph_doc_every_shared_line_degree"](spark, str(tmp_path))
    assert got.where("in_degree = 19999").count() == 20_000
