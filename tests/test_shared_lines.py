"""Lines that very many documents share."""

from edge_credit import workloads


def test_a_line_of_many_documents_links_them(spark, tmp_path):
    rows = [(i, "A line that every document of this table has") for i in range(205)] + [(900, "one that no other document has at all")]
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    got = workloads.queries()["graph_doc_every_shared_line_degree"](spark, str(tmp_path)).collect()
    assert {r.node_id: r.in_degree for r in got} == {i: 204 for i in range(205)}
    assert workloads.queries()["graph_doc_shared_line_degree"](spark, str(tmp_path)).count() == 0
