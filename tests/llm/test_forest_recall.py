"""Recall of the forest as the query runs it, on tables well above its floor of candidates."""

import os

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
import pytest

from edge_credit.llm import entry


@pytest.mark.parametrize("rows", [2_000, 18_000])
def test_recall_of_the_query(spark, tmp_path, rows):
    x = np.random.default_rng(rows).normal(size=(rows, 64)).astype(np.float32)
    table = pa.table({"vec_id": np.arange(rows), "embedding": pa.array(list(x), pa.list_(pa.float32()))})
    pq.write_table(table, os.path.join(tmp_path, "embeddings.parquet"))
    got = {}
    for r in entry.op8_neighbours(spark, str(tmp_path)).collect():
        got.setdefault(r.query_id, set()).add(r.vec_id)
    asked = np.arange(0, rows, 20)
    assert sorted(got) == asked.tolist()
    score = x[asked].astype(float) @ x.astype(float).T
    score[np.arange(len(asked)), asked] = -np.inf
    best = np.argsort(-score, axis=1)[:, :20]
    recall = np.mean([len(got[q] & set(b.tolist())) / 20 for q, b in zip(asked.tolist(), best, strict=True)])
    print(f"recall at {rows} rows: {recall:.4f}")
    assert recall >= 0.9
