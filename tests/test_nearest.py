"""Nearest vectors by cosine against SQL: copies, ties, rows without a length, several blocks and batches."""

import duckdb
import numpy as np

from edge_credit import workloads
from edge_credit.sources import nearest


def test_neighbours_with_copies_and_idle_rows(spark, tmp_path):
    r = np.random.default_rng(4)
    base = r.normal(size=(300, 64)).round(3)
    rows = [(i, [float(x) for x in base[i % 300 if i < 500 else 7]]) for i in range(540)] + [(900, [0.0] * 64), (901, None)]
    spark.createDataFrame(rows, "vec_id long, embedding array<double>").coalesce(1).write.parquet(str(tmp_path / "embeddings.parquet"))
    got = {(x.src, x.dst) for x in workloads.queries()["graph_knn10_embeddings_edges"](spark, str(tmp_path)).collect()}
    with duckdb.connect() as db:
        db.execute(f"CREATE VIEW embeddings AS SELECT * FROM '{tmp_path}/embeddings.parquet/*.parquet' WHERE vec_id < 900")
        want = set(db.execute(f"{workloads.KNN} SELECT src, dst FROM nn").fetchall())
    assert got == want and len(want) == 5400


def test_blocks_and_batches_agree_with_all_pairs(monkeypatch):
    monkeypatch.setattr(nearest, "ROWS", 64)
    v = np.random.default_rng(5).normal(size=(700, 8))
    best = nearest.Best(np.arange(700), v, 11)
    for at in range(0, 700, 90):
        best.meet(np.arange(at, min(700, at + 90)), v[at : at + 90])
    best.trim()
    length = np.sqrt((v * v).sum(1))
    sims = v @ v.T / length[:, None] / length[None]
    for i in range(700):
        assert set(best.other[best.row == i]) == set(np.argsort(-sims[i])[:11])
