"""Queries whose SQL twin derives its figures, side by side on the smallest tables; streams on files that are there."""

import duckdb
import pandas as pd
import pytest

from edge_credit import workloads
from edge_credit.streaming import edges as streams

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", ["shard_balance_paired", "coalition_source", "graph_knn10_embeddings_degree", "graph_knn10_embeddings_edges", "stream_daily"])
def test_twin(spark, name):
    got = workloads.queries()[name](spark, SF).toPandas()
    with duckdb.connect() as db:
        for t in ("embeddings", "events"):
            db.execute(f"CREATE VIEW {t} AS FROM '{SF}/{t}.parquet'")
        want = db.execute(workloads.oracle_sql()[name]).df()
    columns = sorted(want.columns)
    assert sorted(got.columns) == columns and len(want)
    pd.testing.assert_frame_equal(*(f[columns].sort_values(columns).reset_index(drop=True) for f in (got, want)), check_dtype=False)


def test_changed_counts_replace_older_ones(spark, tmp_path):
    for i, ids in enumerate([[1, 2], [3], [4, 5]]):
        rows = [(e, f"2024-01-01 0{e}:00:00", 7 + e % 2) for e in ids]
        spark.createDataFrame(rows, "event_id long, ts string, user_id long").selectExpr("event_id", "timestamp(ts) AS ts", "user_id").coalesce(1).write.parquet(str(tmp_path / f"part{i}.parquet"))
    stream = streams.event_stream(spark, str(tmp_path / "part*.parquet"), late="1 day")
    got = streams.latest(streams.tumbling(stream), ["at", "user_id"], "counts").collect()
    assert sorted((r.user_id, r.n) for r in got) == [(7, 2), (8, 3)]
