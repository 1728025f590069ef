"""Plans of the fields that the events give: quotas, kernel, shard balance and the data source against their SQL."""

import duckdb
import pandas as pd
import pytest

from edge_credit import workloads
from edge_credit.functions import kernel

PLANS = ["size_quota_n30", "kernel_weights", "shard_balance_paired", "shard_balance_sequential", "coalition_source"]


@pytest.mark.parametrize("name", PLANS)
def test_plans_follow_the_events(spark, sf_dir, name):
    got = workloads.queries()[name](spark, sf_dir).toPandas()
    with duckdb.connect() as db:
        db.execute(f"CREATE VIEW events AS FROM '{sf_dir}/events.parquet'")
        want = db.execute(workloads.oracle_sql()[name]).df()
    columns = sorted(want.columns)
    assert "target" in got.columns and got["target"].nunique() == workloads.TARGETS
    pd.testing.assert_frame_equal(*(f[columns].sort_values(columns).reset_index(drop=True) for f in (got, want)), check_dtype=False)


def test_quota_of_each_field(spark, sf_dir):
    sizes = {r.target: r.n for r in workloads.field_sizes(spark, sf_dir).collect()}
    got = workloads.queries()["size_quota_n30"](spark, sf_dir).toPandas().sort_values(["target", "size"])
    assert {t: g["pairs"].tolist() for t, g in got.groupby("target")} == {t: kernel.pair_quota(n, 25000).tolist() for t, n in sizes.items()}
