"""Connected groups of a link table by alternating large-star and small-star steps, in DataFrame joins.

Each step hangs nodes on the least neighbour they have; the number of rounds grows with the logarithm of the
number of nodes, and each round is written to the shared folder. Nothing but two numbers reaches the driver. Links
that are few (``support.SMALL_KEYS`` rows at most, counted first) are joined by a union-find in one task instead.

Edge cases: links of a node with itself and repeated links count for nothing, so a node that has no other link is
not named; null ends must not come in; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edge_credit.llm.support import cut, few, frugal


def joined_at_once(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Union-find over the links of one task; the least node of a group is its root."""
    up: dict = {}

    def top(n):
        while up.setdefault(n, n) != n:
            up[n] = up[up[n]]
            n = up[n]
        return n

    kind = None
    for batch in batches:
        kind = batch.schema.field(0).type
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            a, b = sorted((top(a), top(b)))
            up[b] = a
    nodes = list(up)
    for at in range(0, len(nodes), 65536):
        part = nodes[at : at + 65536]
        yield pa.RecordBatch.from_arrays([pa.array(part, kind), pa.array([top(n) for n in part], kind)], ["node", "root"])


def star_step(links: DataFrame, large: bool) -> DataFrame:
    """``links`` (hi, lo) with hi > lo. Large: every greater neighbour moves to the least one; small: every lesser."""
    if large:
        near = links.selectExpr("lo as node", "hi as other").unionByName(links.selectExpr("hi as node", "lo as other"))
        least = near.groupBy("node").agg(F.least(F.min("other"), F.first("node")).alias("root"))
        moved = links.selectExpr("lo as node", "hi as other").join(least, "node").selectExpr("other as hi", "root as lo")
    else:
        least = links.groupBy("hi").agg(F.min("lo").alias("root"))
        joined = links.join(least, "hi")
        moved = joined.selectExpr("lo as hi", "root as lo").unionByName(least.selectExpr("hi", "root as lo"))
    return moved.where("hi > lo").distinct()


def components(links: DataFrame, left: str = "a", right: str = "b", most: int = 60) -> DataFrame:
    """``node, root``: for every node of a link, the least node that links reach. Nodes are of any ordered type."""
    now = cut(links.select(F.greatest(left, right).alias("hi"), F.least(left, right).alias("lo")).where("hi > lo").distinct())
    if now.isEmpty():
        return now.selectExpr("hi as node", "lo as root")
    if few(now):  # so few, which were counted, that one task joins them in memory
        found = now.coalesce(1).mapInArrow(frugal(joined_at_once), now.selectExpr("hi as node", "lo as root").schema)
        return cut(found)
    state = None
    for _ in range(most):
        now = cut(star_step(star_step(now, True), False))
        row = now.agg(F.count(F.lit(1)).alias("n"), F.bit_xor(F.xxhash64("hi", "lo")).alias("x")).first()
        if state == (row.n, row.x):
            break
        state = (row.n, row.x)
    else:
        raise RuntimeError(f"links did not settle in {most} rounds")
    return now.selectExpr("hi as node", "lo as root").unionByName(now.selectExpr("lo as node", "lo as root").distinct())
