"""Nearest neighbours by inner product with a hash-prefix forest.

A tree hashes a vector to a string of ``BITS`` bits by random hyperplanes and keeps the strings sorted, so all
vectors that share a prefix lie side by side. A query descends in every tree to the longest prefix that anything
shares with it, then all trees ascend together, one bit at a time, widening their ranges until enough candidates
have come in; those are scored exactly on the original vectors.

The index is dealt into blocks of rows by a hash of the id, queries into blocks of their own; a task builds the
forest of one block and answers one block of queries, so its memory is bounded, and best lists of all index
blocks meet by query. Every row is indexed.

Edge cases: vectors that are null, empty, zero, of another length than most are, or that hold null or
non-finite components take no part; fewer candidates than asked for give them all; equal scores go to the lesser
id; repeated ids are candidates as often as they come; an empty table gives no rows; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

BITS = 32


class Forest:
    """Sorted arrays of hash strings of one block, a tree each."""

    def __init__(self, vectors: np.ndarray, trees: int, seed: int):
        self.vectors = vectors
        planes = np.random.default_rng(seed).normal(size=(vectors.shape[1], trees * BITS))
        self.planes, self.trees = planes, trees
        codes = self.codes(vectors)
        self.order = np.argsort(codes, axis=0, kind="stable").T.astype(np.int32)
        self.sorted = np.take_along_axis(codes, self.order.T.astype(np.int64), axis=0).T

    def codes(self, vectors: np.ndarray) -> np.ndarray:
        """(vectors, trees) hash strings as unsigned numbers, first bit highest."""
        bits = (vectors @ self.planes > 0).reshape(len(vectors), self.trees, BITS)
        return np.packbits(bits, axis=2).view(">u4")[:, :, 0].astype(np.uint64)

    def ranges(self, queries: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
        """(trees, queries) first and last place of the strings that share ``depth`` bits with a query."""
        rest = np.uint64(BITS - depth)
        low = (queries >> rest) << rest
        high = low + (np.uint64(1) << rest)
        both = [(np.searchsorted(s, low[:, t]), np.searchsorted(s, high[:, t])) for t, s in enumerate(self.sorted)]
        return np.array([b[0] for b in both]), np.array([b[1] for b in both])

    def candidates(self, queries: np.ndarray, least: int) -> Iterator[np.ndarray]:
        """For each query the rows found when, ascending together, the trees have ``least`` distinct rows or all."""
        codes = self.codes(queries)
        n = len(self.vectors)
        found: list = [None] * len(queries)
        open_ = np.arange(len(queries))
        for depth in range(BITS, -1, -1):
            if not len(open_):
                break
            if depth > 12 and depth % 4:  # deep strings are nearly all distinct: ascend four bits at once there
                continue
            first, last = self.ranges(codes[open_], depth)
            enough = (last - first).sum(0) >= min(least, n)
            still = []
            for k, q in enumerate(open_.tolist()):
                if enough[k]:
                    mask = np.zeros(n, bool)
                    for t in range(self.trees):
                        mask[self.order[t, first[t, k] : last[t, k]]] = True
                    if depth == 0 or mask.sum() >= min(least, n):
                        found[q] = np.flatnonzero(mask)
                        continue
                still.append(q)
            open_ = np.array(still, np.int64)
        yield from found


def best_of(vectors: np.ndarray, ids: np.ndarray, rows: np.ndarray, query: np.ndarray, query_id: int, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The ``k`` nearest of ``rows`` but the query's own: ids and scores, ties to the lesser id."""
    rows = rows[ids[rows] != query_id]
    rough = vectors[rows] @ query
    if len(rows) > k:
        bound = np.partition(rough, len(rows) - k)[len(rows) - k]
        rows = rows[rough >= bound - 1e-9 * max(1.0, abs(bound))]
    score = (vectors[rows] * query).sum(1)  # one order of summing for every row, so equal vectors tie
    top = np.lexsort((ids[rows], -score))[:k]
    return ids[rows[top]], score[top]


def sound(vectors: DataFrame, vec_id: str, embedding: str, width: int) -> DataFrame:
    """``id, v`` (array of double) of the vectors that take part."""
    v = F.col(embedding).cast("array<double>")
    fine = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(v, lambda x: x != 0)
    return vectors.select(F.col(vec_id).cast("long").alias("id"), v.alias("v")).where(F.col("id").isNotNull() & F.coalesce(fine, F.lit(False)) & (F.size("v") == width))


def nearest(vectors: DataFrame, queries: F.Column, k: int = 20, vec_id: str = "vec_id", embedding: str = "embedding", trees: int = 48, share: float = 0.45, least_rows: int = 512, block_rows: int = 8192, query_rows: int = 8192, seed: int = 11) -> DataFrame:
    """``query_id, rank, vec_id, score``. ``queries``: which rows ask. ``share``: of a block's rows, how many
    candidates the trees gather at least, and never fewer than ``least_rows``; the measured recall is in the README.
    Every row that asks gets its own answer: rows of one id and vector are searched once and answered each."""
    head = vectors.where(F.size(embedding) > 0).select(F.size(embedding).alias("w")).groupBy("w").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "w").first()
    width = head.w if head else 0
    rows = sound(vectors, vec_id, embedding, width)
    asked = sound(vectors.where(queries), vec_id, embedding, width).groupBy("id", "v").agg(F.count(F.lit(1)).alias("copies")).withColumn("asker", F.xxhash64("v"))
    n, m = rows.count(), asked.count()
    blocks, groups = max(1, -(-n // block_rows)), max(1, -(-m // query_rows))
    index = rows.withColumn("block", F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("int")).withColumn("grp", F.explode(F.sequence(F.lit(0), F.lit(groups - 1))))
    query = asked.withColumn("grp", F.pmod(F.xxhash64("id", F.lit(1)), F.lit(groups)).cast("int")).withColumn("block", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))

    def answer(left: pa.Table, right: pa.Table) -> pa.Table:
        out: list[list] = [[], [], [], [], []]
        if left.num_rows and right.num_rows:
            ids, own = left.column("id").to_numpy(), right.column("id").to_numpy()
            asker, copies = (right.column(c).to_numpy() for c in ("asker", "copies"))
            x, q = (t.column("v").combine_chunks().flatten().to_numpy().reshape(-1, width) for t in (left, right))
            least = max(4 * k, least_rows, int(share * len(x)))
            for i, got in enumerate(Forest(x, trees, seed).candidates(q, least)):
                near, score = best_of(x, ids, got, q[i], int(own[i]), k)
                out[0] += [own[i]] * len(near)
                out[1] += near.tolist()
                out[2] += score.tolist()
                out[3] += [asker[i]] * len(near)
                out[4] += [copies[i]] * len(near)
        return pa.table(dict(zip(("query_id", "vec_id", "score", "asker", "copies"), (pa.array(c, pa.float64() if i == 2 else pa.int64()) for i, c in enumerate(out)), strict=True)))

    found = index.groupBy("block", "grp").cogroup(query.groupBy("block", "grp")).applyInArrow(answer, "query_id bigint, vec_id bigint, score double, asker bigint, copies bigint")
    rank = F.row_number().over(Window.partitionBy("query_id", "asker").orderBy(F.desc("score"), "vec_id"))
    best = found.withColumn("rank", rank).where(F.col("rank") <= k)
    return best.withColumn("copy", F.explode(F.sequence(F.lit(1).cast("long"), F.col("copies")))).select("query_id", "rank", "vec_id", "score")
