"""All vectors' nearest by cosine, exactly: blocks of queries, candidates streamed past them.

Equal vectors are one class, so copies are scored once; of a class the ``k`` + 1 least ids are enough for any answer. A
task holds one block of classes as queries and lets all classes pass in batches: products in single precision pick what
may come among the ``k`` + 1 best, within a margin above their rounding, and only that is scored in double precision,
term by term as SQL does. Null vectors and those without a length (zero, null or non-finite components) take no part.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Classes of a block at most, queries and candidates that are multiplied at once.
BLOCK, ROWS, COLUMNS = 65_536, 1024, 4096
#: Above the rounding of a product of two unit vectors in single precision.
MARGIN = 1e-4


def dots(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Inner products of rows, summed in order."""
    out = np.zeros(len(a))
    for i in range(a.shape[1]):
        out += a[:, i] * b[:, i]
    return out


class Best:
    """The classes that may be among the ``keep`` nearest of each query, with their scores; ties at the end stay."""

    def __init__(self, ids: np.ndarray, v: np.ndarray, keep: int):
        self.ids, self.v, self.keep = ids, v, keep
        self.length = np.sqrt(dots(v, v))
        self.unit = (v / self.length[:, None]).astype(np.float32)
        self.least = np.full(len(ids), -np.inf)
        self.row, self.other, self.sim = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)

    def meet(self, ids: np.ndarray, v: np.ndarray) -> None:
        length = np.sqrt(dots(v, v))
        unit = (v / length[:, None]).astype(np.float32)
        for at in range(0, len(self.ids), ROWS):
            rough = self.unit[at : at + ROWS] @ unit.T
            floor = self.least[at : at + ROWS]
            if len(ids) > self.keep:  # what a batch's own best leave behind needs no second look
                own = np.partition(rough, len(ids) - self.keep, axis=1)[:, len(ids) - self.keep] if np.isneginf(floor).any() else -np.inf
                floor = np.maximum(floor, own)
            q, c = np.nonzero(rough >= (floor - MARGIN)[:, None].astype(np.float32))
            q += at
            for i in range(0, len(q), 1 << 18):
                a, b = q[i : i + (1 << 18)], c[i : i + (1 << 18)]
                self.add(a, ids[b], dots(self.v[a], v[b]) / self.length[a] / length[b])

    def add(self, row: np.ndarray, other: np.ndarray, sim: np.ndarray) -> None:
        self.row, self.other, self.sim = np.concatenate([self.row, row]), np.concatenate([self.other, other]), np.concatenate([self.sim, sim])
        if len(self.row) > 4 * self.keep * len(self.ids) + (1 << 18):
            self.trim()

    def trim(self) -> None:
        order = np.lexsort((-self.sim, self.row))
        self.row, self.other, self.sim = self.row[order], self.other[order], self.sim[order]
        first = np.searchsorted(self.row, np.arange(len(self.ids)))
        count = np.diff(np.append(first, len(self.row)))
        full = np.flatnonzero(count >= self.keep)
        self.least[full] = self.sim[first[full] + self.keep - 1]
        stay = self.sim >= self.least[self.row]
        self.row, self.other, self.sim = self.row[stay], self.other[stay], self.sim[stay]


def usable(vectors: DataFrame) -> DataFrame:
    """The vectors that take part."""
    whole = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists("v", lambda x: x != 0)
    return vectors.where(F.col("v").isNotNull() & whole)


def nearest_pairs(vectors: DataFrame, k: int, asked: DataFrame | None = None) -> DataFrame:
    """``src, dst``: the ``k`` nearest ``src`` of each ``dst`` in ``vectors`` (vec_id, v array<double>), ties to the
    smaller id. With ``asked`` (vec_id), for those ``dst`` alone, among all vectors: the candidates are then dealt to the
    tasks, each finds its own best, and the best of those are taken."""
    rows = usable(vectors)
    classes = rows.groupBy("v").agg(F.min("vec_id").alias("cid"), F.sort_array(F.collect_list("vec_id")).alias("ids")).persist()
    wanted = classes if asked is None else classes.join(classes.select("cid", F.explode("ids").alias("vec_id")).join(asked, "vec_id", "left_semi"), "cid", "left_semi")
    n = wanted.count()
    tasks = vectors.sparkSession.sparkContext.defaultParallelism
    blocks = max(1, -(-n // BLOCK), min(tasks, n // ROWS))
    parts = 1 if asked is None else max(1, tasks // blocks)
    own = F.pmod(F.xxhash64("cid"), F.lit(blocks)).cast("int")
    part = F.pmod(F.xxhash64("cid", F.lit(1)), F.lit(parts)).cast("int")
    queries = wanted.select(F.explode(F.transform(F.sequence(F.lit(0), F.lit(parts - 1)), lambda p: p * blocks + own)).alias("block"), F.lit(0).alias("kind"), "cid", "v")
    others = classes.select(F.explode(F.transform(F.sequence(F.lit(0), F.lit(blocks - 1)), lambda b: part * blocks + b)).alias("block"), F.lit(1).alias("kind"), "cid", "v")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, best = [], None
        for batch in batches:
            v = batch.column("v").flatten().to_numpy().reshape(batch.num_rows, -1) if batch.num_rows else np.zeros((0, 0))
            ids, kind = batch.column("cid").to_numpy(), batch.column("kind").to_numpy()
            asks = int(np.searchsorted(kind, 1))
            if asks:
                held.append((ids[:asks], v[:asks]))
            if asks < len(ids) and held:
                best = best or Best(np.concatenate([h[0] for h in held]), np.concatenate([h[1] for h in held]), k + 1)
                for at in range(asks, len(ids), COLUMNS):
                    best.meet(ids[at : at + COLUMNS], v[at : at + COLUMNS])
                best.trim()
        if best is not None:
            for at in range(0, len(best.row), 1 << 16):
                some = slice(at, at + (1 << 16))
                yield pa.RecordBatch.from_arrays([pa.array(best.ids[best.row[some]]), pa.array(best.other[some]), pa.array(best.sim[some])], ["dst_class", "src_class", "sim"])

    dealt = queries.unionByName(others).repartitionById(blocks * parts, "block").sortWithinPartitions("kind")
    near = dealt.mapInArrow(work, "dst_class bigint, src_class bigint, sim double")
    few = classes.select(F.col("cid").alias("src_class"), F.explode(F.slice("ids", 1, k + 1)).alias("src"))
    order = F.row_number().over(Window.partitionBy("dst_class").orderBy(F.desc("sim"), "src"))
    lists = near.join(few, "src_class").withColumn("r", order).where(F.col("r") <= k + 1).drop("r")
    members = classes.select(F.col("cid").alias("dst_class"), F.explode("ids").alias("dst"))
    members = members if asked is None else members.join(asked.select(F.col("vec_id").alias("dst")), "dst", "left_semi")
    rank = F.row_number().over(Window.partitionBy("dst").orderBy(F.desc("sim"), "src"))
    return lists.join(members, "dst_class").where("src <> dst").withColumn("r", rank).where(F.col("r") <= k).select("src", "dst")
