"""Plans of coalitions: which pairs each task draws and scores. A plan is seeds and ranges, never the masks."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from edge_credit.functions import kernel
from edge_credit.operators.receptive import portable_draw


def plan(packed: DataFrame, k: int | None, shards: int, policy: str = "proportional", paired: bool = True) -> DataFrame:
    """``packed`` with ``k, first, last, shard`` for each shard: whole pairs, as equal as can be, so every shard
    scores the same number of rows and of edges. ``k`` None: four rows a player, 40 at least."""
    rows = F.lit(k).cast("long") if k else F.greatest(F.col("n") * 4, F.lit(40)).cast("long")
    pairs = F.expr("shiftleft(1L, n) - 2") if policy == "exhaustive" else F.expr("(k + 1) div 2") if paired else F.col("k")
    sized = packed.withColumn("k", rows).withColumn("pairs", pairs)
    dealt = sized.withColumn("shard", F.explode(F.sequence(F.lit(0), F.least(F.lit(shards), F.greatest(F.col("pairs"), F.lit(1))).cast("int") - 1)))
    width = F.least(F.lit(shards), F.greatest(F.col("pairs"), F.lit(1)))
    return dealt.withColumn("first", F.expr("0L") + F.floor(F.col("shard") * F.col("pairs") / width)).withColumn("last", F.floor((F.col("shard") + 1) * F.col("pairs") / width)).drop("pairs")


def one_field(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(1).select(F.lit(0).cast("long").alias("target"), F.lit(n).cast("long").alias("n"))


def field_quota(sized: DataFrame, k: int) -> DataFrame:
    """``target, n, size, pairs``: complementary pairs of each size class of every field in ``sized`` (target, n), in
    SQL alone. The remainder goes to the largest fractions."""
    sizes = sized.where("n > 1").select("target", "n", F.explode(F.expr("sequence(1, int(n div 2))")).alias("size"))
    every = Window.partitionBy("target")
    weight = F.when(F.col("size") * 2 == F.col("n"), 1.0).otherwise(2.0) / (F.col("size") * (F.col("n") - F.col("size")))
    weighed = sizes.withColumn("weight", weight)
    exact = weighed.withColumn("exact", F.col("weight") / F.sum("weight").over(every) * ((k + 1) // 2)).withColumn("whole", F.floor(F.col("exact") + 1e-9).cast("int"))
    rank = F.row_number().over(every.orderBy(F.desc(F.round(F.col("exact") - F.col("whole"), 9) + 0.0), "size"))
    left = F.lit((k + 1) // 2) - F.sum("whole").over(every)
    return exact.select("target", "n", "size", (F.col("whole") + (rank <= left).cast("int")).cast("bigint").alias("pairs"))


def field_balance(sized: DataFrame, k: int, shards: int, how: str = "paired") -> DataFrame:
    """``target, shard, rows, edges`` of each field's paired plan, or of rows dealt out in the order of their sizes."""
    pairs = field_quota(sized, k).where("pairs > 0").select("target", "n", "size", F.explode(F.sequence(F.lit(1).cast("long"), F.col("pairs"))).alias("i"))
    order = Window.partitionBy("target").orderBy("size", "i")
    if how == "paired":
        dealt = pairs.withColumn("shard", F.pmod(F.row_number().over(order) - 1, F.lit(shards)))
        return dealt.groupBy("target", "shard").agg((F.count(F.lit(1)) * 2).alias("rows"), F.sum(F.col("n").cast("bigint")).alias("edges"))
    both = pairs.select("target", "i", F.explode(F.array(F.col("size").cast("long"), F.col("n") - F.col("size"))).alias("size"))
    return both.withColumn("shard", F.ntile(shards).over(order) - 1).groupBy("target", "shard").agg(F.count(F.lit(1)).alias("rows"), F.sum(F.col("size").cast("bigint")).alias("edges"))


def size_quota(spark: SparkSession, n: int, k: int) -> DataFrame:
    """``size, pairs`` of one field of ``n`` players."""
    return field_quota(one_field(spark, n), k).select("size", "pairs")


def shard_balance(spark: SparkSession, n: int, k: int, shards: int, how: str = "paired") -> DataFrame:
    """``shard, rows, edges`` of one field of ``n`` players."""
    return field_balance(one_field(spark, n), k, shards, how).select("shard", "rows", "edges")


def masks_long(gc: DataFrame, rows: int, seed: int = 1) -> DataFrame:
    """``target, pair_id, side, edge_ix, bit``: the mask matrix in long form from draws that SQL repeats exactly.
    Pair p has size 1 + p mod (n - 1); its members are the edges with the least draws; side 1 is the complement."""
    n = F.count(F.lit(1)).over(Window.partitionBy("target"))
    wide = gc.select("target", "edge_ix").withColumn("n", n).where("n > 1").withColumn("pair_id", F.explode(F.sequence(F.lit(0), F.lit(rows // 2 - 1))))
    draw = portable_draw(F.col("target"), F.col("pair_id"), F.col("edge_ix"), seed)
    rank = F.row_number().over(Window.partitionBy("target", "pair_id").orderBy(draw, "edge_ix"))
    drawn = wide.withColumn("bit", (rank <= 1 + F.pmod(F.col("pair_id"), F.col("n") - 1)).cast("int"))
    return drawn.select("target", "pair_id", F.explode(F.array(F.lit(0), F.lit(1))).alias("side"), "edge_ix", "bit").withColumn("bit", F.when(F.col("side") == 0, F.col("bit")).otherwise(1 - F.col("bit")))


def kernel_table(sized: DataFrame) -> DataFrame:
    """``target, size, mass, weight`` of the fields in ``sized`` (target, n): share of each size under the kernel, and
    the weight of one coalition of it."""

    def work(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for target, n in zip(batch["target"], batch["n"], strict=True):
                yield pd.DataFrame({"target": target, "size": range(1, n), "mass": kernel.size_mass(n), "weight": [kernel.kernel_weight(n, s) for s in range(1, n)]})

    return sized.where("n > 1").select("target", "n").mapInPandas(work, "target bigint, size int, mass double, weight double")
