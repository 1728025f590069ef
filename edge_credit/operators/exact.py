"""Exact Shapley values: by enumeration of small games, and in closed form for the sum model, in joins alone."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edge_credit.functions.models import anchors as anchors_of
from edge_credit.functions.models import value
from edge_credit.operators.predict import graph_of, per_row
from edge_credit.operators.solve import PHI


def game_table(packed: DataFrame, model, score: str = "prob", most: int = 14) -> DataFrame:
    """``target, n, mask, val`` of all 2**n coalitions of the targets with at most ``most`` players."""

    def work(row):
        g, n = graph_of(row), int(row.n)
        bits = (np.arange(2**n)[:, None] >> np.arange(n) & 1).astype(bool)
        cls = anchors_of(model, g, score)[0]
        yield {"target": row.target, "n": n, "mask": np.arange(2**n), "val": value(model, g, bits, cls, score)}

    return per_row(packed.where(F.col("n") <= most), work, "target bigint, n int, mask bigint, val double")


def shapley_enumerate(game: DataFrame) -> DataFrame:
    """Shapley's definition over a game table: each coalition without a player meets the one with it."""
    without = game.select("target", "n", "mask", "val", F.explode(F.sequence(F.lit(0), F.col("n") - 1)).alias("player_id")).where(F.expr("(shiftright(mask, player_id) & 1) = 0"))
    joined = without.withColumn("grown", F.expr("mask + shiftleft(1L, player_id)")).join(game.select("target", F.col("mask").alias("grown"), F.col("val").alias("more")), ["target", "grown"])
    size = F.bit_count("mask")
    share = F.factorial(size.cast("int")) * F.factorial((F.col("n") - size - 1).cast("int")) / F.factorial("n")
    return joined.groupBy("target", "player_id").agg(F.sum(share * (F.col("more") - F.col("val"))).alias("phi"))


def shapley_walks(gc: DataFrame, nodes: DataFrame) -> DataFrame:
    """Closed form of the two-layer sum model: each backward walk from the target gives the feature at its end to
    the distinct players it uses, in equal parts. ``gc`` with ``player_id``; one result row a player."""
    e = gc.select("target", "src", "dst", "player_id")
    x = nodes.select(F.col("node_id").alias("src"), F.col("x")[0].alias("x0"))
    near = e.where("dst = target").join(x, "src")
    once = near.select("target", "player_id", (F.col("x0") * 2).alias("part"))  # the other step stays in place
    last = e.where("dst = target").select("target", F.col("src").alias("dst"), F.col("player_id").alias("last_player"))
    walks = e.join(last, ["target", "dst"]).join(x, "src")
    same = F.col("player_id") == F.col("last_player")
    both = walks.select("target", F.explode(F.when(same, F.array(F.struct("player_id", F.col("x0").alias("part")))).otherwise(F.array(F.struct("player_id", (F.col("x0") / 2).alias("part")), F.struct(F.col("last_player").alias("player_id"), (F.col("x0") / 2).alias("part"))))).alias("p")).select("target", "p.player_id", "p.part")
    zero = e.select("target", "player_id", F.lit(0.0).alias("part"))
    return once.unionByName(both).unionByName(zero).groupBy("target", "player_id").agg(F.sum("part").alias("phi"))


def exact_small(n: int, val) -> np.ndarray:
    """Shapley values of a small game given as a function of a bit mask; the tests' yardstick."""
    from math import factorial

    phi = np.zeros(n)
    for mask in range(2**n):
        s = bin(mask).count("1")
        for j in range(n):
            if not mask >> j & 1:
                phi[j] += factorial(s) * factorial(n - s - 1) / factorial(n) * (val(mask | 1 << j) - val(mask))
    return phi
