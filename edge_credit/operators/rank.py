"""Ranks, explanation subgraphs and fidelity measures of any scores by player."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from edge_credit.operators.predict import score_masks


def ranked(scores: DataFrame, rank_by: str = "value", column: str = "phi") -> DataFrame:
    """Adds ``rank`` from 1: by value or by absolute value, ties (to nine places) to the smaller player."""
    key: Column = F.col(column) if rank_by == "value" else F.abs(column)
    return scores.withColumn("rank", F.row_number().over(Window.partitionBy("target").orderBy(F.desc(F.round(key, 9)), "player_id")))


def top_edges(scores: DataFrame, k: int, rank_by: str = "value", column: str = "phi") -> DataFrame:
    return ranked(scores, rank_by, column).where(F.col("rank") <= k)


def explanation(gc: DataFrame, rank: DataFrame, k: int) -> DataFrame:
    """The edges of the ``k`` first players."""
    return gc.join(rank.where(F.col("rank") <= k).select("target", "player_id"), ["target", "player_id"], "left_semi")


def remainder(gc: DataFrame, rank: DataFrame, k: int) -> DataFrame:
    return gc.join(rank.where(F.col("rank") <= k).select("target", "player_id"), ["target", "player_id"], "left_anti")


def sparsify(gc: DataFrame, rank: DataFrame, sparsity: float) -> DataFrame:
    """The edges left when the share ``sparsity`` of the least important players is gone."""
    kept = rank.withColumn("n", F.count(F.lit(1)).over(Window.partitionBy("target"))).where(F.col("rank") <= F.ceil(F.round((1 - sparsity) * F.col("n"), 9)))
    return gc.join(kept.select("target", "player_id"), ["target", "player_id"], "left_semi")


def fidelity(packed: DataFrame, rank: DataFrame, anchors: DataFrame, model, ks: list[int] = (10, 30), sparsities: list[float] = (0.3, 0.6), score: str = "prob") -> DataFrame:
    """``target, measure, setting, value``. plus: change of the score when the top k players go; minus: change when
    the least important share goes. One scoring pass over hand-made masks."""
    lists = rank.groupBy("target").agg(F.sort_array(F.collect_list(F.struct("rank", "player_id"))).alias("r")).select("target", F.col("r.player_id").alias("ranking"))

    def masks(row):
        n, order = int(row.n), np.asarray(row.ranking, int)
        made = []
        for k in ks:
            keep = np.ones(n, bool)
            keep[order[:k]] = False
            made.append((f"plus:{k}", keep))
        for s in sparsities:
            keep = np.zeros(n, bool)
            keep[order[: math.ceil(round((1 - s) * n, 9))]] = True
            made.append((f"minus:{s:g}", keep))
        return made

    scored = score_masks(packed.join(lists, "target"), masks, model, score)
    return scored.join(anchors.select("target", "val_full"), "target").select(
        "target", F.substring_index("setting", ":", 1).alias("measure"), F.substring_index("setting", ":", -1).cast("double").alias("setting"), F.abs(F.col("val_full") - F.col("y_hat")).alias("value")
    )


def efficiency_gap(phi: DataFrame, anchors: DataFrame) -> DataFrame:
    """How far the values are from adding up to what there is to share."""
    total = phi.groupBy("target").agg(F.sum("phi").alias("total"))
    return total.join(anchors, "target").select("target", F.abs(F.col("total") - (F.col("val_full") - F.col("val_empty"))).alias("gap"))


def against_truth(phi: DataFrame, truth: DataFrame, k: int = 10) -> DataFrame:
    """``target, max_error, overlap, rank_corr`` of two score tables."""
    a, b = ranked(phi).withColumnRenamed("rank", "ra"), ranked(truth).withColumnRenamed("rank", "rb").withColumnRenamed("phi", "psi")
    return a.join(b, ["target", "player_id"]).groupBy("target").agg(F.max(F.abs(F.col("phi") - F.col("psi"))).alias("max_error"), (F.sum(((F.col("ra") <= k) & (F.col("rb") <= k)).cast("int")) / F.least(F.lit(k), F.count(F.lit(1)))).alias("overlap"), F.corr("ra", "rb").alias("rank_corr"))
