"""Graph layers as joins and aggregates, for whole graphs: the sum model and a mean-normalised convolution."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def sum_layers(edges: DataFrame, states: DataFrame, layers: int = 2) -> DataFrame:
    """``node_id, h``: each layer adds the states of all senders. ``states``: node_id, h."""
    for _ in range(layers):
        came = edges.join(states.select(F.col("node_id").alias("src"), F.col("h").alias("m")), "src").groupBy("dst").agg(F.sum("m").alias("m"))
        states = states.join(came.withColumnRenamed("dst", "node_id"), "node_id", "left").select("node_id", (F.col("h") + F.coalesce("m", F.lit(0.0))).alias("h"))
    return states


def convolution(edges: DataFrame, states: DataFrame, weights: list[list[float]], relu: bool) -> DataFrame:
    """``node_id, h`` (array): mean over self and senders, times ``weights`` (inputs x outputs)."""
    width = len(weights)
    sent = edges.join(states.select(F.col("node_id").alias("src"), F.col("h").alias("m")), "src")
    came = sent.groupBy(F.col("dst").alias("node_id")).agg(F.count(F.lit(1)).alias("deg"), *[F.sum(F.col("m")[i]).alias(f"m{i}") for i in range(width)])
    joined = states.join(came, "node_id", "left")
    mean = [(F.col("h")[i] + F.coalesce(f"m{i}", F.lit(0.0))) / (F.coalesce("deg", F.lit(0)) + 1) for i in range(width)]
    def out(j: int) -> Column:
        total = sum((mean[i] * weights[i][j] for i in range(width)), F.lit(0.0))
        return F.greatest(total, F.lit(0.0)) if relu else total

    return joined.select("node_id", F.array(*[out(j) for j in range(len(weights[0]))]).alias("h"))
