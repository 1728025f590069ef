"""Cost formulas and measured counts: sampler, prediction, reduction, memory of computational graphs."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def sampler(n: int, k: int, p: int, threads: int = 1) -> dict[str, float]:
    """Bits each task draws, its time in draws, its mask memory in bytes (packed)."""
    return {"bits": n * k / (2 * p), "time": n * k / (2 * p * threads), "bytes": n * k / p / 8}


def predict(n: int, nodes: int, width: int, batch: int, rows: int) -> dict[str, float]:
    """Multiply-adds of all batches of ``rows``, and numbers that one batch holds."""
    return {"flops": rows * (n * width + nodes * width**2), "numbers": batch * (n + nodes + nodes * width)}


def cgls_traffic(iterations: int, n: int, p: int, latency: float = 1e-3, per_byte: float = 1e-9) -> dict[str, float]:
    """Bytes one reduction tree moves over all iterations and its modelled time."""
    return {"bytes": iterations * n * 8.0, "seconds": latency * iterations * math.ceil(math.log2(max(2, p))) + per_byte * iterations * n * 8}


def gc_memory(gc: DataFrame, features: int) -> DataFrame:
    """``target, edges, nodes, bytes``: 16 bytes an edge, 4 bytes a feature of each node."""
    ids = gc.select("target", F.col("src").alias("id")).unionByName(gc.select("target", F.col("dst").alias("id"))).unionByName(gc.select("target", F.col("target").alias("id"))).distinct()
    nodes = ids.groupBy("target").agg(F.count(F.lit(1)).alias("nodes"))
    edges = gc.groupBy("target").agg(F.count(F.lit(1)).alias("edges"))
    return edges.join(nodes, "target").select("target", "edges", "nodes", (F.col("edges") * 16 + F.col("nodes") * 4 * features).alias("bytes"))
