"""Computational graphs of target nodes: extraction by hops, fan-out caps, packing to one row a target."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def portable_draw(*values: Column | int) -> Column:
    """A number below 2**31 - 1 from whole numbers, by multiply-add steps that every SQL engine does alike."""
    h: Column = F.lit(12345).cast("bigint")
    for v in [*values, 7, 11]:
        v = F.lit(v) if isinstance(v, int) else v
        h = (h * 48271 + F.pmod(v.cast("bigint"), F.lit(2147483647)) * 16807 + 97) % 2147483647
    return h


def choose_targets(edges: DataFrame, how_many: int, least: int = 1, most: int | None = None, scope_hops: int = 2) -> DataFrame:
    """``target``: a fixed choice of nodes whose two-hop field has ``least`` to ``most`` edges."""
    deg = edges.groupBy("dst").agg(F.count(F.lit(1)).alias("deg"))
    if scope_hops == 2:
        far = edges.join(deg.select(F.col("dst").alias("src"), F.col("deg").alias("behind")), "src", "left").groupBy("dst").agg((F.count(F.lit(1)) + F.sum(F.coalesce("behind", F.lit(0)))).alias("n"))
    else:
        far = deg.withColumnRenamed("deg", "n")
    fits = far.where((F.col("n") >= least) & (F.lit(True) if most is None else F.col("n") <= most))
    return fits.orderBy(portable_draw(F.col("dst")), "dst").limit(how_many).select(F.col("dst").alias("target"))


def large_targets(edges: DataFrame, how_many: int, least: int = 1000) -> DataFrame:
    """``target``: a fixed choice of nodes whose two-hop field has ``least`` edges or more, without a bound from
    above; where those are too few, the nodes with the largest fields besides."""
    deg = edges.groupBy("dst").agg(F.count(F.lit(1)).alias("deg"))
    far = edges.join(deg.select(F.col("dst").alias("src"), F.col("deg").alias("behind")), "src", "left").groupBy("dst").agg((F.count(F.lit(1)) + F.sum(F.coalesce("behind", F.lit(0)))).alias("n"))
    order = F.when(F.col("n") >= least, portable_draw(F.col("dst"))).otherwise(-F.col("n"))
    return far.orderBy(F.col("n") < least, order, "dst").limit(how_many).select(F.col("dst").alias("target"))


def extract(edges: DataFrame, targets: DataFrame, hops: int = 2, scope: str = "receptive", fanout: list[int] | None = None, seed: int = 0) -> DataFrame:
    """``target, edge_ix, src, dst, layer`` (and etype, ets where the graph has them), edges numbered from 0 by
    (dst, src). ``receptive``: edges whose messages can reach the target in ``hops`` layers; ``induced``: all
    edges among the nodes reached. ``fanout``: at most so many senders of a node at each hop, chosen by hash.

    Each hop joins the frontier with the edges on their destination; only the frontier's rows grow with the
    number of targets, and a small one is broadcast by Spark's own size check."""
    extras = [c for c in edges.columns if c not in ("src", "dst")]
    frontier = targets.select("target", F.col("target").alias("dst")).distinct()
    found = None
    for hop in range(hops):
        met = frontier.join(edges, "dst").withColumn("layer", F.lit(hop + 1))
        if fanout:
            order = Window.partitionBy("target", "dst").orderBy(portable_draw(F.col("src"), F.col("dst"), seed), "src")
            met = met.withColumn("pick", F.row_number().over(order)).where(F.col("pick") <= fanout[hop]).drop("pick")
        found = met if found is None else found.unionByName(met)
        frontier = met.select("target", F.col("src").alias("dst")).distinct()
    if scope == "induced":
        reached = found.select("target", F.col("src").alias("node")).unionByName(targets.select("target", F.col("target").alias("node"))).distinct()
        among = reached.withColumnRenamed("node", "dst").join(edges, "dst").join(reached.withColumnRenamed("node", "src"), ["target", "src"], "left_semi")
        found = among.withColumn("layer", F.lit(hops))
    once = found.groupBy("target", "src", "dst").agg(F.min("layer").alias("layer"), *[F.min(c).alias(c) for c in extras])
    order = Window.partitionBy("target").orderBy("dst", "src")
    return once.withColumn("edge_ix", F.row_number().over(order) - 1).select("target", "edge_ix", "src", "dst", "layer", *extras)


def group_players(gc: DataFrame, by: Column | str | None = None) -> DataFrame:
    """Adds ``player_id``: the edge itself, or the rank of what ``by`` says (an edge type, a time bucket)."""
    if by is None:
        return gc.withColumn("player_id", F.col("edge_ix"))
    key = F.col(by) if isinstance(by, str) else by
    return gc.withColumn("_by", key).withColumn("player_id", F.dense_rank().over(Window.partitionBy("target").orderBy("_by")) - 1).drop("_by")


def pack(gc: DataFrame, nodes: DataFrame) -> DataFrame:
    """One row a target: its edges and the features of its nodes as arrays, in the order of ``edge_ix``. A
    computational graph is what one worker holds by design; ``plans.cost.gc_memory`` says how much that is."""
    players = gc if "player_id" in gc.columns else group_players(gc)
    edges = players.groupBy("target").agg(F.sort_array(F.collect_list(F.struct("edge_ix", "src", "dst", "player_id"))).alias("e"))
    ids = gc.select("target", F.col("src").alias("node_id")).unionByName(gc.select("target", F.col("dst").alias("node_id"))).unionByName(gc.select("target", F.col("target").alias("node_id"))).distinct()
    features = ids.join(nodes.select("node_id", "x"), "node_id").groupBy("target").agg(F.sort_array(F.collect_list(F.struct("node_id", "x"))).alias("f"))
    return edges.join(features, "target").select(
        "target", (F.array_max("e.player_id") + 1).alias("n"), F.size("f").alias("n_nodes"), F.col("e.src").alias("src"), F.col("e.dst").alias("dst"), F.col("e.player_id").alias("player"), F.col("f.node_id").alias("node_ids"), F.col("f.x").alias("x")
    )
