"""In-degrees of a sharing graph, counted without its edges.

Nodes with the same shared keys are one class with a weight, so copies are counted once. A key of more than ``MANY``
classes is frequent. Of a class, everything that shares a frequent key with it is counted by sets of frequent keys:
the distinct sets meet each other, not the classes. What shares only other keys with it is met as pairs of classes;
pairs that a frequent key joins too are left out there. Both counts are exact, up to a collision of 128-bit hashes of keys.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edge_credit.operators.receptive import portable_draw

MANY = 100


def hashed(*columns: str) -> list:
    return [F.xxhash64(*columns), F.xxhash64(*columns, F.lit(1))]


def distinct_sum(pairs: DataFrame, left: str) -> DataFrame:
    """Weights of the distinct partners of each ``left``."""
    return pairs.groupBy(left).agg(F.sum("weight").alias("weight"))


def own_keys(pairs: DataFrame, key: str, node: str) -> DataFrame:
    """``key, node`` of ``pairs`` without repeats and nulls, keys as two 64-bit hashes."""
    return pairs.where(F.col(key).isNotNull() & F.col(node).isNotNull()).select(F.struct(*hashed(key)).alias("key"), F.col(node).alias("node")).distinct()


def edges_into(own: DataFrame, nodes: DataFrame) -> DataFrame:
    """``src, dst``: the sharing graph's edges into ``nodes`` (node), from ``own_keys``."""
    dst = own.join(nodes, "node", "left_semi").select("key", F.col("node").alias("dst"))
    return dst.join(own.select("key", F.col("node").alias("src")), "key").where("src <> dst").select("src", "dst").distinct()


def at_hand(few: DataFrame) -> DataFrame:
    """A few rows without the plan that found them, which later plans would carry along."""
    return few.sparkSession.createDataFrame(few.collect(), few.schema)


def small_fields(own: DataFrame, degree: DataFrame, how_many: int, least: int, most: int) -> DataFrame:
    """``target``: what ``receptive.choose_targets`` chooses in the sharing graph. An edge has its opposite, so a field
    has two edges or more for each sender; only nodes whose degree leaves room for that get their edges made."""
    behind = degree.select(F.col("node_id").alias("src"), "in_degree")
    near = edges_into(own, degree.where(F.col("in_degree") * 2 <= most).select(F.col("node_id").alias("node")))
    far = near.join(behind, "src").groupBy("dst").agg((F.count(F.lit(1)) + F.sum("in_degree")).alias("n"))
    return at_hand(far.where(F.col("n").between(least, most)).orderBy(portable_draw(F.col("dst")), "dst").limit(how_many).select(F.col("dst").alias("target")))


def first_receivers(degree: DataFrame, edges: int) -> DataFrame:
    """``node``: in the order of ``baselines.trained_gcn_of``, the receivers of the graph's first ``edges`` edges."""
    draw = portable_draw(F.col("node_id"))
    rows = degree.where("in_degree > 0").select(draw.alias("draw"), "node_id", "in_degree").orderBy("draw", "node_id").limit(edges).toPandas()
    before = rows["in_degree"].cumsum() - rows["in_degree"]
    ids = [(int(i),) for i in rows["node_id"][before < edges]]
    return F.broadcast(degree.sparkSession.createDataFrame(ids, "node long"))


def field_edges(own: DataFrame, targets: DataFrame) -> DataFrame:
    """The sharing graph's edges that reach a few ``targets`` (target) of small fields in two hops."""
    ends = F.broadcast(targets.select(F.col("target").alias("node")))
    both = ends.unionByName(edges_into(own, ends).select(F.col("src").alias("node"))).distinct()
    return at_hand(edges_into(own, F.broadcast(at_hand(both))))


def shared_degree(pairs: DataFrame, key: str, node: str) -> DataFrame:
    """``node_id, in_degree`` of every node of ``pairs`` (key, node) that shares a key with another one."""
    own = own_keys(pairs, key, node)
    shared = own.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("key")
    nodes = own.join(shared, "key").groupBy("node").agg(F.sort_array(F.collect_list("key")).alias("keys")).select("node", F.struct(*hashed("keys")).alias("class"), "keys").persist()
    classes = nodes.groupBy("class").agg(F.count(F.lit(1)).alias("weight"), F.first("keys").alias("keys"))
    members = classes.select("class", "weight", F.explode("keys").alias("key")).persist()
    frequent = members.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > MANY).select("key").persist()
    none = F.array().cast(members.select(F.array("key")).schema[0].dataType)

    of = members.join(frequent, "key").groupBy("class").agg(F.first("weight").alias("weight"), F.sort_array(F.collect_list("key")).alias("often"))
    of = of.withColumn("kind", F.struct(*hashed("often"))).persist()
    kinds = of.groupBy("kind").agg(F.sum("weight").alias("weight"), F.first("often").alias("often"))
    by_key = kinds.select("kind", "weight", F.explode("often").alias("key"))
    met = by_key.select("kind", "key").join(by_key.select(F.col("kind").alias("other"), "weight", "key"), "key").select("kind", "other", "weight").distinct()
    often = of.select("class", "kind").join(distinct_sum(met, "kind"), "kind").select("class", "weight")

    rest = members.join(frequent, "key", "left_anti").join(of.select("class", "often"), "class", "left").withColumn("often", F.coalesce("often", none))
    other = rest.select("key", F.col("class").alias("other"), "weight", F.col("often").alias("other_often"))
    few = rest.select("key", "class", "often").join(other, "key").where(~F.arrays_overlap("often", "other_often")).select("class", "other", "weight").distinct()
    total = often.unionByName(distinct_sum(few, "class")).groupBy("class").agg(F.sum("weight").alias("all"))
    return nodes.select("node", "class").join(total, "class").select(F.col("node").alias("node_id"), (F.col("all") - 1).alias("in_degree"))
