"""Graphs made from the given tables: ``edges`` (src, dst, and etype or ets where a graph has them) and ``nodes``
(node_id, x array<double>, y int). Edges are directed messages; self-loops and repeats are gone.

Self-joins are on a shared key. A key that a large share of all rows has would give a quadratic number of pairs;
that number is the graph's own size, and adaptive skew joins spread it.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from edge_credit.operators.receptive import portable_draw
from edge_credit.sources.nearest import nearest_pairs, usable

DAY = 86_400_000_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def sharing(pairs: DataFrame, key: str | list[str], node: str) -> DataFrame:
    """Both directions between nodes that share a key."""
    keys = [key] if isinstance(key, str) else key
    own = pairs.select(*keys, node).distinct()
    other = own.select(*keys, F.col(node).alias("src"))
    return own.join(other, keys).where(F.col("src") != F.col(node)).select("src", F.col(node).alias("dst")).distinct()


def cosupply_supplier(spark: SparkSession, d: str) -> DataFrame:
    return sharing(table(spark, d, "lineitem").select("l_orderkey", "l_suppkey"), "l_orderkey", "l_suppkey")


def copurchase_part(spark: SparkSession, d: str) -> DataFrame:
    return sharing(table(spark, d, "lineitem").select("l_orderkey", "l_partkey"), "l_orderkey", "l_partkey")


def cobuy_customer_month(spark: SparkSession, d: str) -> DataFrame:
    lines = table(spark, d, "lineitem").select("l_orderkey", "l_partkey", F.date_trunc("month", "l_shipdate").alias("month"))
    orders = table(spark, d, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    return sharing(lines.join(orders, "l_orderkey"), ["l_partkey", "month"], "o_custkey")


def document_lines(spark: SparkSession, d: str, least_chars: int = 20) -> DataFrame:
    return table(spark, d, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where(F.length("line") >= least_chars)


def doc_shared_line(spark: SparkSession, d: str, least_chars: int = 20, most_documents: int | None = 200) -> DataFrame:
    """Documents that share a line, without the lines of more than ``most_documents`` documents, if there is such a
    bound (the SQL twin has it)."""
    lines = document_lines(spark, d, least_chars).distinct()
    rare = lines.groupBy("line").count().where((F.col("count") >= 2) & (F.lit(True) if most_documents is None else F.col("count") <= most_documents)).select("line")
    return sharing(lines.join(rare, "line"), "line", "doc_id")


def doc_every_shared_line(spark: SparkSession, d: str) -> DataFrame:
    """Documents that share a line, however many share it."""
    return doc_shared_line(spark, d, most_documents=None)


def page_links(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href")).where("href <> ''")


def page_shared_path(spark: SparkSession, d: str) -> DataFrame:
    return sharing(page_links(spark, d), "href", "page_id")


def events_same_user(spark: SparkSession, d: str) -> DataFrame:
    return sharing(table(spark, d, "events").select("event_id", "user_id"), "user_id", "event_id")


def event_thread_day(spark: SparkSession, d: str) -> DataFrame:
    """Events of one user at most a day apart: an equi-join on user and day, the neighbouring days dealt out."""
    events = table(spark, d, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    dst = events.select(F.col("event_id").alias("dst"), "user_id", F.col("us").alias("at"), F.expr(f"us div {DAY}").alias("day"))
    src = events.select(F.col("event_id").alias("src"), "user_id", "us", F.explode(F.expr(f"sequence(us div {DAY} - 1, us div {DAY} + 1)")).alias("day"))
    return src.join(dst, ["user_id", "day"]).where((F.col("src") != F.col("dst")) & (F.abs(F.col("us") - F.col("at")) <= DAY)).select("src", "dst", F.timestamp_micros("us").cast("timestamp_ntz").alias("ets"))


def vectors(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("v"))


def knn_embeddings(spark: SparkSession, d: str, k: int = 10, asked: DataFrame | None = None) -> DataFrame:
    """Each vector's ``k`` nearest by cosine send to it (see ``nearest``); of the vectors in ``asked`` (vec_id), or all."""
    return nearest_pairs(vectors(spark, d), k, asked)


def knn_fields(spark: SparkSession, d: str, how_many: int, k: int = 10, least: int = 1000) -> tuple[DataFrame, DataFrame]:
    """``edges, targets``: what ``receptive.large_targets`` chooses in the graph of nearest vectors, and its edges that
    reach those targets in two hops. Every vector has the same number of senders, so all fields are of one size, and
    the choice needs no edges; only the targets' and their senders' neighbours are searched."""
    ids = usable(vectors(spark, d)).where("vec_id is not null").select(F.col("vec_id").alias("target")).distinct()
    senders = min(k, ids.limit(k + 1).count() - 1)
    order = [portable_draw(F.col("target"))] if senders * (1 + senders) >= least else []
    targets = ids.where(F.lit(senders > 0)).orderBy(*order, "target").limit(how_many).persist()
    first = knn_embeddings(spark, d, k, targets.withColumnRenamed("target", "vec_id"))
    near = first.select(F.col("src").alias("vec_id")).unionByName(targets.withColumnRenamed("target", "vec_id")).distinct().persist()
    return knn_embeddings(spark, d, k, near).persist(), targets


def typed_trade(spark: SparkSession, d: str) -> DataFrame:
    """Customer, order, part and supplier nodes in one id space (kind in the two last digits), edges with a type."""
    lines, orders = table(spark, d, "lineitem"), table(spark, d, "orders")
    def kind(c: str, n: int) -> Column:
        return F.col(c) * 4 + n

    one = orders.select(kind("o_orderkey", 1).alias("src"), kind("o_custkey", 0).alias("dst"), F.lit("places").alias("etype"))
    two = lines.select(kind("l_partkey", 2).alias("src"), kind("l_orderkey", 1).alias("dst"), F.lit("contains").alias("etype"))
    three = lines.select(kind("l_suppkey", 3).alias("src"), kind("l_partkey", 2).alias("dst"), F.lit("supplies").alias("etype"))
    return one.unionByName(two).unionByName(three).distinct()


BUILDERS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "cosupply_supplier": cosupply_supplier, "cobuy_customer_month": cobuy_customer_month, "doc_shared_line": doc_shared_line, "doc_every_shared_line": doc_every_shared_line, "knn10_embeddings": knn_embeddings,
    "copurchase_part": copurchase_part, "events_same_user": events_same_user, "event_thread_day": event_thread_day, "page_shared_path": page_shared_path, "typed_trade": typed_trade,
}


def one_hot(value: Column, values: list) -> list[Column]:
    return [F.when(value == v, 1.0).otherwise(0.0) for v in values]


def nodes(spark: SparkSession, d: str, graph_id: str) -> DataFrame:
    """``node_id, x, y`` of a graph; features are plain columns scaled to about one, labels small integers."""
    def made(df: DataFrame, key: str, xs: list[Column], y: Column) -> DataFrame:
        return df.select(F.col(key).cast("long").alias("node_id"), F.array(*[F.coalesce(c.cast("double"), F.lit(0.0)) for c in xs]).alias("x"), y.cast("int").alias("y"))

    if graph_id in ("event_thread_day", "events_same_user"):
        e = table(spark, d, "events")
        return made(e, "event_id", [F.floor("value"), F.hour("ts") / 24, F.get_json_object("props", "$.k").cast("double") / 10], F.pmod(F.hash("event_type"), F.lit(5)))
    if graph_id == "knn10_embeddings":
        e = table(spark, d, "embeddings")
        return made(e, "vec_id", [F.col("embedding")[i] for i in range(64)], F.col("label"))
    if graph_id == "copurchase_part":
        p = table(spark, d, "part")
        return made(p, "p_partkey", [F.col("p_size") / 50, F.col("p_retailprice") / 1000, *one_hot(F.pmod(F.hash("p_brand"), F.lit(8)), list(range(8)))], F.pmod(F.hash("p_type"), F.lit(6)))
    if graph_id == "cosupply_supplier":
        s = table(spark, d, "supplier")
        return made(s, "s_suppkey", [F.col("s_acctbal") / 1000, *one_hot(F.col("s_nationkey"), list(range(25)))], F.pmod(F.col("s_nationkey"), F.lit(5)))
    if graph_id == "cobuy_customer_month":
        c = table(spark, d, "customer")
        return made(c, "c_custkey", [F.col("c_acctbal") / 1000, *one_hot(F.col("c_nationkey"), list(range(25)))], F.pmod(F.hash("c_mktsegment"), F.lit(5)))
    if graph_id in ("doc_shared_line", "doc_every_shared_line"):
        t = table(spark, d, "documents").withColumn("bins", F.transform(F.split("text", " "), lambda w: F.pmod(F.hash(w), F.lit(16))))
        bags = [F.size(F.filter("bins", lambda w, i=i: w == i)) / 50 for i in range(16)]
        return made(t, "doc_id", bags, F.pmod(F.hash("lang"), F.lit(4)))
    if graph_id == "page_shared_path":
        p = table(spark, d, "pages")
        return made(p, "page_id", [F.length("html") / 4000, (F.size(F.split("html", "<")) - 1) / 100, F.length("url") / 50], F.pmod(F.length("url"), F.lit(3)))
    raise KeyError(graph_id)


def build(spark: SparkSession, sf_dir: str, graph_id: str) -> tuple[DataFrame, DataFrame]:
    return nodes(spark, sf_dir, graph_id), BUILDERS[graph_id](spark, sf_dir)
