"""Queries of the methods, variants, baselines and measures on the given tables, and SQL twins. The workloads are
smaller than those of the survey; the README lists by how much.

Sampled runs on the sum model are checked against the closed walk form: complementary pairs and the efficiency
constraint make them exact for that model. Runs of trained models have no SQL twin.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edge_credit.functions import models
from edge_credit.operators import baselines, coalitions, exact, layers, predict, rank, receptive
from edge_credit.plans import cost
from edge_credit.plans.explain import RunResult, explain
from edge_credit.sources import coalition_source, degrees, graphs
from edge_credit.streaming import edges as streams

GRAPH = "event_thread_day"
SUM = models.SumModel()
TARGETS, LEAST, MOST = 50, 8, 60
# Samples and hidden width of the runs on large fields, by graph.
KNN = """WITH u AS (SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS v FROM embeddings), l AS (SELECT vec_id, v, sqrt(list_dot_product(v, v)) AS len FROM u),
  p AS (SELECT a.vec_id AS dst, b.vec_id AS src, list_dot_product(a.v, b.v) / a.len / b.len AS sim FROM l a JOIN l b ON a.vec_id <> b.vec_id),
  nn AS (SELECT src, dst FROM p QUALIFY row_number() OVER (PARTITION BY dst ORDER BY sim DESC, src) <= 10)"""
#: Masks that runs on large fields score at once; values don't depend on it.
BATCH = 400
LARGE = {"cosupply_supplier": (60_000, 64), "cobuy_customer_month": (60_000, 64), "doc_every_shared_line": (60_000, 64), "knn10_embeddings": (600_000, 128), "copurchase_part": (600_000, 128), "events_same_user": (600_000, 128), "event_thread_day": (60_000, 64)}
W1, W2 = [[1.0, -0.5], [0.25, 2.0]], [[0.5], [-0.25]]  # dyadic weights of the convolution with an oracle

Query = Callable[[SparkSession, str], DataFrame]


def tidy(df: DataFrame, *values: str, places: int = 6) -> DataFrame:
    """Values rounded, without a negative zero."""
    return df.select(*[(F.round(F.col(c), places) + 0.0).alias(c) if c in values else F.col(c) for c in df.columns])


def field(spark: SparkSession, d: str, graph: str = GRAPH, how_many: int = TARGETS, least: int = LEAST, most: int | None = MOST):
    nodes, edges = graphs.build(spark, d, graph)
    return nodes, edges, receptive.choose_targets(edges, how_many, least, most)


def gc_of(spark: SparkSession, d: str, **kw) -> DataFrame:
    return receptive.extract(*field(spark, d)[1:], **kw)


def run_sum(spark: SparkSession, d: str, how_many: int = TARGETS, **kw) -> RunResult:
    nodes, edges, targets = field(spark, d, how_many=how_many)
    return explain(edges, nodes, targets, SUM, **kw)


def phi_of(run: RunResult) -> DataFrame:
    return tidy(run.phi.select("target", F.col("player_id").cast("int").alias("player_id"), "phi"), "phi")


def walks(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    nodes, edges, targets = field(spark, d)
    gc = receptive.group_players(receptive.extract(edges, targets))
    return gc, nodes, exact.shapley_walks(gc, nodes)


def small_packed(spark: SparkSession, d: str, how_many: int = 8, most: int = 30) -> tuple[DataFrame, DataFrame]:
    """A few small fields and their packed form, for explainers that run many forward passes."""
    nodes, edges, targets = field(spark, d, how_many=how_many, most=most)
    gc = receptive.extract(edges, targets)
    return gc, receptive.pack(gc, scaled(nodes))


def scaled(nodes: DataFrame) -> DataFrame:
    """Features for classifiers: the first one, up to some hundreds, is brought to the size of the others."""
    return nodes.withColumn("x", F.transform("x", lambda v, i: F.when(i == 0, v / 100).otherwise(v)))


def classifier(features: int = 3, classes: int = 5) -> models.Gcn:
    return models.seeded_gcn(features, classes, hidden=64)


def edges_query(graph: str) -> Query:
    return lambda s, d: graphs.BUILDERS[graph](s, d).groupBy(F.col("dst").alias("node_id")).agg(F.count(F.lit(1)).alias("in_degree"))


def sampled(**kw) -> Query:
    return lambda s, d: phi_of(run_sum(s, d, **kw))


def gcn_run(model: Callable[[], object], **kw) -> Query:
    def query(s: SparkSession, d: str) -> DataFrame:
        nodes, edges, targets = field(s, d, how_many=10)
        return explain(edges, scaled(nodes), targets, model(), **kw).attributions()

    return query


def large_run(s: SparkSession, d: str, graph: str, k: int, how_many: int = TARGETS, hidden: int = 64, **kw) -> RunResult:
    """Targets of 1,000 edges or more where there are any, else the largest fields, and a fixed number of samples."""
    nodes = graphs.nodes(s, d, graph)
    if graph == "knn10_embeddings":
        edges, targets = graphs.knn_fields(s, d, how_many)
    else:
        edges = graphs.BUILDERS[graph](s, d)
        targets = receptive.large_targets(edges, how_many)
    nodes = scaled(nodes) if graph in ("event_thread_day", "events_same_user") else nodes
    row = nodes.agg(F.max(F.size("x")).alias("features"), F.max("y").alias("y")).first()
    kw.setdefault("batch", BATCH)
    return explain(edges, nodes, targets, models.seeded_gcn(row.features, row.y + 1, hidden=hidden), k=k, **kw)


def large(graph: str, k: int, hidden: int) -> Query:
    return lambda s, d: large_run(s, d, graph, k, hidden=hidden).attributions()


def baseline(make: Callable[[DataFrame, DataFrame], DataFrame]) -> Query:
    return lambda s, d: make(*small_packed(s, d))


def fidelity_rows(s: SparkSession, d: str) -> DataFrame:
    gc, nodes, phi = walks(s, d)
    packed = receptive.pack(gc, nodes)
    return rank.fidelity(packed, rank.ranked(phi), predict.anchor_values(packed, SUM), SUM)


def gcn_scores(s: SparkSession, d: str) -> DataFrame:
    _, edges = graphs.build(s, d, GRAPH)
    states = graphs.table(s, d, "events").select(F.col("event_id").alias("node_id"), F.array(F.floor("value").cast("double"), F.get_json_object("props", "$.k").cast("double")).alias("h"))
    out = layers.convolution(edges, layers.convolution(edges, states, W1, True), W2, False)
    return tidy(out.select("node_id", (F.col("h")[0] + 1e-9).alias("score")), "score")  # off the halves that dyadic weights make


def sum_scores(s: SparkSession, d: str) -> DataFrame:
    nodes, edges = graphs.build(s, d, GRAPH)
    return tidy(layers.sum_layers(edges, nodes.select("node_id", F.col("x")[0].alias("h"))).withColumnRenamed("h", "score"), "score")


def method_table(s: SparkSession, d: str) -> DataFrame:
    """Mean fidelity by method on one graph: the reference method against baselines and controls."""
    nodes, edges, targets = field(s, d, how_many=10)
    model = classifier()
    run = explain(edges, scaled(nodes), targets, model)
    network = baselines.mask_network_fit(run.packed, model)
    scores = {
        "shapley": run.phi, "saliency": baselines.saliency(run.packed, model), "random": baselines.random_rank(run.gc), "degree": baselines.degree_rank(run.gc), "surrogate": baselines.linear_surrogate(run.packed, model),
        "node_shapley": baselines.node_shapley(run.packed, model), "mask_optimiser": baselines.mask_optimise(run.packed, model), "mask_network": baselines.mask_network_apply(run.packed, network),
        "perturbation": baselines.perturb_dependence(run.packed, model), "causal_surrogate": baselines.causal_surrogate(run.packed, model), "single_task": baselines.single_task_shapley(run.packed, model).select("target", "player_id", "phi"),
    }
    rows = None
    for name, phi in scores.items():
        one = rank.fidelity(run.packed, rank.ranked(phi), run.anchors, model, [1, 3, 10]).withColumn("method", F.lit(name))
        rows = one if rows is None else rows.unionByName(one)
    return rows.groupBy("method", "measure", "setting").agg(F.avg("value").alias("value"), F.count(F.lit(1)).alias("targets"))


def sample_sweep(s: SparkSession, d: str) -> DataFrame:
    """Error against enumeration as the number of samples grows, for a trained-like classifier."""
    nodes, edges, targets = field(s, d, how_many=6, most=11)
    model = classifier()
    truth, rows = None, None
    for k in (20, 80, 320, 1280):
        run = explain(edges, scaled(nodes), targets, model, k=k, policy="random")
        truth = truth if truth is not None else exact.shapley_enumerate(exact.game_table(run.packed, model)).persist()
        one = rank.against_truth(run.phi, truth).withColumn("k", F.lit(k))
        rows = one if rows is None else rows.unionByName(one)
    return rows


def batch_sweep(s: SparkSession, d: str) -> DataFrame:
    """Seconds to score the same coalitions with several batch sizes; values must not change."""
    import time

    nodes, edges, targets = field(s, d, how_many=2, least=40, most=60)
    gc = receptive.extract(edges, targets)
    packed = receptive.pack(gc, scaled(nodes)).persist()
    out = []
    for b in (1, 5, 10, 25, 50, 100, 200):
        began = time.perf_counter()
        total = predict.score_rows(coalitions.plan(packed, 500, 4), classifier(), batch=b).agg(F.sum("y_hat").alias("total"), F.count(F.lit(1)).alias("rows")).first()
        out.append((b, total.rows, round(total.total, 6), time.perf_counter() - began))
    return s.createDataFrame(out, "batch int, rows long, total double, seconds double")


def communication(s: SparkSession, d: str) -> DataFrame:
    """Iterations, jobs and bytes that the iterative solver reduced, plain and fused."""
    out = []
    for solver in ("cgls", "fused"):
        run = run_sum(s, d, how_many=5, solver=solver)
        run.phi.count()
        out.append((solver, run.report.iterations, run.report.jobs, run.report.bytes_reduced, run.report.unsettled))
    return s.createDataFrame(out, "solver string, iterations int, jobs int, bytes_reduced long, unsettled int")


def typed_players(s: SparkSession, d: str) -> DataFrame:
    edges = graphs.typed_trade(s, d)
    customers = graphs.table(s, d, "customer").orderBy("c_custkey").limit(10).select((F.col("c_custkey") * 4).alias("target"))
    gc = receptive.group_players(receptive.extract(edges, customers, hops=2), "etype")
    ids = edges.select(F.col("src").alias("node_id")).unionByName(edges.select(F.col("dst").alias("node_id"))).distinct()
    return tidy(exact.shapley_walks(gc, ids.withColumn("x", F.array((F.col("node_id") % 4 + 1).cast("double")))), "phi")


def day_players(s: SparkSession, d: str) -> DataFrame:
    nodes, edges, targets = field(s, d)
    gc = receptive.group_players(receptive.extract(edges, targets), F.date_trunc("day", "ets"))
    return tidy(exact.shapley_walks(gc, nodes), "phi")


def trained(s: SparkSession, d: str) -> DataFrame:
    """A classifier trained on the shared-line graph of documents, explained on its smaller fields."""
    nodes, lines = graphs.nodes(s, d, "doc_every_shared_line").persist(), graphs.document_lines(s, d)
    own, degree = degrees.own_keys(lines, "line", "doc_id").persist(), degrees.shared_degree(lines, "line", "doc_id").persist()
    targets = degrees.small_fields(own, degree, 8, 8, 80)
    model = baselines.trained_gcn_of(nodes, degrees.edges_into(own, degrees.first_receivers(degree, baselines.TRAINED_EDGES)))
    return explain(degrees.field_edges(own, targets), nodes, targets, model, k=200).attributions()


def stream_daily(s: SparkSession, d: str) -> DataFrame:
    """Events per user and day, as a stream over the files that are there; late rows would be dropped."""
    events = streams.event_stream(s, f"{d}/event[s].parquet")
    return streams.latest(streams.tumbling(events), ["at", "user_id"], "stream_daily").withColumn("at", F.col("at").cast("timestamp_ntz"))


def field_sizes(s: SparkSession, d: str, most: int = 30) -> DataFrame:
    """``target, n``: the fields of at most ``most`` edges whose coalitions are planned."""
    return receptive.extract(*field(s, d, most=most)[1:]).groupBy("target").agg(F.count(F.lit(1)).alias("n"))


def source_rows(s: SparkSession, d: str) -> DataFrame:
    """Rows and edges of every field's shards, its coalitions read from the data source by the field's size."""
    sized = field_sizes(s, d).persist()
    sizes = sorted(r.n for r in sized.select("n").distinct().collect())
    if not sizes:
        return s.createDataFrame([], "target bigint, shard int, rows bigint, edges bigint")
    coalition_source.register(s)
    read = s.read.format("coalitions").options(n=",".join(map(str, sizes)), k=25000, shards=4).load()
    counted = read.groupBy("n", "shard").agg(F.count(F.lit(1)).alias("rows"), F.sum("size").alias("edges"))
    return sized.join(counted, "n").select("target", "shard", "rows", "edges")


def queries() -> dict[str, Query]:
    gat = lambda: models.seeded_gat(3, 5)
    out: dict[str, Query] = {f"graph_{g}_degree": edges_query(g) for g in graphs.BUILDERS}
    out |= {
        "graph_doc_every_shared_line_degree": lambda s, d: degrees.shared_degree(graphs.document_lines(s, d), "line", "doc_id"),
        "graph_page_shared_path_degree": lambda s, d: degrees.shared_degree(graphs.page_links(s, d), "href", "page_id"),
        "gc_receptive": lambda s, d: gc_of(s, d).select("target", "edge_ix", "src", "dst", "layer"),
        "gc_induced": lambda s, d: gc_of(s, d, scope="induced").select("target", "edge_ix", "src", "dst"),
        "gc_fanout": lambda s, d: gc_of(s, d, hops=3, fanout=[5, 3, 2], seed=9).groupBy("target").agg(F.count(F.lit(1)).alias("edges")),
        "gc_memory": lambda s, d: cost.gc_memory(gc_of(s, d), 3),
        "size_quota_n30": lambda s, d: coalitions.field_quota(field_sizes(s, d), 25000).select("target", "size", "pairs"),
        "kernel_weights": lambda s, d: tidy(coalitions.kernel_table(field_sizes(s, d)).select("target", F.col("size").cast("bigint").alias("size"), "mass"), "mass", places=9),
        "shard_balance_paired": lambda s, d: coalitions.field_balance(field_sizes(s, d), 25000, 4),
        "shard_balance_sequential": lambda s, d: coalitions.field_balance(field_sizes(s, d), 25000, 4, "sequential"),
        "coalition_source": source_rows,
        "mask_long_portable": lambda s, d: coalitions.masks_long(gc_of(s, d), 8),
        "mask_density": lambda s, d: coalitions.masks_long(gc_of(s, d), 8).groupBy("target").agg((F.avg("bit") + 0.0).alias("density"), F.count(F.lit(1)).alias("cells")),
        "sum_model_scores": sum_scores,
        "gcn_scores": gcn_scores,
        "shapley_walks": lambda s, d: tidy(walks(s, d)[2], "phi"),
        "shapley_enumerate": lambda s, d: tidy(exact.shapley_enumerate(exact.game_table(receptive.pack(receptive.extract(*field(s, d, most=10)[1:]), graphs.nodes(s, d, GRAPH)), SUM)), "phi"),
        "edge_shapley_normal": sampled(solver="normal"),
        "edge_shapley_cg": sampled(solver="cg"),
        "edge_shapley_lagrange": sampled(solver="normal", constraint="lagrange"),
        "edge_shapley_tsqr": sampled(solver="tsqr"),
        "edge_shapley_cgls": sampled(solver="cgls", how_many=10),
        "edge_shapley_fused": sampled(solver="fused", how_many=10),
        "edge_shapley_random_sizes": sampled(policy="random"),
        "edge_shapley_bernoulli": sampled(members="bernoulli"),
        "edge_shapley_unpaired": lambda s, d: run_sum(s, d, paired=False).phi,
        "edge_shapley_uniform": lambda s, d: run_sum(s, d, policy="uniform").phi,
        "edge_shapley_unconstrained": lambda s, d: run_sum(s, d, constraint="none").phi,
        "edge_shapley_offset": lambda s, d: run_sum(s, d, constraint="offset").phi,
        "edge_shapley_heavy_rows": lambda s, d: run_sum(s, d, constraint="heavy_rows").phi,
        "edge_shapley_gcn": gcn_run(classifier),
        "edge_shapley_gat": gcn_run(gat, k=60),
        "edge_shapley_fanout": gcn_run(lambda: models.SumModel(3), hops=3, fanout=[10, 5, 5]),
        "baseline_saliency": baseline(lambda gc, p: baselines.saliency(p, classifier())),
        "baseline_mask_optimiser": baseline(lambda gc, p: baselines.mask_optimise(p, classifier(), rounds=10)),
        "baseline_mask_network": baseline(lambda gc, p: baselines.mask_network_apply(p, baselines.mask_network_fit(p, classifier(), rounds=3))),
        "baseline_perturbation": baseline(lambda gc, p: baselines.perturb_dependence(p, classifier())),
        "baseline_causal_surrogate": baseline(lambda gc, p: baselines.causal_surrogate(p, classifier())),
        "baseline_linear_surrogate": baseline(lambda gc, p: baselines.linear_surrogate(p, classifier())),
        "baseline_node_shapley": baseline(lambda gc, p: baselines.node_shapley(p, classifier())),
        "baseline_single_task": lambda s, d: tidy(baselines.single_task_shapley(receptive.pack(receptive.extract(*field(s, d)[1:]), graphs.nodes(s, d, GRAPH)), SUM).select("target", "player_id", "phi"), "phi"),
        "baseline_degree": lambda s, d: baselines.degree_rank(gc_of(s, d)),
        "baseline_random": lambda s, d: tidy(baselines.random_rank(gc_of(s, d)), "phi", places=9),
        "top_edges_10": lambda s, d: rank.top_edges(tidy(walks(s, d)[2], "phi"), 10).select("target", "player_id", F.col("rank").cast("bigint").alias("rank")),
        "fidelity_plus_minus": lambda s, d: tidy(fidelity_rows(s, d), "value"),
        "fidelity_cube": lambda s, d: tidy(fidelity_rows(s, d).cube("measure", "setting").agg(F.avg("value").alias("value"), F.count(F.lit(1)).alias("n")), "value", places=4),
        "method_table": method_table,
        "sample_sweep": sample_sweep,
        "batch_sweep": batch_sweep,
        "communication": communication,
        "edge_shapley_trained": trained,
        "stream_daily": stream_daily,
        "graph_knn10_embeddings_edges": graphs.knn_embeddings,
        "players_by_etype": typed_players,
        "players_by_day": day_players,
    }
    return out | {f"edge_shapley_large_{g}": large(g, k, hidden) for g, (k, hidden) in LARGE.items()}


# SQL twins


def draw_sql(*values: str | int) -> str:
    h = "12345::BIGINT"
    for v in [*values, 7, 11]:
        h = f"(({h}) * 48271 + ((({v})::BIGINT) % 2147483647) * 16807 + 97) % 2147483647"
    return h


EDGES = "ev AS (SELECT event_id, user_id, epoch_us(ts) us, floor(value) x, date_trunc('day', ts) AS dy FROM events), e AS (SELECT a.event_id src, b.event_id dst, a.dy FROM ev a JOIN ev b ON a.user_id = b.user_id AND a.event_id <> b.event_id AND abs(a.us - b.us) <= 86400000000)"
def fields_sql(how_many: int = TARGETS, least: int = LEAST, most: int = MOST, player: str = "edge_ix") -> str:
    """Common tables up to ``gc``: the targets' numbered computational graphs, with players and features."""
    return f"""WITH {EDGES},
    deg AS (SELECT dst, count(*) n FROM e GROUP BY dst),
    far AS (SELECT e.dst, sum(1 + coalesce(d.n, 0)) n FROM e LEFT JOIN deg d ON d.dst = e.src GROUP BY e.dst),
    t AS (SELECT dst target FROM far WHERE n BETWEEN {least} AND {most} ORDER BY {draw_sql('dst')}, dst LIMIT {how_many}),
    l1 AS (SELECT target, src, dst, 1 AS layer, dy FROM t JOIN e ON e.dst = t.target),
    f AS (SELECT DISTINCT target, src AS node FROM l1),
    l2 AS (SELECT f.target, e.src, e.dst, 2 AS layer, e.dy FROM f JOIN e ON e.dst = f.node),
    g AS (SELECT target, src, dst, min(layer) AS layer, min(dy) AS dy FROM (SELECT * FROM l1 UNION ALL SELECT * FROM l2) GROUP BY target, src, dst),
    gi AS (SELECT *, CAST(row_number() OVER (PARTITION BY target ORDER BY dst, src) - 1 AS INT) AS edge_ix, CAST(dense_rank() OVER (PARTITION BY target ORDER BY dy) - 1 AS INT) AS day_ix FROM g),
    gc AS (SELECT gi.*, {player} AS player_id, ev.x FROM gi JOIN ev ON ev.event_id = gi.src)"""


WALKS = """parts AS (
      SELECT target, player_id, 2 * x AS part FROM gc WHERE dst = target
      UNION ALL SELECT w.target, w.player_id, CASE WHEN w.player_id = l.player_id THEN w.x ELSE w.x / 2 END FROM gc w JOIN gc l ON l.target = w.target AND l.dst = l.target AND l.src = w.dst
      UNION ALL SELECT w.target, l.player_id, CASE WHEN w.player_id = l.player_id THEN 0 ELSE w.x / 2 END FROM gc w JOIN gc l ON l.target = w.target AND l.dst = l.target AND l.src = w.dst
      UNION ALL SELECT target, player_id, 0.0 FROM gc),
    phi AS (SELECT target, player_id, round(sum(part), 6) + 0.0 AS phi FROM parts GROUP BY target, player_id)"""

FIDELITY = """rk AS (SELECT *, row_number() OVER (PARTITION BY target ORDER BY round(phi, 9) DESC, player_id) AS rank, count(*) OVER (PARTITION BY target) AS n FROM phi),
    st AS (SELECT 'plus' AS measure, 10.0 AS setting UNION ALL SELECT 'plus', 30.0 UNION ALL SELECT 'minus', 0.3 UNION ALL SELECT 'minus', 0.6),
    kept AS (SELECT rk.target, st.measure, st.setting, rk.player_id FROM rk, st WHERE CASE WHEN st.measure = 'plus' THEN rk.rank > st.setting ELSE rk.rank <= ceil(round((1 - st.setting) * rk.n, 9)) END),
    ge AS (SELECT k.measure, k.setting, gc.* FROM kept k JOIN gc ON gc.target = k.target AND gc.player_id = k.player_id),
    sc AS (SELECT measure, setting, target, 2 * x AS v FROM ge WHERE dst = target
      UNION ALL SELECT w.measure, w.setting, w.target, w.x FROM ge w JOIN ge l ON l.target = w.target AND l.measure = w.measure AND l.setting = w.setting AND l.dst = l.target AND l.src = w.dst),
    sm AS (SELECT measure, setting, target, sum(v) AS v FROM sc GROUP BY ALL),
    fu AS (SELECT target, sum(v) AS v FROM (SELECT target, 2 * x AS v FROM gc WHERE dst = target UNION ALL SELECT w.target, w.x FROM gc w JOIN gc l ON l.target = w.target AND l.dst = l.target AND l.src = w.dst) GROUP BY target),
    fid AS (SELECT t.target, st.measure, st.setting::DOUBLE AS setting, abs(fu.v - coalesce(sm.v, 0)) AS value FROM (SELECT DISTINCT target FROM gc) t CROSS JOIN st JOIN fu ON fu.target = t.target LEFT JOIN sm ON sm.target = t.target AND sm.measure = st.measure AND sm.setting = st.setting)"""


def degree_sql(ctes: str) -> str:
    return f"WITH {ctes} SELECT dst AS node_id, count(*) AS in_degree FROM ed GROUP BY dst"


def sharing_sql(pairs: str, keys: list[str], node: str) -> str:
    on = " AND ".join(f"a.{k} = b.{k}" for k in keys)
    return degree_sql(f"p AS (SELECT DISTINCT {', '.join(keys)}, {node} AS node FROM {pairs}), ed AS (SELECT DISTINCT a.node AS src, b.node AS dst FROM p a JOIN p b ON {on} WHERE a.node <> b.node)")


def oracle_sql() -> dict[str, str]:
    gc = fields_sql()
    phi = f"{gc}, {WALKS} SELECT target, player_id, phi FROM phi"
    quota = f"""{fields_sql(most=30)}, sz AS (SELECT target, count(*) AS n FROM gc GROUP BY target), q0 AS (SELECT target, n, unnest(range(1, n // 2 + 1)) AS s FROM sz WHERE n > 1),
      q1 AS (SELECT target, n, s, (CASE WHEN 2 * s = n THEN 1.0 ELSE 2.0 END)::DOUBLE / (s * (n - s)) AS w FROM q0), q2 AS (SELECT *, w / sum(w) OVER (PARTITION BY target) * 12500 AS ex FROM q1), q3 AS (SELECT *, floor(ex + 1e-9)::INT AS wh FROM q2),
      q4 AS (SELECT *, row_number() OVER (PARTITION BY target ORDER BY round(ex - wh, 9) + 0.0 DESC, s) AS r, 12500 - sum(wh) OVER (PARTITION BY target) AS lf FROM q3), quota AS (SELECT target, n, s::INT AS size, (wh + CASE WHEN r <= lf THEN 1 ELSE 0 END)::BIGINT AS pairs FROM q4),
      pr AS (SELECT target, n, size, unnest(range(1, pairs + 1)) AS i FROM quota)"""
    masks = f"""{gc}, nn AS (SELECT target, edge_ix, count(*) OVER (PARTITION BY target) AS n FROM gc), wide AS (SELECT nn.*, p::INT AS pair_id FROM nn, range(0, 4) r(p) WHERE n > 1),
      rks AS (SELECT *, row_number() OVER (PARTITION BY target, pair_id ORDER BY {draw_sql('target', 'pair_id', 'edge_ix', 1)}, edge_ix) AS rk FROM wide),
      bits AS (SELECT target, pair_id, side::INT AS side, edge_ix, (CASE WHEN (rk <= 1 + pair_id % (n - 1)) = (side = 0) THEN 1 ELSE 0 END)::INT AS bit FROM rks, range(0, 2) s(side))"""
    out = {
        "graph_cosupply_supplier_degree": sharing_sql("lineitem", ["l_orderkey"], "l_suppkey"),
        "graph_copurchase_part_degree": sharing_sql("lineitem", ["l_orderkey"], "l_partkey"),
        "graph_cobuy_customer_month_degree": sharing_sql("(SELECT l_partkey, date_trunc('month', l_shipdate) AS mo, o_custkey FROM lineitem JOIN orders ON o_orderkey = l_orderkey)", ["l_partkey", "mo"], "o_custkey"),
        "graph_events_same_user_degree": sharing_sql("events", ["user_id"], "event_id"),
        "graph_event_thread_day_degree": f"WITH {EDGES} SELECT dst AS node_id, count(*) AS in_degree FROM e GROUP BY dst",
        "graph_page_shared_path_degree": sharing_sql("(SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages)", ["href"], "page_id").replace("FROM (SELECT page_id", "FROM (SELECT * FROM (SELECT page_id").replace("AS href FROM pages)", "AS href FROM pages) WHERE href <> '')"),
        "graph_doc_shared_line_degree": degree_sql("l AS (SELECT DISTINCT doc_id, line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(line) >= 20), r AS (SELECT line FROM l GROUP BY line HAVING count(*) BETWEEN 2 AND 200), p AS (SELECT l.* FROM l JOIN r ON l.line = r.line), ed AS (SELECT DISTINCT a.doc_id AS src, b.doc_id AS dst FROM p a JOIN p b ON a.line = b.line WHERE a.doc_id <> b.doc_id)"),
        "graph_knn10_embeddings_degree": f"{KNN} SELECT dst AS node_id, count(*) AS in_degree FROM nn GROUP BY dst",
        "graph_knn10_embeddings_edges": f"{KNN} SELECT src, dst FROM nn",
        "graph_typed_trade_degree": degree_sql("ed AS (SELECT DISTINCT o_orderkey * 4 + 1 AS src, o_custkey * 4 AS dst FROM orders UNION ALL SELECT DISTINCT l_partkey * 4 + 2, l_orderkey * 4 + 1 FROM lineitem UNION ALL SELECT DISTINCT l_suppkey * 4 + 3, l_partkey * 4 + 2 FROM lineitem)"),
        "gc_receptive": f"{gc} SELECT target, edge_ix, src, dst, layer FROM gc",
        "gc_induced": f"{gc}, rn AS (SELECT DISTINCT target, src AS node FROM gc UNION SELECT target, target FROM t), ind AS (SELECT a.target, e.src, e.dst FROM rn a JOIN e ON e.dst = a.node JOIN rn b ON b.target = a.target AND b.node = e.src) SELECT target, CAST(row_number() OVER (PARTITION BY target ORDER BY dst, src) - 1 AS INT) AS edge_ix, src, dst FROM ind",
        "gc_memory": f"{gc}, ids AS (SELECT target, src AS id FROM gc UNION SELECT target, dst FROM gc UNION SELECT target, target FROM t), nd AS (SELECT target, count(*) AS nodes FROM ids GROUP BY target), ee AS (SELECT target, count(*) AS edges FROM gc GROUP BY target) SELECT ee.target, edges, nodes, edges * 16 + nodes * 12 AS bytes FROM ee JOIN nd ON nd.target = ee.target",
        "size_quota_n30": f"{quota} SELECT target, size, pairs FROM quota",
        "kernel_weights": f"{fields_sql(most=30)}, sz AS (SELECT target, count(*) AS n FROM gc GROUP BY target), m AS (SELECT target, unnest(range(1, n)) AS size, n FROM sz), w AS (SELECT target, size, 1.0::DOUBLE / (size * (n - size)) AS w FROM m) SELECT target, size, round(w / sum(w) OVER (PARTITION BY target), 9) + 0.0 AS mass FROM w",
        "shard_balance_paired": f"{quota}, de AS (SELECT target, n, size, (row_number() OVER (PARTITION BY target ORDER BY size, i) - 1) % 4 AS shard FROM pr) SELECT target, shard::INT AS shard, (2 * count(*))::BIGINT AS rows, sum(size + (n - size))::BIGINT AS edges FROM de GROUP BY target, shard",
        "shard_balance_sequential": f"{quota}, bo AS (SELECT target, i, size FROM pr UNION ALL SELECT target, i, n - size FROM pr), ti AS (SELECT target, size, ntile(4) OVER (PARTITION BY target ORDER BY size, i) - 1 AS shard FROM bo) SELECT target, shard::INT AS shard, count(*) AS rows, sum(size)::BIGINT AS edges FROM ti GROUP BY target, shard",
        "coalition_source": f"{quota}, pp AS (SELECT target, n, size, row_number() OVER (PARTITION BY target ORDER BY size, i) - 1 AS pair FROM pr), sh AS (SELECT s::INT AS shard, s * 12500 // 4 AS lo, (s + 1) * 12500 // 4 AS hi FROM range(0, 4) r(s)), si AS (SELECT target, shard, unnest([size, n - size]) AS size FROM sh JOIN pp ON pair >= lo AND pair < hi) SELECT target, shard, count(*) AS rows, sum(size)::BIGINT AS edges FROM si GROUP BY target, shard",
        "mask_long_portable": f"{masks} SELECT target, pair_id, side, edge_ix, bit FROM bits",
        "mask_density": f"{masks} SELECT target, avg(bit) + 0.0 AS density, count(*) AS cells FROM bits GROUP BY target",
        "sum_model_scores": f"WITH {EDGES}, h1 AS (SELECT v.event_id AS id, v.x + coalesce(sum(u.x), 0) AS h FROM ev v LEFT JOIN e ON e.dst = v.event_id LEFT JOIN ev u ON u.event_id = e.src GROUP BY v.event_id, v.x) SELECT a.id AS node_id, round(a.h + coalesce(sum(b.h), 0), 6) + 0.0 AS score FROM h1 a LEFT JOIN e ON e.dst = a.id LEFT JOIN h1 b ON b.id = e.src GROUP BY a.id, a.h",
        "gcn_scores": f"""WITH {EDGES}, x0 AS (SELECT event_id AS id, floor(value) AS a, CAST(json_extract(props, '$.k') AS DOUBLE) AS b FROM events),
          m1 AS (SELECT v.id, (v.a + coalesce(sum(u.a), 0)) / (1 + count(u.id)) AS a, (v.b + coalesce(sum(u.b), 0)) / (1 + count(u.id)) AS b FROM x0 v LEFT JOIN e ON e.dst = v.id LEFT JOIN x0 u ON u.id = e.src GROUP BY v.id, v.a, v.b),
          h1 AS (SELECT id, greatest(a * 1.0 + b * 0.25, 0) AS a, greatest(a * -0.5 + b * 2.0, 0) AS b FROM m1),
          m2 AS (SELECT v.id, (v.a + coalesce(sum(u.a), 0)) / (1 + count(u.id)) AS a, (v.b + coalesce(sum(u.b), 0)) / (1 + count(u.id)) AS b FROM h1 v LEFT JOIN e ON e.dst = v.id LEFT JOIN h1 u ON u.id = e.src GROUP BY v.id, v.a, v.b)
          SELECT id AS node_id, round(a * 0.5 - b * 0.25 + 1e-9, 6) + 0.0 AS score FROM m2""",
        "shapley_enumerate": f"{fields_sql(most=10)}, {WALKS} SELECT target, player_id, phi FROM phi",
        "baseline_degree": f"{gc}, dg AS (SELECT target, dst, count(*) AS n FROM gc GROUP BY target, dst) SELECT gc.target, edge_ix AS player_id, (a.n + coalesce(b.n, 0))::DOUBLE AS phi FROM gc JOIN dg a ON a.target = gc.target AND a.dst = gc.dst LEFT JOIN dg b ON b.target = gc.target AND b.dst = gc.src",
        "baseline_random": f"{gc} SELECT target, edge_ix AS player_id, round({draw_sql('target', 'edge_ix', 5)} / 2147483647.0::DOUBLE, 9) + 0.0 AS phi FROM gc",
        "top_edges_10": f"{gc}, {WALKS}, rk AS (SELECT *, row_number() OVER (PARTITION BY target ORDER BY round(phi, 9) DESC, player_id) AS rank FROM phi) SELECT target, player_id, rank FROM rk WHERE rank <= 10",
        "fidelity_plus_minus": f"{gc}, {WALKS}, {FIDELITY} SELECT target, measure, setting, round(value, 6) + 0.0 AS value FROM fid",
        "fidelity_cube": f"{gc}, {WALKS}, {FIDELITY} SELECT measure, setting, round(avg(value), 4) + 0.0 AS value, count(*) AS n FROM fid GROUP BY CUBE (measure, setting)",
        "stream_daily": "SELECT date_trunc('day', ts)::TIMESTAMP AS at, user_id, count(*) AS n FROM events GROUP BY ALL",
        "players_by_day": f"{fields_sql(player='day_ix')}, {WALKS} SELECT target, player_id, phi FROM phi",
        "players_by_etype": """WITH e AS (SELECT DISTINCT o_orderkey * 4 + 1 AS src, o_custkey * 4 AS dst, 'places' AS et FROM orders UNION ALL SELECT DISTINCT l_partkey * 4 + 2, l_orderkey * 4 + 1, 'contains' FROM lineitem),
          t AS (SELECT c_custkey * 4 AS target FROM customer ORDER BY c_custkey LIMIT 10), g AS (SELECT target, src, dst, et FROM t JOIN e ON e.dst = t.target UNION SELECT t.target, b.src, b.dst, b.et FROM t JOIN e a ON a.dst = t.target JOIN e b ON b.dst = a.src),
          gc AS (SELECT target, src, dst, CAST(dense_rank() OVER (PARTITION BY target ORDER BY et) - 1 AS INT) AS player_id, (src % 4 + 1)::DOUBLE AS x FROM g), """ + WALKS + " SELECT target, player_id, phi FROM phi",
    }
    for name in ("shapley_walks", "edge_shapley_normal", "edge_shapley_cg", "edge_shapley_lagrange", "edge_shapley_tsqr", "edge_shapley_random_sizes", "edge_shapley_bernoulli", "baseline_single_task"):
        out[name] = phi
    for name in ("edge_shapley_cgls", "edge_shapley_fused"):
        out[name] = f"{fields_sql(how_many=10)}, {WALKS} SELECT target, player_id, phi FROM phi"
    return out
