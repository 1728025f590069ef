"""The attribution engine against hand examples, definitions, closed forms and SQL."""

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from edge_credit import workloads
from edge_credit.functions import kernel, models
from edge_credit.operators import baselines, coalitions, exact, predict, rank, receptive, solve
from edge_credit.plans import cost
from edge_credit.plans.explain import explain
from edge_credit.sources import graphs
from edge_credit.streaming import edges as streams

SUM = models.SumModel()


@pytest.fixture(scope="module")
def hand(spark):
    edges = spark.createDataFrame([(1, 0), (2, 0), (3, 1), (1, 2), (0, 1)], "src long, dst long")
    nodes = spark.createDataFrame([(i, [float(i + 1)], 0) for i in range(4)], "node_id long, x array<double>, y int")
    return edges, nodes, spark.createDataFrame([(0,)], "target long")


def random_graph(seed, nodes=7, edges=10, width=3):
    r = np.random.default_rng(seed)
    pairs = sorted({(int(a), int(b)) for a, b in r.integers(0, nodes, (edges * 3, 2)) if a != b})
    pick = r.permutation(len(pairs))[:edges]
    src, dst = np.array([pairs[i] for i in sorted(pick)]).T
    return models.LocalGraph(int(dst[0]), src, dst, r.normal(size=(nodes, width)), np.arange(len(src)))


def gcns():
    return [models.seeded_gcn(3, 4, 8, norm=n) for n in ("recompute", "fixed", "mean", "none")]


def test_hand_example(hand):
    edges, nodes, targets = hand
    run = explain(edges, nodes, targets, SUM)
    got = {(r.src, r.dst): (round(r.phi, 9), r["rank"]) for r in run.attributions().collect()}
    assert got == {(1, 0): (6.5, 2), (2, 0): (7.0, 1), (3, 1): (2.0, 3), (1, 2): (1.0, 4), (0, 1): (0.5, 5)}
    a = run.anchors.first()
    assert (a.val_full, a.val_empty) == (18.0, 1.0)
    fid = {(r.measure, r.setting): r.value for r in rank.fidelity(run.packed, rank.ranked(run.phi), run.anchors, SUM, [0, 1, 2, 5], [0.0, 0.3, 0.6]).collect()}
    assert fid[("plus", 0.0)] == 0 and fid[("plus", 1.0)] == 8 and fid[("plus", 2.0)] == 17 and fid[("plus", 5.0)] == 17
    assert fid[("minus", 0.0)] == 0 and fid[("minus", 0.3)] == 1 and fid[("minus", 0.6)] == 7
    assert rank.efficiency_gap(run.phi, run.anchors).first().gap < 1e-9


def test_quota_and_balance(spark):
    assert kernel.pair_quota(30, 25000).tolist() == [3264, 1690, 1169, 910, 757, 657, 588, 538, 501, 473, 453, 438, 428, 423, 211]
    for n in range(2, 40):
        q = kernel.pair_quota(n, 999)
        assert q.sum() == 500 and all(a >= b for a, b in zip(q[: (n - 1) // 2], q[1 : (n - 1) // 2], strict=False))
    paired = coalitions.shard_balance(spark, 30, 25000, 4).collect()
    assert {(r.rows, r.edges) for r in paired} == {(6250, 93750)}
    worst = max(r.edges for r in coalitions.shard_balance(spark, 30, 25000, 4, "sequential").collect())
    assert worst > 93750


def test_pairs_complete_each_other():
    bits, wt = kernel.mask_block(13, 200, 3, 5, 0, 100)
    assert bits.shape == (200, 13) and bits.mean() == 0.5 and not (bits[0::2] & bits[1::2]).any() and (bits[0::2] | bits[1::2]).all()
    again, _ = kernel.mask_block(13, 200, 3, 5, 40, 60)
    assert (again == bits[80:120]).all() and (wt > 0).all()
    for policy in ("random", "uniform"):
        b, _ = kernel.mask_block(13, 50, 3, 5, 0, 25, policy, "bernoulli")
        assert ((b.sum(1) > 0) & (b.sum(1) < 13)).all()


def test_models_agree_between_plans_and_batches():
    for seed in range(6):
        g = random_graph(seed)
        masks = np.random.default_rng(seed).random((40, 10)) < 0.5
        for m in gcns():
            fast = m.classes(g, masks)
            m.target_rows = False
            assert np.allclose(fast, m.classes(g, masks))
        for m in [*gcns(), models.seeded_gat(3, 4)]:
            one = models.value(m, g, masks, 1, batch=1)
            assert np.allclose(one, models.value(m, g, masks, 1, batch=50))
            alone = [m.classes(g.only(np.flatnonzero(k)), np.ones((1, 10), bool))[0] for k in masks[:5] if k.any()]
            if m.name == "gat" or m.norm != "fixed":
                assert np.allclose(alone, m.classes(g, masks[:5])[[k.any() for k in masks[:5]]])


@pytest.mark.parametrize("seed", range(3))
def test_full_enumeration_is_the_definition(seed):
    g = random_graph(seed, edges=8)
    for m in [*gcns(), models.seeded_gat(3, 4), SUM]:
        cls, full, empty = models.anchors(m, g)
        bits, wt = kernel.mask_block(8, 0, 0, 0, 0, 254, "exhaustive")
        a, b = solve.design(bits, models.value(m, g, bits, cls), wt, empty, full, "eliminate")
        phi = solve.finish(np.linalg.lstsq(a, b, rcond=None)[0], 8, empty, full, "eliminate")
        want = exact.exact_small(8, lambda mask, m=m, cls=cls: models.value(m, g, (mask >> np.arange(8) & 1).astype(bool)[None], cls)[0])
        assert np.abs(phi - want).max() < 1e-9
        loose = np.linalg.lstsq(*solve.design(bits, models.value(m, g, bits, cls), wt, empty, full, "none"), rcond=None)[0]
        assert loose.shape == phi.shape


def test_new_over_old_and_not_the_reverse():
    r = np.random.default_rng(0)
    a, b = r.normal(size=(200, 12)) * r.uniform(0.2, 3, 12), r.normal(size=200)
    want = np.linalg.lstsq(a, b, rcond=None)[0]

    def run(upside_down):
        x, s = np.zeros(12), a.T @ b
        u = s
        for _ in range(12):
            v = a @ u
            t = (s @ s) / (v @ v)
            x = x + t * u
            new = a.T @ (b - a @ x)
            ratio = (s @ s) / (new @ new) if upside_down else (new @ new) / (s @ s)
            u, s = new + ratio * u, new
        return np.abs(x - want).max()

    assert run(False) < 1e-8 < 1e-3 < run(True)


def test_solvers_and_partitions_agree(spark, sf_dir):
    nodes, edges, targets = workloads.field(spark, sf_dir, how_many=5, most=30)
    gc = receptive.extract(edges, targets)
    packed = receptive.pack(gc, workloads.scaled(nodes)).persist()
    model = models.seeded_gcn(3, 5, 16)
    anchors = predict.anchor_values(packed, model)
    results = {}
    for shards in (1, 3):
        rows = predict.score_rows(coalitions.plan(packed, 200, shards), model).persist()
        assert rows.count() == 5 * 200
        for name, phi in (("normal", solve.normal(rows, anchors)), ("lagrange", solve.normal(rows, anchors, "lagrange")), ("tsqr", solve.tsqr(rows, anchors)), ("cgls", None), ("fused", None)):
            if shards == 1 or name == "normal":
                phi = solve.cgls(rows, anchors, tol=1e-8, fused=name == "fused") if phi is None else phi
                results[name, shards] = {(r.target, r.player_id): r.phi for r in phi.collect()}
    first = results["normal", 1]
    single = {(r.target, r.player_id): r.phi for r in baselines.single_task_shapley(packed, model, 200).collect()}
    for got in [*results.values(), single]:
        assert got.keys() == first.keys() and max(abs(got[k] - first[k]) for k in first) < 1e-5


@pytest.mark.parametrize("name", ["shapley_walks", "shapley_enumerate", "edge_shapley_normal", "edge_shapley_cg", "edge_shapley_bernoulli", "gc_receptive", "gc_induced", "players_by_day", "players_by_etype", "fidelity_plus_minus", "mask_long_portable", "gcn_scores", "stream_daily"])
def test_queries_equal_sql(spark, sf_dir, name):
    con = duckdb.connect()
    for t in ("customer", "orders", "lineitem", "events"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf_dir}/{t}.parquet')")
    want = con.execute(workloads.oracle_sql()[name]).df()
    got = workloads.queries()[name](spark, sf_dir).toPandas()
    columns = sorted(want.columns)
    assert sorted(got.columns) == columns
    rows = [sorted(map(tuple, f[columns].astype(str).replace(r"\.0$", "", regex=True).values.tolist())) for f in (got, want)]
    assert rows[0] == rows[1]


def test_degenerate_targets(spark):
    edges = spark.createDataFrame([(1, 0), (1, 0), (2, 1), (3, 2), (5, 4)], "src long, dst long")
    nodes = spark.createDataFrame([(i, [float("nan") if i == 3 else float(i)], 0) for i in range(7)], "node_id long, x array<double>, y int")
    targets = spark.createDataFrame([(0,), (4,), (6,)], "target long")
    run = explain(edges, nodes, targets, SUM, k=7)
    got = {}
    for r in run.attributions().collect():
        got.setdefault(r.target, {})[(r.src, r.dst)] = round(r.phi, 9)
    assert got == {0: {(1, 0): 3.0, (2, 1): 1.0}, 4: {(5, 4): 10.0}}


def test_fanout_caps(spark, sf_dir):
    _, edges, targets = workloads.field(spark, sf_dir, how_many=10)
    gc = receptive.extract(edges, targets, hops=2, fanout=[3, 2])
    assert gc.groupBy("target", "dst").count().where("count > 5").isEmpty()
    assert gc.where("layer = 1").groupBy("target").count().where("count > 3").isEmpty()


@pytest.mark.parametrize("name", ["saliency", "mask_optimise", "perturb_dependence", "causal_surrogate", "linear_surrogate", "node_shapley"])
def test_baselines_score_every_edge(spark, sf_dir, name):
    gc, packed = workloads.small_packed(spark, sf_dir, 3, 14)
    kw = {"rounds": 3} if name == "mask_optimise" else {}
    rows = getattr(baselines, name)(packed, workloads.classifier(), **kw).collect()
    assert len(rows) == gc.count() and all(np.isfinite(r.phi) for r in rows)


def test_saliency_gradient_is_right():
    g = random_graph(2)
    m = models.seeded_gcn(3, 4, 8)
    cls = models.anchors(m, g)[0]
    full = np.ones((1, g.players), bool)
    got = baselines.input_gradient(m, g, cls)
    for i, j in ((0, 0), (g.v, 1), (3, 2)):
        x = [g.x.copy(), g.x.copy()]
        x[0][i, j] += 1e-5
        x[1][i, j] -= 1e-5
        want = np.subtract(*[models.value(m, models.LocalGraph(g.v, g.src, g.dst, y, g.player), full, cls)[0] for y in x]) / 2e-5
        assert abs(got[i, j] - want) < 1e-6


def test_reference_beats_controls(spark, sf_dir):
    rows = {(r.method, r.measure, r.setting): r.value for r in workloads.method_table(spark, sf_dir).collect()}
    assert rows["shapley", "plus", 3.0] >= rows["random", "plus", 3.0] and rows["shapley", "plus", 3.0] >= rows["degree", "plus", 3.0]
    assert rows["shapley", "minus", 0.6] <= rows["random", "minus", 0.6]


def test_costs():
    assert cost.sampler(30, 25000, 4)["bits"] == 93750
    assert cost.predict(10, 5, 4, 50, 100) == {"flops": 100 * (40 + 80), "numbers": 50 * 35}
    assert cost.cgls_traffic(10, 1000, 8)["bytes"] == 80000


def test_stream_threads_equal_lag(spark, sf_dir, tmp_path):
    events = graphs.table(spark, sf_dir, "events")
    path = str(tmp_path / "events")
    events.repartitionByRange(3, "ts").write.parquet(path)
    got = streams.collect_stream(streams.threads(streams.event_stream(spark, path, files_at_once=10)), "threads_test", checkpoint=str(tmp_path / "cp")).collect()
    from pyspark.sql import Window

    want = events.withColumn("src", F.lag("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))).where("src is not null").select("user_id", "src", F.col("event_id").alias("dst")).collect()
    assert sorted(map(tuple, got)) == sorted(map(tuple, want))


def bare_rank(n, target):
    sizes = kernel.pair_sizes(n, max(40, 4 * n), "proportional", 1, target)
    bits = np.array([kernel.draw(n, int(s), 1, target, p) for p, s in enumerate(sizes)], float)
    return np.linalg.matrix_rank(bits[:, :-1] - bits[:, -1:])


def test_draws_that_leave_values_open_are_made_anew(spark):
    n = 10
    target = next(t for t in range(1, 3000) if bare_rank(n, t) < n - 1)
    bits, _ = kernel.mask_block(n, 40, 1, target, 0, 20)
    assert np.linalg.matrix_rank(bits[:, :-1].astype(float) - bits[:, -1:]) == n - 1
    assert (kernel.mask_block(n, 40, 1, target, 5, 9)[0] == bits[10:18]).all()
    edges = spark.createDataFrame([(target + i, target + i // 4) for i in range(1, n + 1)], "src long, dst long")
    nodes = spark.createDataFrame([(target + i, [float(i * i)], 0) for i in range(n + 1)], "node_id long, x array<double>, y int")
    targets = spark.createDataFrame([(target,)], "target long")
    for solver in ("normal", "tsqr", "cg", "fused"):
        run = explain(edges, nodes, targets, SUM, solver=solver)
        want = {r.player_id: r.phi for r in exact.shapley_walks(receptive.group_players(run.gc), nodes).collect()}
        assert all(abs(r.phi - want[r.player_id]) < 1e-6 for r in run.phi.collect()) and len(want) == run.packed.first().n
