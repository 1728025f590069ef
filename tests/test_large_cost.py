"""Runs on large fields: draws of many pairs, sums in the drawing task, and only the neighbours that are asked for."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from edge_credit import workloads
from edge_credit.functions import models
from edge_credit.functions.kernel import draw, draws
from edge_credit.operators import predict, receptive, solve
from edge_credit.sources import graphs


def test_draws_of_many_pairs_are_those_of_each():
    sizes = np.array([1, 1, 1, 2, 5, 3, 5, 20, 39])
    for members in ("exact_size", "bernoulli"):
        got = draws(40, sizes, 3, 77, 11, members, 2)
        assert (got == [draw(40, int(s), 3, 77, 11 + i, members, 2) for i, s in enumerate(sizes)]).all()


def test_masks_that_must_repeat_are_scored_once():
    bits = np.eye(5, dtype=bool)[[0, 1, 2, 3, 4, 0, 0, 3]]
    one, weight = predict.once(bits, np.arange(8.0))
    assert len(one) == 5 and dict(zip(one.argmax(1).tolist(), weight.tolist(), strict=True)) == {0: 11.0, 1: 1.0, 2: 2.0, 3: 10.0, 4: 4.0}
    assert predict.once(bits[:5], np.ones(5))[0] is not None and len(predict.once(bits[:5], np.ones(5))[0]) == 5


@pytest.mark.parametrize("norm", ["recompute", "fixed", "mean", "none"])
def test_scores_of_reaching_states_are_those_of_all_nodes(norm):
    r = np.random.default_rng(4)
    pairs = r.permutation([(a, b) for a in range(12) for b in range(12) if a != b])[:70]
    g = models.LocalGraph(3, pairs[:, 0], pairs[:, 1], r.normal(size=(12, 3)), np.arange(70))
    model = models.seeded_gcn(3, 4, norm=norm)
    model.b1 = r.normal(size=64)
    masks = r.random((40, 70)) < r.random((40, 1))
    near = model.classes(g, masks)
    model.target_rows = False
    assert np.allclose(near, model.classes(g, masks), atol=1e-9)


def test_only_the_asked_neighbours_are_searched(spark, sf_dir):
    every = graphs.knn_embeddings(spark, sf_dir).persist()
    asked = spark.createDataFrame([(i,) for i in (0, 3, 7, 10**9)], "vec_id long")
    some = {tuple(r) for r in graphs.knn_embeddings(spark, sf_dir, asked=asked).select("src", "dst").collect()}
    assert some == {tuple(r) for r in every.where("dst IN (0, 3, 7)").select("src", "dst").collect()}
    edges, targets = graphs.knn_fields(spark, sf_dir, 4)
    chosen = sorted(r.target for r in targets.collect())
    assert chosen == sorted(r.target for r in receptive.large_targets(every, 4).collect())
    field = lambda e: {tuple(r) for r in receptive.extract(e, targets).collect()}
    assert field(edges) == field(every)
    dst = {r.dst for r in edges.select("dst").distinct().collect()}
    assert len(dst) < every.select("dst").distinct().count()


def test_sums_of_the_drawing_task_are_those_of_scored_rows(spark, sf_dir, monkeypatch):
    run = workloads.large_run(spark, sf_dir, "knn10_embeddings", k=500, how_many=2)
    by_rows = {(r.target, r.player_id): r.phi for r in solve.normal(run.rows, run.anchors).collect()}
    got = {(r.target, r.player_id): r.phi for r in run.phi.collect()}
    assert got.keys() == by_rows.keys() and max(abs(got[p] - by_rows[p]) for p in got) < 1e-9
    assert run.phi.groupBy("target").agg(F.count(F.lit(1))).count() == 2
