"""Sampler and scorers on fields of tens of thousands of edges, and a classifier that only offers ``classes``."""

import time
import tracemalloc

import numpy as np
import pandas as pd
import pytest

from edge_credit.functions import models
from edge_credit.functions.kernel import kernel_weight, mask_block, pair_quota
from edge_credit.operators import predict


def star_of_stars(edges: int, features: int = 16) -> models.LocalGraph:
    r, nodes = np.random.default_rng(5), edges // 2
    dst = np.concatenate([np.zeros(edges // 4, int), r.integers(1, edges // 4, edges - edges // 4)])
    return models.LocalGraph(0, r.integers(1, nodes, edges), dst, r.normal(size=(nodes, features)), np.arange(edges))


def test_quota_of_wide_fields_is_whole_quick_and_monotone():
    began = time.perf_counter()
    quota = pair_quota(100_000, 600_000)
    assert time.perf_counter() - began < 2
    assert quota.sum() == 300_000 and len(quota) == 50_000 and (quota >= 0).all()
    assert (np.diff(quota[:-1]) <= 1).all()


def test_kernel_weight_of_many_players_keeps_the_ratio_of_sizes():
    assert kernel_weight(2000, 1) / kernel_weight(2000, 2) == pytest.approx(2 * 1998 / 1999 * 1999 / 2, rel=1e-9)


def test_blocks_and_scores_of_a_wide_field_stay_within_their_bytes():
    n = 50_000
    row = pd.Series({"n": n, "k": 2000, "target": 7, "first": 0, "last": 700})
    sizes = [len(bits) * n for _, bits, _ in predict.blocks(row, 1, "proportional", "exact_size", True)]
    assert len(sizes) > 1 and max(sizes) <= predict.MASK_BYTES
    g, model = star_of_stars(n), models.seeded_gcn(16, 3)
    masks = mask_block(n, 2000, 1, 7, 0, 8)[0]
    tracemalloc.start()
    scores = models.value(model, g, masks, 0)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert scores.shape == (16,) and np.isfinite(scores).all() and peak < 12 * models.HELD


def test_sliced_columns_and_whole_messages_agree(monkeypatch):
    g, model = star_of_stars(400), models.seeded_gcn(16, 3)
    masks = mask_block(400, 40, 1, 7, 0, 20)[0]
    whole = model.classes(g, masks)
    monkeypatch.setattr(models, "HELD", 1)
    assert np.allclose(whole, model.classes(g, masks)) and np.allclose(models.value(model, g, masks, 1), models.softmax(whole)[:, 1])


def test_any_object_with_classes_is_scored():
    class Degree:
        def classes(self, g, masks):
            return g.edge_masks(masks)[:, g.dst == g.v].sum(1).astype(float)[:, None]

    g = star_of_stars(400)
    masks = mask_block(400, 40, 1, 7, 0, 20)[0]
    assert models.value(Degree(), g, masks, 0, batch=7).tolist() == masks[:, :100].sum(1).tolist()


def test_conjugate_gradients_solve_normal_equations():
    from edge_credit.operators import solve

    a, b = np.random.default_rng(2).normal(size=(200, 30)), np.random.default_rng(3).normal(size=200)
    gram, right = a.T @ a, a.T @ b
    assert np.allclose(solve.conjugate(gram, right), np.linalg.solve(gram, right))
    assert solve.conjugate(np.zeros((3, 3)), np.zeros(3)).tolist() == [0, 0, 0] and len(solve.conjugate(np.zeros((0, 0)), np.zeros(0))) == 0
    with pytest.raises(ValueError):
        solve.solve_normal(gram, right, 31, 0.0, 1.0, "lagrange", method="cg")
