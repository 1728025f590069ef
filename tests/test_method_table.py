"""The method table has every method."""

from edge_credit import workloads


def test_every_method_is_in_the_table(spark, sf_dir):
    rows = workloads.method_table(spark, sf_dir).collect()
    want = {"shapley", "saliency", "random", "degree", "surrogate", "node_shapley", "mask_optimiser", "mask_network", "perturbation", "causal_surrogate", "single_task"}
    assert {r.method for r in rows} == want and len({r.targets for r in rows}) == 1
    assert len({(r.measure, r.setting) for r in rows}) * len(want) == len(rows)
