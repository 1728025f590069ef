"""Targets with large fields: their choice, and a run on two of them."""

from edge_credit import workloads
from edge_credit.operators import receptive
from edge_credit.sources import graphs


def fields(edges):
    into = {}
    for r in edges.collect():
        into.setdefault(r.dst, []).append(r.src)
    return {v: sum(1 + len(into.get(u, [])) for u in us) for v, us in into.items()}


def test_large_targets_have_no_upper_bound(spark, sf_dir):
    edges = graphs.event_thread_day(spark, sf_dir).select("src", "dst").persist()
    n = fields(edges)
    got = {r.target for r in receptive.large_targets(edges, 50).collect()}
    assert len(got) == 50 and min(n[t] for t in got) >= sorted(n.values())[-50] > workloads.MOST
    got = {r.target for r in receptive.large_targets(edges, 50, least=70).collect()}
    assert len(got) == 50 and (all(n[t] >= 70 for t in got) or {t for t in n if n[t] >= 70} <= got)


def test_large_fields_are_explained(spark, sf_dir):
    run = workloads.large_run(spark, sf_dir, "cobuy_customer_month", k=1200, how_many=2)
    sizes = {r.target: r.n for r in run.packed.select("target", "n").collect()}
    assert len(sizes) == 2 and min(sizes.values()) > workloads.MOST
    total = {}
    for r in run.phi.collect():
        total.setdefault(r.target, []).append(r.phi)
    for r in run.anchors.collect():
        assert len(total[r.target]) == sizes[r.target]
        assert abs(sum(total[r.target]) - (r.val_full - r.val_empty)) < 1e-6


def test_large_runs_are_registered():
    known = workloads.queries()
    assert all(f"edge_shapley_large_{g}" in known for g in workloads.LARGE)
