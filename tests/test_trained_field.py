"""The shared-line graph's small fields and training edges, found without making its edges."""

import numpy as np
from pyspark.sql import functions as F

from edge_credit.functions import models
from edge_credit.operators import receptive
from edge_credit.sources import degrees, graphs


def test_fields_and_training_edges_are_those_of_the_whole_graph(spark, sf_dir):
    lines, every = graphs.document_lines(spark, sf_dir), graphs.doc_every_shared_line(spark, sf_dir).persist()
    own, degree = degrees.own_keys(lines, "line", "doc_id").persist(), degrees.shared_degree(lines, "line", "doc_id").persist()
    for least, most in ((8, 80), (2, 30)):
        targets = degrees.small_fields(own, degree, 8, least, most)
        chosen = sorted(r.target for r in targets.collect())
        assert chosen == sorted(r.target for r in receptive.choose_targets(every, 8, least, most).collect())
        field = lambda e, t=targets: {tuple(r) for r in receptive.extract(e, t).collect()}
        made = degrees.field_edges(own, targets)
        assert field(made) == field(every)
    order = [receptive.portable_draw(F.col("dst")), "dst", "src"]
    first = lambda e, n: [tuple(r) for r in e.select("src", "dst").orderBy(*order).limit(n).collect()]
    for n in (500, 10**6):
        made = degrees.edges_into(own, degrees.first_receivers(degree, n)).persist()
        assert first(made, n) == first(every, n)
        assert n > 500 or made.count() < every.count()


def test_training_by_products_is_training_by_messages(monkeypatch):
    r = np.random.default_rng(6)
    dst, src = np.nonzero(r.random((4, 60)) < 0.6)
    x, y = r.normal(size=(60, 5)), r.integers(0, 3, 60)
    by_products = models.train_gcn(x, src, dst, y, hidden=8, rounds=20)
    monkeypatch.setattr(models, "HELD", 0)
    by_messages = models.train_gcn(x, src, dst, y, hidden=8, rounds=20)
    assert np.allclose(by_products.w1, by_messages.w1, atol=1e-8) and np.allclose(by_products.w2, by_messages.w2, atol=1e-8)
