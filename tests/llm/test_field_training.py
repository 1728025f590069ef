"""What the token field learns its transitions from, what reaches the driver, and repeated rows of a search."""

import itertools
from collections import Counter

import numpy as np

from edge_credit.llm import forest, toxicity


def test_expected_moves_equal_enumeration():
    rng = np.random.default_rng(3)
    lengths, moves, start = np.array([4, 1, 5, 2]), rng.normal(size=(2, 2)), 0.4
    emission = rng.normal(size=lengths.sum())
    heads = np.cumsum(lengths) - lengths
    later = np.setdiff1d(np.arange(len(emission)), heads)
    want = np.zeros((2, 2))
    for head, n in zip(heads, lengths, strict=True):
        total, counts = 0.0, np.zeros((2, 2))
        for path in itertools.product((0, 1), repeat=int(n)):
            steps = list(zip(path, path[1:], strict=False))
            mass = np.exp(start * path[0] + sum(emission[head + t] for t in range(n) if path[t]) + sum(moves[s] for s in steps))
            total += mass
            for s in steps:
                counts[s] += mass
        want += counts / total
    got = toxicity.expected_moves(emission, *toxicity.messages(emission, lengths, moves, start), moves, later)
    assert np.allclose(got, want) and np.isclose(got.sum(), len(later))
    alone = toxicity.messages(emission[:2], np.array([1, 1]), moves, start)
    assert toxicity.expected_moves(emission[:2], *alone, moves, np.zeros(0, int)).tolist() == [[0, 0], [0, 0]]


def test_a_repeated_id_brings_one_text(spark):
    documents = spark.createDataFrame([(1, f"text {i}") for i in range(50)] + [(2, "other"), (3, None), (None, "no id")], "doc_id long, text string")
    labels = spark.createDataFrame([(1, 1), (2, 0), (3, 0), (None, 1)], "doc_id long, toxic int")
    got = toxicity.bounded_sample(documents, labels, "toxic", 10)
    held = {r.doc_id for r in labels.where(toxicity.held_out()).collect()}
    assert set(got) == {pair for i, pair in ((1, ("text 0", 1)), (2, ("other", 0)), (3, ("", 0))) if i not in held}


def test_every_repeated_query_row_gets_its_own_answer(spark):
    rng = np.random.default_rng(9)
    rows = [(i, rng.normal(size=8).tolist()) for i in range(60)]
    rows += [rows[0], (20, rng.normal(size=8).tolist())]  # a whole repeat, and an id with two vectors
    table = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    from pyspark.sql import functions as F

    got = forest.nearest(table, F.col("vec_id") % 20 == 0).collect()
    assert Counter((r.query_id, r["rank"]) for r in got) == {(q, i): 1 if q == 40 else 2 for q in (0, 20, 40) for i in range(1, 21)}
    for q, v in [r for r in rows if r[0] % 20 == 0]:
        best = sorted((-float(np.dot(v, w)), i) for i, w in rows if i != q)[:20]
        mine = sorted((r["rank"], r.vec_id) for r in got if r.query_id == q)
        assert all((i + 1, vec) in mine for i, (_, vec) in enumerate(best))
