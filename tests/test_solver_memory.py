"""Wide masks become doubles a few rows at a time; the sums don't depend on how many."""

import tracemalloc

import numpy as np
import pandas as pd

from edge_credit.operators import solve


def rows_of(n, rows):
    r = np.random.default_rng(2)
    bits = [np.packbits(b).tobytes() for b in r.random((rows, n)) < 0.5]
    return pd.DataFrame({"target": 1, "n": n, "bits": bits, "y_hat": r.random(rows), "wt": r.random(rows), "val_empty": 0.0, "val_full": 1.0})


def test_a_batch_of_wide_rows_fits():
    group = rows_of(9900, 3000)
    tracemalloc.start()
    count = sum(len(a) for a, _ in solve.systems(group, "eliminate"))
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert count == 3000 and peak < 6 * solve.HELD


def test_blocks_add_up(monkeypatch):
    group = rows_of(13, 101)
    whole = next(solve.systems(group, "eliminate"))
    monkeypatch.setattr(solve, "HELD", 8 * 13 * 7)
    some = list(solve.systems(group, "eliminate"))
    assert len(some) == 15 and np.array_equal(np.concatenate([a for a, _ in some]), whole[0]) and np.array_equal(np.concatenate([b for _, b in some]), whole[1])
