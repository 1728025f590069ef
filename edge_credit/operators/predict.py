"""Sampling and batched scoring fused in one Arrow stage: a task draws its pairs' masks and scores them at once."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from math import comb

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

from edge_credit.functions.kernel import mask_block
from edge_credit.functions.models import LocalGraph, anchors, local_graph, value
from edge_credit.operators.solve import GRAM, added_up, parts_of

BLOCK = 4096
#: Bytes of masks that a task holds at once; larger fields take fewer pairs a block.
MASK_BYTES = 64 << 20


def graph_of(row) -> LocalGraph:
    return local_graph(row.target, row.src, row.dst, row.player, row.node_ids, list(row.x))


def blocks(row, seed: int, policy: str, members: str, paired: bool) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """Masks and weights of a plan row, at most ``BLOCK`` pairs and some ``MASK_BYTES`` at a time (one pair at least)."""
    n = int(row.n)
    if n < 2:
        return
    step = max(1, min(BLOCK, MASK_BYTES // (2 * n)))
    for first in range(int(row["first"]), int(row["last"]), step):
        last = min(first + step, int(row["last"]))
        bits, weight = mask_block(n, int(row.k), seed, int(row.target), first, last, policy, members, paired)
        if len(bits):
            yield first, bits, weight


def per_row(plan: DataFrame, work: Callable[[pd.Series], Iterator[dict] | list], shape: str) -> DataFrame:
    """``work`` on each plan row, one after the other; its dicts become rows of ``shape``."""
    columns = [c.split()[0] for c in shape.split(", ")]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for _, row in batch.iterrows():
                for out in work(row):
                    yield pd.DataFrame(out, columns=columns)

    return plan.mapInPandas(run, shape)


def anchor_values(packed: DataFrame, model, score: str = "prob") -> DataFrame:
    """``target, n, cls, val_full, val_empty`` of each computational graph."""

    def work(row):
        cls, full, empty = anchors(model, graph_of(row), score)
        yield {"target": [row.target], "n": [int(row.n)], "cls": [cls], "val_full": [full], "val_empty": [empty]}

    return per_row(packed, work, "target bigint, n int, cls int, val_full double, val_empty double")


def score_rows(plan: DataFrame, model, seed: int = 1, policy: str = "proportional", members: str = "exact_size", paired: bool = True, score: str = "prob", batch: int = 50) -> DataFrame:
    """``target, shard, n, size, wt, y_hat, bits`` of every coalition; bits are packed, a bit for each player."""

    def work(row):
        g = graph_of(row)
        cls = anchors(model, g, score)[0]
        for _, bits, weight in blocks(row, seed, policy, members, paired):
            y = value(model, g, bits, cls, score, batch)
            yield {"target": row.target, "shard": row.shard, "n": int(row.n), "size": bits.sum(1), "wt": weight, "y_hat": y, "bits": [b.tobytes() for b in np.packbits(bits, axis=1)]}

    return per_row(plan, work, "target bigint, shard int, n int, size int, wt double, y_hat double, bits binary")


def once(bits: np.ndarray, weight: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Masks without repeats, weights added up, where masks of the smallest size must repeat; else as they are."""
    n, least = bits.shape[1], int(min(bits.sum(1).min(), (~bits).sum(1).min())) if len(bits) else 0
    if not len(bits) or comb(n, least) >= len(bits):
        return bits, weight
    packed = np.packbits(bits, axis=1)
    _, first, at = np.unique(packed.view(f"V{packed.shape[1]}")[:, 0], return_index=True, return_inverse=True)
    return bits[first], np.bincount(at, weight)


def score_grams(plan: DataFrame, model, seed: int = 1, policy: str = "proportional", members: str = "exact_size", paired: bool = True, score: str = "prob", batch: int = 50, constraint: str = "eliminate") -> DataFrame:
    """Normal equations of every target's coalitions, added up in the task that draws and scores them, so that no row
    leaves it (``solve.GRAM``): one a target and task where its shards come together."""

    def sums(batches: Iterator[pd.DataFrame]) -> Iterator[tuple]:
        for rows in batches:
            for _, row in rows.iterrows():
                g = graph_of(row)
                cls, full, empty = anchors(model, g, score)
                for _, bits, weight in blocks(row, seed, policy, members, paired):
                    bits, weight = once(bits, weight)
                    y = value(model, g, bits, cls, score, batch)
                    for a, b in parts_of(bits, y, weight, empty, full, constraint):
                        yield int(row.target), a, b, int(row.n), full, empty

    return plan.mapInPandas(lambda batches: added_up(sums(batches)), GRAM)


def score_masks(packed: DataFrame, masks: Callable[[pd.Series], list[tuple[str, np.ndarray]]], model, score: str = "prob") -> DataFrame:
    """``target, setting, y_hat`` of hand-made masks (a name and the players that stay) of each plan row."""

    def work(row):
        g = graph_of(row)
        cls = anchors(model, g, score)[0]
        made = masks(row)
        if made:
            yield {"target": row.target, "setting": [m[0] for m in made], "y_hat": value(model, g, np.array([m[1] for m in made]), cls, score)}

    return per_row(packed, work, "target bigint, setting string, y_hat double")
