"""Comparison explainers. Each gives ``target, player_id, phi`` like the reference method, so ranks and fidelity
measures are shared. Node scores become edge scores as the mean of both ends (``edge_from_nodes``).

Reductions of published methods are named where they are made: the perturbation model leaves out structure
learning, and the causal surrogate is a linear graph auto-encoder with a closed-form information flow.
"""

from __future__ import annotations


import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edge_credit.functions.kernel import mask_block
from edge_credit.functions.models import Gcn, LocalGraph, SumModel, anchors, softmax, value
from edge_credit.operators.predict import graph_of, per_row
from edge_credit.operators.receptive import portable_draw
from edge_credit.operators.solve import PHI, design, finish

#: Edges that a classifier is trained on at most.
TRAINED_EDGES = 200_000


def from_nodes(g: LocalGraph, score: np.ndarray, how: str = "mean") -> np.ndarray:
    """Scores of players from scores of the nodes at both ends of their edges."""
    a, b = score[g.src], score[g.dst]
    edge = {"mean": (a + b) / 2, "max": np.maximum(a, b), "product": a * b}[how]
    return np.bincount(g.player, edge, g.players)


def emit(packed: DataFrame, work) -> DataFrame:
    """``work`` of each target's graph gives the scores of its players."""

    def rows(row):
        g = graph_of(row)
        phi = np.asarray(work(g, int(row.target)), float)
        yield {"target": row.target, "player_id": np.arange(len(phi), dtype=np.int32), "phi": phi}

    return per_row(packed, rows, PHI)


def weight_gradient(model, g: LocalGraph, cls: int, at: np.ndarray, score: str = "prob", step: float = 1e-3, batch: int = 64) -> np.ndarray:
    """Derivative of the score by each edge weight at the soft mask ``at``, by central differences in batches."""
    n, out = len(at), np.zeros(len(at))
    for i in range(0, n, batch):
        some = np.arange(i, min(i + batch, n))
        up, down = np.repeat(at[None], len(some), 0), np.repeat(at[None], len(some), 0)
        up[np.arange(len(some)), some] += step
        down[np.arange(len(some)), some] -= step
        out[some] = (value(model, g, up, cls, score) - value(model, g, down, cls, score)) / (2 * step)
    return out


def input_gradient(model, g: LocalGraph, cls: int, score: str = "prob", step: float = 1e-4) -> np.ndarray:
    """(nodes, features) derivative of the score by the inputs."""
    full = np.ones((1, g.players))
    if isinstance(model, SumModel):
        reach = np.bincount(g.src[g.dst == g.v], minlength=len(g.x)) * 2.0
        near = g.src[g.dst == g.v]
        for u in near:
            np.add.at(reach, g.src[g.dst == u], 1.0)
        reach[g.v] += 1
        out = np.zeros_like(g.x)
        out[:, 0] = reach
        return out
    if isinstance(model, Gcn):  # by hand: back through the readout, the gate and the propagation
        m = g.edge_masks(full)
        deg = 1 + g.gather(m)[0]
        coef = 1 / np.sqrt(deg[g.src] * deg[g.dst]) if model.norm in ("recompute", "fixed") else 1 / deg[g.dst] if model.norm == "mean" else np.ones(len(g.src))
        own = 1 / deg if model.norm != "none" else np.ones(len(deg))
        z = g.x @ model.w1
        a = g.gather(coef[None, :, None] * z[None, g.src])[0] + own[:, None] * z + model.b1
        gate = (a > 0) if model.relu else np.ones_like(a)
        h = a * gate
        last = g.dst == g.v
        logits = (coef[last, None] * h[g.src[last]]).sum(0) + own[g.v] * h[g.v]
        logits = logits @ model.w2 + model.b2
        p = softmax(logits)
        dlogit = (np.eye(len(p))[cls] - p) * p[cls] if score == "prob" else np.eye(len(p))[cls]
        dh = np.zeros_like(h)
        np.add.at(dh, g.src[last], coef[last, None] * (model.w2 @ dlogit)[None])
        dh[g.v] += own[g.v] * (model.w2 @ dlogit)
        da = dh * gate
        dz = own[:, None] * da
        np.add.at(dz, g.src, coef[:, None] * da[g.dst])
        return dz @ model.w1.T
    base, out = g.x.copy(), np.zeros_like(g.x)
    for i in range(base.shape[0]):
        for j in range(base.shape[1]):
            for sign in (1, -1):
                x = base.copy()
                x[i, j] += sign * step
                out[i, j] += sign * value(model, LocalGraph(g.v, g.src, g.dst, x, g.player), full, cls, score)[0] / (2 * step)
    return out


def saliency(packed: DataFrame, model, score: str = "prob", how: str = "mean") -> DataFrame:
    """Gradient saliency: size of the input gradient of each node."""
    return emit(packed, lambda g, t: from_nodes(g, np.abs(input_gradient(model, g, anchors(model, g, score)[0], score)).sum(1), how))


def mask_optimise(packed: DataFrame, model, rounds: int = 20, rate: float = 0.3, size_cost: float = 0.005, entropy_cost: float = 0.01) -> DataFrame:
    """Per-instance mask: gradient descent on a sigmoid mask that keeps the predicted class likely, small and sharp."""

    def work(g, target):
        cls = anchors(model, g)[0]
        theta, m, v = np.full(g.players, 1.0), np.zeros(g.players), np.zeros(g.players)
        for t in range(1, rounds + 1):
            s = 1 / (1 + np.exp(-theta))
            down = -weight_gradient(model, g, cls, s, "logprob") + size_cost + entropy_cost * np.log(np.maximum(1e-9, (1 - s) / np.maximum(s, 1e-9)))
            d = down * s * (1 - s)
            m, v = 0.9 * m + 0.1 * d, 0.999 * v + 0.001 * d * d
            theta = theta - rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
        return 1 / (1 + np.exp(-theta))

    return emit(packed, work)


def edge_features(g: LocalGraph) -> np.ndarray:
    """Sender, receiver and target features of each edge, and where the edge lies."""
    x = g.x
    return np.hstack([x[g.src], x[g.dst], np.repeat(x[g.v][None], len(g.src), 0), (g.dst == g.v)[:, None], np.ones((len(g.src), 1))])


def mask_network_fit(packed: DataFrame, model, rounds: int = 12, rate: float = 0.2) -> np.ndarray:
    """Weights of one linear mask network for all graphs: tasks add up gradients of their targets, the driver takes
    a step. Training time counts apart from applying it."""
    theta, spark = None, packed.sparkSession
    width = packed.select(F.size(F.col("x")[0]).alias("w")).first()
    theta = np.zeros(3 * width.w + 2 if width else 2)
    for _ in range(rounds):
        shared = spark.sparkContext.broadcast(theta)

        def work(row, shared=shared):
            g = graph_of(row)
            f = edge_features(g)
            s = 1 / (1 + np.exp(-np.clip(f @ shared.value, -30, 30)))
            at = np.bincount(g.player, s, g.players) / np.maximum(1, np.bincount(g.player, minlength=g.players))
            down = -weight_gradient(model, g, anchors(model, g)[0], at, "logprob")[g.player] + 0.01
            yield {"g": [((down * s * (1 - s))[:, None] * f).sum(0).tolist()]}

        total = per_row(packed, work, "g array<double>").select(F.posexplode("g").alias("i", "g")).groupBy("i").agg(F.avg("g").alias("g")).orderBy("i").collect()
        step = np.array([r.g for r in total])
        theta = theta - rate * step / (np.linalg.norm(step) + 1e-9) if len(step) else theta
    return theta


def mask_network_apply(packed: DataFrame, theta: np.ndarray) -> DataFrame:
    return emit(packed, lambda g, t: np.bincount(g.player, 1 / (1 + np.exp(-np.clip(edge_features(g) @ theta, -30, 30))), g.players))


def perturb_dependence(packed: DataFrame, model, rounds: int = 200, share: float = 0.3) -> DataFrame:
    """Perturbation model: blank random nodes' features, mark rounds in which the score falls, and rate each node
    by the chi-square statistic of its two-by-two table."""

    def work(g, target):
        cls, full, _ = anchors(model, g)
        rng = np.random.Generator(np.random.Philox(key=[17, target & (2**63 - 1)]))
        hit = rng.random((rounds, len(g.x))) < share
        one = np.ones((1, g.players), bool)
        fell = np.array([value(model, LocalGraph(g.v, g.src, g.dst, np.where(h[:, None], 0, g.x), g.player), one, cls)[0] < full - 1e-9 for h in hit])
        a, b = hit[fell].sum(0) + 0.5, hit[~fell].sum(0) + 0.5
        c, d = fell.sum() + 1 - a, (~fell).sum() + 1 - b
        n = a + b + c + d
        return from_nodes(g, n * (a * d - b * c) ** 2 / ((a + b) * (c + d) * (a + c) * (b + d)))

    return emit(packed, work)


def causal_surrogate(packed: DataFrame, model, rounds: int = 64, rank: int = 4) -> DataFrame:
    """Linear stand-in for a causal generative explainer: the adjacency is coded by its leading factors; the flow
    of each factor to the score is the squared correlation under random factor strengths; an edge's score is its
    share of the factors, weighed by their flow. Approximate by design."""

    def work(g, target):
        cls = anchors(model, g)[0]
        adj = np.zeros((len(g.x), len(g.x)))
        adj[g.dst, g.src] = 1
        left, s, right = np.linalg.svd(adj, full_matrices=False)
        parts = [np.abs(s[i] * left[g.dst, i] * right[i, g.src]) for i in range(min(rank, len(s)))]
        rng = np.random.Generator(np.random.Philox(key=[23, target & (2**63 - 1)]))
        strength = rng.random((rounds, len(parts)))
        soft = np.clip(strength @ np.array(parts), 0, 1)
        masks = np.stack([np.bincount(g.player, m, g.players) / np.maximum(1, np.bincount(g.player, minlength=g.players)) for m in soft])
        y = value(model, g, masks, cls)
        centred = strength - strength.mean(0)
        flow = (centred.T @ (y - y.mean())) ** 2 / ((centred**2).sum(0) * ((y - y.mean()) ** 2).sum() + 1e-12)
        return np.bincount(g.player, np.array(parts).T @ flow, g.players)

    return emit(packed, work)


def linear_surrogate(packed: DataFrame, model, rounds: int = 128, ridge: float = 1e-3) -> DataFrame:
    """A ridge-fitted linear surrogate of the logit over random coalitions, decomposed into its terms by edge."""

    def work(g, target):
        cls = anchors(model, g)[0]
        rng = np.random.Generator(np.random.Philox(key=[29, target & (2**63 - 1)]))
        masks = rng.random((max(rounds, 2 * g.players), g.players)) < 0.5
        y = value(model, g, masks, cls, "logit")
        a = masks - 0.5
        return np.linalg.solve(a.T @ a + ridge * len(a) * np.eye(g.players), a.T @ (y - y.mean()))

    return emit(packed, work)


def node_shapley(packed: DataFrame, model, k: int | None = None, seed: int = 1, score: str = "prob", how: str = "mean") -> DataFrame:
    """Shapley values with nodes as players: a node that is out loses its edges; the target is always in."""

    def work(g, target):
        cls = anchors(model, g, score)[0]
        others = np.delete(np.arange(len(g.x)), g.v)
        n = len(others)

        def val(bits):
            present = np.ones((len(bits), len(g.x)), bool)
            present[:, others] = bits
            edges = present[:, g.src] & present[:, g.dst]
            return value(model, LocalGraph(g.v, g.src, g.dst, g.x, np.arange(len(g.src))), edges, cls, score)

        ends = val(np.array([np.ones(n, bool), np.zeros(n, bool)]))
        phi = np.zeros(len(g.x))
        if n == 1:
            phi[others] = ends[0] - ends[1]
        elif n > 1:
            rows = k or max(40, 4 * n)
            bits, wt = mask_block(n, rows, seed, target, 0, rows)
            a, b = design(bits, val(bits), wt, ends[1], ends[0], "eliminate")
            phi[others] = finish(np.linalg.lstsq(a, b, rcond=1e-12)[0], n, ends[1], ends[0], "eliminate")
        return from_nodes(g, phi, how)

    return emit(packed, work)


def single_task_shapley(packed: DataFrame, model, k: int | None = None, seed: int = 1, score: str = "prob", memory_gb: float = 4.0) -> DataFrame:
    """The same estimator in one task a target with a direct solve; ``status`` OOM where its matrix would not fit."""

    def work(row):
        g, n = graph_of(row), int(row.n)
        rows = k or max(40, 4 * n)
        if rows * n * 8 + n * n * 8 > memory_gb * 1e9:
            yield {"target": [row.target], "player_id": [None], "phi": [None], "status": ["OOM"]}
            return
        cls, full, empty = anchors(model, g, score)
        if n == 1:
            phi = np.array([full - empty])
        else:
            bits, wt = mask_block(n, rows, seed, int(row.target), 0, rows)
            a, b = design(bits, value(model, g, bits, cls, score), wt, empty, full, "eliminate")
            phi = finish(np.linalg.lstsq(a, b, rcond=1e-12)[0], n, empty, full, "eliminate")
        yield {"target": row.target, "player_id": np.arange(n), "phi": phi, "status": "OK"}

    return per_row(packed, work, "target bigint, player_id int, phi double, status string")


def degree_rank(gc: DataFrame) -> DataFrame:
    """Control: in-degree of the receiver plus that of the sender within the computational graph."""
    deg = gc.groupBy("target", "dst").agg(F.count(F.lit(1)).alias("deg"))
    two = deg.select("target", F.col("dst").alias("src"), F.col("deg").alias("more"))
    return gc.join(deg, ["target", "dst"]).join(two, ["target", "src"], "left").select("target", F.col("edge_ix").alias("player_id"), (F.col("deg") + F.coalesce("more", F.lit(0))).cast("double").alias("phi"))


def random_rank(gc: DataFrame, seed: int = 5) -> DataFrame:
    """Control: scores by a portable hash."""
    return gc.select("target", F.col("edge_ix").alias("player_id"), (portable_draw(F.col("target"), F.col("edge_ix"), seed) / 2147483647.0).alias("phi"))


def trained_gcn_of(nodes: DataFrame, edges: DataFrame, hidden: int = 64, rounds: int = 60, most_edges: int = TRAINED_EDGES) -> Gcn:
    """The classifier to explain, trained on a part of the graph of at most ``most_edges`` edges, chosen by a hash
    of the receiver (a documented bound; explaining itself is never bounded so)."""
    from edge_credit.functions.models import train_gcn

    some = edges.select("src", "dst").orderBy(portable_draw(F.col("dst")), "dst", "src").limit(most_edges).toPandas()
    ids = pd.unique(pd.concat([some["src"], some["dst"]]))
    rows = nodes.join(F.broadcast(nodes.sparkSession.createDataFrame(pd.DataFrame({"node_id": ids}))), "node_id").toPandas().sort_values("node_id")
    x, y = np.nan_to_num(np.stack(rows["x"])), rows["y"].to_numpy(int)
    def at(c):
        return np.searchsorted(rows["node_id"].to_numpy(), c.to_numpy())

    keep = some["src"].isin(rows["node_id"]) & some["dst"].isin(rows["node_id"])
    return train_gcn(x, at(some["src"][keep]), at(some["dst"][keep]), y, hidden, rounds)
