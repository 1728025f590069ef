"""Black-box node classifiers over masked computational graphs, as numpy kernels for Arrow workers.

A model scores a block of masks at once: the block is the first axis of every array, which is the block-diagonal
product without its zeros. Edges are sorted by destination, so messages are summed by segments.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

#: Bytes of messages or states that a scorer holds at once.
HELD = 64 << 20


@dataclass
class LocalGraph:
    """A computational graph with local node numbers; edge order is the players' order."""

    v: int
    src: np.ndarray
    dst: np.ndarray
    x: np.ndarray
    player: np.ndarray
    order: np.ndarray = field(init=False)
    starts: np.ndarray = field(init=False)
    heads: np.ndarray = field(init=False)

    def __post_init__(self):
        self.order = np.argsort(self.dst, kind="stable")
        self.heads, self.starts = np.unique(self.dst[self.order], return_index=True)

    @property
    def players(self) -> int:
        return int(self.player.max()) + 1 if len(self.player) else 0

    def into(self, node: int) -> slice | np.ndarray:
        """Numbers of the edges into a node, as a slice where they lie together."""
        i = int(np.searchsorted(self.heads, node))
        if i == len(self.heads) or self.heads[i] != node:
            return slice(0, 0)
        at = self.order[self.starts[i] : self.starts[i + 1] if i + 1 < len(self.starts) else None]
        return slice(int(at[0]), int(at[-1]) + 1) if at[-1] - at[0] == len(at) - 1 else at

    def edge_masks(self, masks: np.ndarray) -> np.ndarray:
        """(b, players) to (b, edges)."""
        return masks[:, self.player]

    def gather(self, messages: np.ndarray) -> np.ndarray:
        """(b, edges, ...) messages summed by destination: (b, nodes, ...)."""
        out = np.zeros((messages.shape[0], len(self.x), *messages.shape[2:]))
        if len(self.order):
            out[:, self.heads] = np.add.reduceat(messages[:, self.order], self.starts, axis=1)
        return out

    def pool(self, coef: np.ndarray, states: np.ndarray, nodes: np.ndarray) -> np.ndarray:
        """Senders' states (nodes, d), times (b, edges) coefficients, summed by destination: (b, ``nodes``, d). The
        messages exist for a few columns of the states at a time, within ``HELD`` bytes or one column."""
        out = np.empty((len(coef), len(nodes), states.shape[1]))
        step = max(1, HELD // max(1, 8 * coef.size))
        for c in range(0, states.shape[1], step):
            out[:, :, c : c + step] = self.gather(coef[:, :, None] * states[self.src, c : c + step])[:, nodes]
        return out

    def only(self, keep: np.ndarray) -> LocalGraph:
        """The same nodes with some of the edges."""
        return LocalGraph(self.v, self.src[keep], self.dst[keep], self.x, self.player[keep])


def local_graph(target: int, src, dst, player, node_ids, features) -> LocalGraph:
    ids = np.asarray(node_ids, np.int64)
    at = np.argsort(ids)
    ids, x = ids[at], np.nan_to_num(np.stack([np.asarray(f, float) for f in features])[at])
    def local(a):
        return np.searchsorted(ids, np.asarray(a, np.int64))

    return LocalGraph(int(np.searchsorted(ids, target)), local(src), local(dst), x, np.asarray(player, np.int64))


@dataclass(frozen=True)
class SumModel:
    """Each layer adds all incoming states; one number a node (the first feature). Exact Shapley values follow
    from its walks, so it is the model of the oracles."""

    layers: int = 2
    name: str = "sum"

    def row_bytes(self, g: LocalGraph) -> int:
        return 8 * (3 * len(g.src) + 2 * len(g.x))

    def classes(self, g: LocalGraph, masks: np.ndarray) -> np.ndarray:
        m = g.edge_masks(masks).astype(float)
        h = np.repeat(g.x[None, :, 0], len(masks), 0)
        for _ in range(self.layers):
            h = h + g.gather(m * h[:, g.src])
        return h[:, g.v, None]


@dataclass
class Gcn:
    """Two-layer graph convolution. ``norm``: degrees of the masked graph (recompute), of the whole one (fixed),
    mean over surviving senders and self (mean), or plain sums (none). Self-loops are part of the model."""

    w1: np.ndarray
    b1: np.ndarray
    w2: np.ndarray
    b2: np.ndarray
    norm: str = "recompute"
    relu: bool = True
    target_rows: bool = True
    name: str = "gcn"

    def row_bytes(self, g: LocalGraph) -> int:
        return 8 * (4 * len(g.src) + (4 * len(g.x) + 3 * self.w1.shape[1] if self.target_rows else 2 * len(g.x) * self.w1.shape[1]))

    def classes(self, g: LocalGraph, masks: np.ndarray) -> np.ndarray:
        m = g.edge_masks(masks).astype(float)
        b, nodes = len(m), len(g.x)
        if self.norm in ("recompute", "fixed"):
            sends = 1 / np.sqrt(1 + g.gather(m if self.norm == "recompute" else np.ones((1, len(g.src)))))
            takes = sends
        else:
            sends = np.ones((1, nodes))
            takes = 1 / (1 + g.gather(m)) if self.norm == "mean" else sends
        sends, takes = np.broadcast_to(sends, (b, nodes)), np.broadcast_to(takes, (b, nodes))
        z = g.x @ self.w1  # the same for every mask
        if self.target_rows:
            return self.reaching(g, m, sends, takes, z) @ self.w2 + self.b2
        coef, own = m * sends[:, g.src] * takes[:, g.dst], sends * takes
        h = g.pool(coef, z, np.arange(nodes)) + own[:, :, None] * z + self.b1
        h = np.maximum(h, 0) if self.relu else h
        out = g.gather(coef[:, :, None] * h[:, g.src]) + own[:, :, None] * h
        return out[:, g.v] @ self.w2 + self.b2

    def reaching(self, g: LocalGraph, m: np.ndarray, sends: np.ndarray, takes: np.ndarray, z: np.ndarray) -> np.ndarray:
        """What the target pools from the states that reach it, its own and its senders': (b, width). One product a
        node for the masks under which it reaches the target; a coefficient is the sender's factor times the
        receiver's, and the receiver's (above 0) is taken out of the product and of the activation."""
        last = np.flatnonzero(g.dst == g.v)
        near = np.unique(np.append(g.src[last], g.v))
        weight = np.zeros((len(m), len(near)))
        np.add.at(weight, (slice(None), np.searchsorted(near, g.src[last])), m[:, last])
        weight[:, np.searchsorted(near, g.v)] += 1
        weight *= sends[:, near] * takes[:, near] * takes[:, g.v, None]
        pooled = np.zeros((len(m), z.shape[1]))
        for i, v in enumerate(near.tolist()):
            into, rows = g.into(v), np.flatnonzero(weight[:, i])
            from_, rows = g.src[into], slice(None) if len(rows) == len(m) else rows
            w = weight[rows, i, None]
            own = np.empty((len(w), len(from_) + 2))
            np.multiply(m[rows, into] if isinstance(into, slice) or isinstance(rows, slice) else m[np.ix_(rows, into)], sends[rows][:, from_], out=own[:, :-2])
            own[:, -2], own[:, -1] = sends[rows, v], 1 / takes[rows, v]
            h = own @ np.concatenate([z[from_], z[v : v + 1], self.b1[None]])
            if self.relu:
                np.maximum(h, 0, out=h)
            h *= w
            pooled[rows] += h
        return pooled


@dataclass
class Gat:
    """Two-layer graph attention; heads are joined after the first layer and averaged after the second."""

    w1: np.ndarray  # (heads, features, width)
    a1: np.ndarray  # (heads, 2, width): receiver, sender
    w2: np.ndarray  # (heads, heads * width, classes)
    a2: np.ndarray
    slope: float = 0.2
    name: str = "gat"

    def row_bytes(self, g: LocalGraph) -> int:
        heads, _, width = self.w1.shape
        return 8 * heads * max(width, self.w2.shape[2]) * (2 * len(g.src) + 3 * len(g.x))

    def layer(self, g: LocalGraph, m: np.ndarray, h: np.ndarray, w: np.ndarray, a: np.ndarray) -> np.ndarray:
        """(b, nodes, heads, width) of states (b, nodes, features): softmax over surviving senders and self."""
        z = np.einsum("bnf,hfd->bnhd", h, w)
        recv, send = np.einsum("bnhd,hd->bnh", z, a[:, 0]), np.einsum("bnhd,hd->bnh", z, a[:, 1])
        def leaky(t):
            return np.where(t > 0, t, self.slope * t)

        own, raw = leaky(recv + send), leaky(recv[:, g.dst] + send[:, g.src])
        peak = own.copy()
        for_edges = np.where(m[:, :, None], raw, -np.inf)
        if len(g.order):
            peak[:, g.heads] = np.maximum(peak[:, g.heads], np.maximum.reduceat(for_edges[:, g.order], g.starts, axis=1))
        e_own, e = np.exp(own - peak), np.where(m[:, :, None], np.exp(np.minimum(raw - peak[:, g.dst], 0)), 0)
        total = e_own + g.gather(e)
        return (g.gather(e[..., None] * z[:, g.src]) + e_own[..., None] * z) / total[..., None]

    def classes(self, g: LocalGraph, masks: np.ndarray) -> np.ndarray:
        m = g.edge_masks(masks)
        h = self.layer(g, m, np.repeat(g.x[None], len(masks), 0), self.w1, self.a1)
        h = np.where(h > 0, h, np.expm1(np.minimum(h, 0))).reshape(len(masks), len(g.x), -1)
        return self.layer(g, m, h, self.w2, self.a2)[:, g.v].mean(1)


def softmax(z: np.ndarray) -> np.ndarray:
    e = np.exp(z - z.max(-1, keepdims=True))
    return e / e.sum(-1, keepdims=True)


def value(model, g: LocalGraph, masks: np.ndarray, cls: int, score: str = "prob", batch: int = 50) -> np.ndarray:
    """Score of one class for every mask, a batch at a time; a model of one output is taken as it is.

    ``model`` is any object with ``classes(graph, masks)``: logits (masks, classes) of ``graph.v`` when row i keeps
    the edges that ``graph.edge_masks(masks)[i]`` marks. Where it has ``row_bytes(graph)``, the memory of one mask,
    a batch is cut down to ``HELD`` bytes, or one mask."""
    out = []
    if hasattr(model, "row_bytes"):
        batch = max(1, min(batch, HELD // max(1, model.row_bytes(g))))
    for i in range(0, len(masks), batch):
        z = model.classes(g, masks[i : i + batch])
        if z.shape[1] == 1 or score == "logit":
            out.append(z[:, min(cls, z.shape[1] - 1)])
        else:
            p = softmax(z)[:, cls]
            out.append(np.log(np.maximum(p, 1e-300)) if score == "logprob" else p)
    return np.concatenate(out) if out else np.zeros(0)


def anchors(model, g: LocalGraph, score: str = "prob") -> tuple[int, float, float]:
    """Class predicted on the whole graph, its score there and on the graph without players."""
    full, empty = np.ones((1, g.players), bool), np.zeros((1, g.players), bool)
    cls = int(model.classes(g, full)[0].argmax())
    return cls, float(value(model, g, full, cls, score)[0]), float(value(model, g, empty, cls, score)[0])


def seeded_gcn(features: int, classes: int, hidden: int = 64, seed: int = 3, norm: str = "recompute") -> Gcn:
    r = np.random.default_rng(seed)
    return Gcn(r.normal(0, (2 / features) ** 0.5, (features, hidden)), np.zeros(hidden), r.normal(0, (2 / hidden) ** 0.5, (hidden, classes)), np.zeros(classes), norm)


def seeded_gat(features: int, classes: int, heads: int = 8, width: int = 8, seed: int = 3) -> Gat:
    r = np.random.default_rng(seed)
    return Gat(r.normal(0, features**-0.5, (heads, features, width)), r.normal(0, width**-0.5, (heads, 2, width)), r.normal(0, (heads * width) ** -0.5, (heads, heads * width, classes)), r.normal(0, classes**-0.5, (heads, 2, classes)))


def train_gcn(x: np.ndarray, src: np.ndarray, dst: np.ndarray, y: np.ndarray, hidden: int = 64, rounds: int = 80, rate: float = 0.05, seed: int = 3, norm: str = "recompute") -> Gcn:
    """Full-batch training of the classifier on a graph that fits one machine, by Adam with its own gradients."""
    n, classes = len(x), int(y.max()) + 1
    g = LocalGraph(0, src, dst, x, np.arange(len(src)))
    deg = 1 + g.gather(np.ones((1, len(src))))[0]
    coef, own = 1 / np.sqrt(deg[src] * deg[dst]), 1 / deg
    back = LocalGraph(0, dst, src, x, np.arange(len(src)))
    heads = np.unique(dst)
    dense = None
    if 8 * len(heads) * n <= HELD and len(src) * 50 >= len(heads) * n:  # few receivers of many senders: a product is quicker
        dense = np.zeros((len(heads), n))
        np.add.at(dense, (np.searchsorted(heads, dst), src), coef)

    def spread(h, graph):
        if dense is None:
            return graph.gather(coef[None, :, None] * h[None, graph.src])[0] + own[:, None] * h
        out = own[:, None] * h
        if graph is g:
            out[heads] += dense @ h
        else:
            out += dense.T @ h[heads]
        return out

    model = seeded_gcn(x.shape[1], classes, hidden, seed, norm)
    p = {"w1": model.w1, "b1": model.b1, "w2": model.w2, "b2": model.b2}
    m, v = ({k: np.zeros_like(a) for k, a in p.items()} for _ in range(2))
    sx, hot = spread(x, g), np.eye(classes)[y]
    for t in range(1, rounds + 1):
        a = sx @ p["w1"] + p["b1"]
        h = np.maximum(a, 0)
        sh = spread(h, g)
        dz = (softmax(sh @ p["w2"] + p["b2"]) - hot) / n
        da = spread(dz @ p["w2"].T, back) * (a > 0)
        grads = {"w1": sx.T @ da + 1e-4 * p["w1"], "b1": da.sum(0), "w2": sh.T @ dz + 1e-4 * p["w2"], "b2": dz.sum(0)}
        for k, d in grads.items():
            m[k], v[k] = 0.9 * m[k] + 0.1 * d, 0.999 * v[k] + 0.001 * d * d
            p[k] = p[k] - rate * (m[k] / (1 - 0.9**t)) / (np.sqrt(v[k] / (1 - 0.999**t)) + 1e-8)
    return Gcn(p["w1"], p["b1"], p["w2"], p["b2"], norm)
