"""Weighted least squares for Shapley values: direct, tall-skinny QR, and conjugate gradients, all targets at once.

Rows stay where they are; what moves is an n x n or an n-vector a target and task. Constraints: ``eliminate``
(default) makes the values sum to val(all) - val(none) exactly by replacing the last player; ``none`` fits raw
outputs; ``offset`` subtracts val(none); ``heavy_rows`` adds the full coalition with a large weight; ``lagrange``
solves the bordered system. Only ``eliminate`` and ``lagrange`` give Shapley values of any game when all
coalitions are listed.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

HEAVY = 1e6
#: Bytes of a matrix of doubles that a task makes of masks at once.
HELD = 64 << 20


def design(bits: np.ndarray, y: np.ndarray, wt: np.ndarray, empty: float, full: float, constraint: str) -> tuple[np.ndarray, np.ndarray]:
    """Row-scaled matrix and right side of the system that is left after the constraint."""
    root = np.sqrt(wt)[:, None]
    m = bits.astype(float)
    if constraint == "eliminate":
        return (m[:, :-1] - m[:, -1:]) * root, (y - empty - m[:, -1] * (full - empty)) * root[:, 0]
    return m * root, (y if constraint == "none" else y - empty) * root[:, 0]


def unpack(group: pd.DataFrame) -> np.ndarray:
    n = int(group["n"].iloc[0])
    return np.unpackbits(np.frombuffer(b"".join(group["bits"]), np.uint8).reshape(len(group), -1), axis=1, count=n).astype(bool)


def systems(group: pd.DataFrame, constraint: str) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Matrix and right side of one target's rows, some at a time: ``HELD`` bytes of doubles, or one row."""
    first = group.iloc[0]
    step = max(1, HELD // (8 * int(first["n"])))
    for at in range(0, len(group), step):
        some = group.iloc[at : at + step]
        yield design(unpack(some), some["y_hat"].to_numpy(), some["wt"].to_numpy(), first["val_empty"], first["val_full"], constraint)


def parts_of(bits: np.ndarray, y: np.ndarray, wt: np.ndarray, empty: float, full: float, constraint: str) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """``systems`` of masks that are at hand."""
    step = max(1, HELD // (8 * bits.shape[1]))
    for at in range(0, len(bits), step):
        some = slice(at, at + step)
        yield design(bits[some], y[some], wt[some], empty, full, constraint)


def finish(x: np.ndarray, n: int, empty: float, full: float, constraint: str) -> np.ndarray:
    return np.append(x, full - empty - x.sum()) if constraint == "eliminate" else x


def conjugate(gram: np.ndarray, right: np.ndarray, tolerance: float = 1e-12) -> np.ndarray:
    """Conjugate gradients on normal equations, from zero, until the residual has fallen by ``tolerance`` or, at the
    latest, after four steps a row. A singular system gets a solution too."""
    x, left = np.zeros(len(right)), right.copy()
    way, size = left.copy(), left @ left
    stop = tolerance**2 * size
    for _ in range(4 * len(right)):
        along = gram @ way
        bend = way @ along
        if size <= stop or bend <= 0:
            break
        x += size / bend * way
        left -= size / bend * along
        size, before = left @ left, size
        way = left + size / before * way
    return x


def solve_normal(gram: np.ndarray, right: np.ndarray, n: int, empty: float, full: float, constraint: str, ridge: float = 0.0, method: str = "direct") -> np.ndarray:
    """Solution of one target's normal equations; a singular one gets the solution of least norm. ``method`` cg
    iterates on them in place of a factorisation; it takes no Lagrange border, which is indefinite."""
    if method == "cg" and constraint == "lagrange":
        raise ValueError("conjugate gradients need a definite matrix")
    if constraint == "heavy_rows":
        gram, right = gram + HEAVY, right + HEAVY * (full - empty)
    if ridge:
        gram = gram + ridge * np.eye(len(gram))
    if constraint == "lagrange":
        ones = np.ones(len(gram))
        border = np.block([[gram, ones[:, None]], [ones[None], np.zeros((1, 1))]])
        return np.linalg.lstsq(border, np.append(right, full - empty), rcond=None)[0][:-1]
    x = conjugate(gram, right) if method == "cg" else np.linalg.lstsq(gram, right, rcond=1e-12)[0] if len(gram) else right
    return finish(x, n, empty, full, constraint)


def with_anchors(rows: DataFrame, anchors: DataFrame) -> DataFrame:
    return rows.join(anchors.select("target", "val_full", "val_empty"), "target")


def by_target(rows: DataFrame, work, shape: str) -> DataFrame:
    """Partial results of the rows that a task holds, target by target, without a shuffle."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for target, group in batch.groupby("target", sort=False):
                out = work(target, group)
                if out is not None:
                    yield out

    return rows.mapInPandas(run, shape)


PHI = "target bigint, player_id int, phi double"


def phi_frame(target: int, phi: np.ndarray) -> pd.DataFrame:
    return pd.DataFrame({"target": target, "player_id": np.arange(len(phi), dtype=np.int32), "phi": phi})


def tiny(anchors: DataFrame) -> DataFrame:
    """Targets of one player: all of the difference is its own."""
    return anchors.where("n = 1").select("target", F.lit(0).alias("player_id"), (F.col("val_full") - F.col("val_empty")).alias("phi"))


GRAM = "target bigint, gram binary, right binary, n int, val_full double, val_empty double"


def added_up(systems: Iterator[tuple]) -> Iterator[pd.DataFrame]:
    """Rows of ``GRAM`` from (target, matrix, right side, n, val_full, val_empty), one where a target's come together."""

    def row(held):
        return pd.DataFrame([{**held, "gram": held["gram"].tobytes(), "right": held["right"].tobytes()}])

    held = None
    for target, a, b, n, full, empty in systems:
        if held is not None and held["target"] == target:
            held["gram"] += a.T @ a
            held["right"] += a.T @ b
            continue
        if held is not None:
            yield row(held)
        held = {"target": target, "gram": a.T @ a, "right": a.T @ b, "n": n, "val_full": full, "val_empty": empty}
    if held is not None:
        yield row(held)


def grams(rows: DataFrame, anchors: DataFrame, constraint: str = "eliminate") -> DataFrame:
    """Gram matrices of scored rows, one a target and task where its rows come together."""

    def work(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        def parts():
            for batch in batches:
                for target, group in batch.groupby("target", sort=False):
                    first = group.iloc[0]
                    for a, b in systems(group, constraint):
                        yield target, a, b, int(first["n"]), first["val_full"], first["val_empty"]

        return added_up(parts())

    return with_anchors(rows, anchors).mapInPandas(work, GRAM)


def solve_grams(sums: DataFrame, anchors: DataFrame, constraint: str = "eliminate", ridge: float = 0.0, method: str = "direct") -> DataFrame:
    """One group a target adds its Gram matrices, one at a time, and solves by ``method`` (direct or cg)."""

    def whole(group):
        first = group.iloc[0]
        right, gram = np.frombuffer(first["right"]).copy(), np.frombuffer(first["gram"]).copy()
        for _, other in group.iloc[1:].iterrows():
            right += np.frombuffer(other["right"])
            gram += np.frombuffer(other["gram"])
        return phi_frame(first["target"], solve_normal(gram.reshape(len(right), len(right)), right, int(first["n"]), first["val_empty"], first["val_full"], constraint, ridge, method))

    return sums.groupBy("target").applyInPandas(whole, PHI).unionByName(tiny(anchors))


def normal(rows: DataFrame, anchors: DataFrame, constraint: str = "eliminate", ridge: float = 0.0, method: str = "direct") -> DataFrame:
    """Normal equations of scored rows (see ``grams``), solved."""
    return solve_grams(grams(rows, anchors, constraint), anchors, constraint, ridge, method)


def tsqr(rows: DataFrame, anchors: DataFrame, constraint: str = "eliminate") -> DataFrame:
    """QR of each task's rows, then of the stacked triangles; triangular systems are n wide at most."""

    def part(target, group):
        r = None
        for a, b in systems(group, constraint):
            rows = np.column_stack([a, b])
            r = np.linalg.qr(rows if r is None else np.concatenate([r, rows]), mode="r")
        return pd.DataFrame({"target": [target], "r": [r.tobytes()], "width": [r.shape[1]], "n": [int(group["n"].iloc[0])], "val_full": [group["val_full"].iloc[0]], "val_empty": [group["val_empty"].iloc[0]]})

    def whole(group):
        first = group.iloc[0]
        r = np.linalg.qr(np.concatenate([np.frombuffer(x).reshape(-1, first["width"]) for x in group["r"]]), mode="r")
        x = np.linalg.lstsq(r[:, :-1], r[:, -1], rcond=1e-12)[0]
        return phi_frame(first["target"], finish(x, int(first["n"]), first["val_empty"], first["val_full"], constraint))

    parts = by_target(with_anchors(rows, anchors), part, "target bigint, r binary, width int, n int, val_full double, val_empty double")
    return parts.groupBy("target").applyInPandas(whole, PHI).unionByName(tiny(anchors))


@dataclass
class SolveReport:
    """What an iterative solve did, summed over targets where it applies."""

    iterations: int = 0
    jobs: int = 0
    residuals: list[float] = field(default_factory=list)
    bytes_reduced: int = 0
    unsettled: int = 0


def reduced(rows: DataFrame, vectors: dict[int, dict[str, np.ndarray]], part, report: SolveReport) -> dict[int, np.ndarray]:
    """One pass: ``part`` of each task's rows with the vectors of its target, summed by target on the way."""
    spark = rows.sparkSession
    shared = spark.sparkContext.broadcast(vectors)

    def piece(target, group):
        if target not in shared.value:
            return None
        return pd.DataFrame({"target": [target], "v": [part(group, shared.value[target]).tobytes()]})

    def add(group):
        return pd.DataFrame({"target": [group["target"].iloc[0]], "v": [np.sum([np.frombuffer(x) for x in group["v"]], axis=0).tobytes()]})

    out = by_target(rows, piece, "target bigint, v binary").groupBy("target").applyInPandas(add, "target bigint, v binary").collect()
    report.jobs += 1
    report.bytes_reduced += sum(len(r.v) for r in out)
    shared.destroy()
    return {r.target: np.frombuffer(r.v) for r in out}


def cgls(rows: DataFrame, anchors: DataFrame, constraint: str = "eliminate", tol: float = 1e-11, most: int | None = None, x0: dict[int, np.ndarray] | None = None, fused: bool = False, refresh: int = 10, precondition: bool = True, report: SolveReport | None = None) -> DataFrame:
    """Conjugate gradients on the least-squares problem, all targets together; those that have settled drop out.

    The driver keeps a few n-vectors a target; tasks keep nothing between passes, so they may move or be lost.
    ``precondition`` applies the inverse of the Gram matrix that is expected after elimination, I + 11' up to a
    factor. The plain form makes two passes an iteration and recomputes the residual from the solution; ``fused`` makes
    one and updates it by recurrence, with a fresh residual every ``refresh`` iterations."""
    report = report if report is not None else SolveReport()
    data = with_anchors(rows, anchors).persist()  # a lost block is drawn and scored again from its seeds
    ends = {r.target: r for r in anchors.where("n > 1").collect()}

    def gradient(group, vec):
        return sum(a.T @ (b - a @ vec["x"]) for a, b in systems(group, constraint))

    def squared(group, vec):
        return np.array([sum(float(v @ v) for v in (a @ vec["u"] for a, _ in systems(group, constraint)))])

    def both(group, vec):
        return sum(np.append(a.T @ v, v @ v) for a, v in ((a, a @ vec["u"]) for a, _ in systems(group, constraint)))

    width = {t: r.n - (constraint == "eliminate") for t, r in ends.items()}
    x = {t: np.array(x0[t], float) if x0 and t in x0 else np.zeros(w) for t, w in width.items()}
    s = reduced(data, {t: {"x": v} for t, v in x.items()}, gradient, report) if x else {}
    expected = precondition and constraint == "eliminate"

    def shaped(v: np.ndarray) -> np.ndarray:
        return v - v.sum() / (len(v) + 1) if expected else v

    u = {t: shaped(v) for t, v in s.items()}
    norm = {t: float(v @ u[t]) for t, v in s.items()}
    first = {t: max(v, 1e-300) for t, v in norm.items()}
    open_ = {t for t in s if norm[t] > 1e-28}
    limit = most or max([2 * w + 10 for w in width.values()], default=0)
    for i in range(limit):
        if not open_:
            break
        report.iterations += 1
        if fused:
            got = reduced(data, {t: {"u": u[t]} for t in open_}, both, report)
            energy = {t: float(v[-1]) for t, v in got.items()}
        else:
            energy = {t: float(v[0]) for t, v in reduced(data, {t: {"u": u[t]} for t in open_}, squared, report).items()}
        step = {t: norm[t] / energy[t] if energy[t] > 0 else 0.0 for t in open_}
        for t in open_:
            x[t] = x[t] + step[t] * u[t]
        if fused and (i + 1) % refresh:
            new = {t: s[t] - step[t] * got[t][:-1] for t in open_}
        else:
            new = reduced(data, {t: {"x": x[t]} for t in open_}, gradient, report)
        for t in list(open_):
            better = shaped(new[t])
            size = float(new[t] @ better)
            u[t] = better + size / norm[t] * u[t]  # new over old
            s[t], norm[t] = new[t], size
            if size <= tol**2 * first[t] or step[t] == 0:
                open_.discard(t)
        report.residuals.append(max((norm[t] / first[t]) ** 0.5 for t in x))
    report.unsettled = len(open_)
    data.unpersist()
    done = [phi_frame(t, finish(x[t], ends[t].n, ends[t].val_empty, ends[t].val_full, constraint)) for t in sorted(x)]
    spark = rows.sparkSession
    made = spark.createDataFrame(pd.concat(done), PHI) if done else spark.createDataFrame([], PHI)
    return made.unionByName(tiny(anchors))
