"""From graph, model and targets to attributions: picks shards and solver, and runs the stages."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edge_credit.operators import coalitions, exact, predict, rank, receptive, solve


@dataclass
class RunResult:
    gc: DataFrame
    packed: DataFrame
    anchors: DataFrame
    rows: DataFrame
    phi: DataFrame
    solver: str
    report: solve.SolveReport

    def attributions(self, rank_by: str = "value") -> DataFrame:
        """``target, src, dst, phi, rank`` of every edge."""
        players = self.gc if "player_id" in self.gc.columns else receptive.group_players(self.gc)
        return rank.ranked(self.phi, rank_by).join(players.select("target", "player_id", "src", "dst"), ["target", "player_id"])


def pick_solver(n: int, k: int, targets: int) -> str:
    """Direct while a Gram matrix moves easily (n up to about 4,000), implicit beyond."""
    return "normal" if n <= 4000 else "cgls"


def pick_shards(n: int, k: int, targets: int, tasks: int, quantum: float = 2e8) -> int:
    """Enough shards a target that one holds about ``quantum`` mask bits, and that all tasks have work."""
    return max(1, min(1024, -(-n * k // int(quantum)), k // 2), -(-tasks // max(1, targets)))


def explain(
    edges: DataFrame, nodes: DataFrame, targets: DataFrame, model, k: int | None = None, hops: int = 2, scope: str = "receptive", fanout: list[int] | None = None, players=None, policy: str = "proportional",
    members: str = "exact_size", paired: bool = True, solver: str = "auto", constraint: str = "eliminate", seed: int = 1, shards: int | None = None, score: str = "prob", batch: int = 50,
) -> RunResult:
    """Shapley values of all targets' edges (or of what ``players`` groups them by)."""
    gc = receptive.extract(edges, targets, hops, scope, fanout, seed)
    gc = receptive.group_players(gc, players) if players is not None else gc
    packed = receptive.pack(gc, nodes).persist()
    widest = packed.agg(F.max("n").alias("n"), F.count(F.lit(1)).alias("t")).first()
    n, t = widest.n or 1, widest.t or 1
    tasks = packed.sparkSession.sparkContext.defaultParallelism
    rows_each = k or max(40, 4 * n)
    shards = shards or pick_shards(n, rows_each, t, tasks)
    chosen = pick_solver(n, rows_each, t) if solver == "auto" else solver
    anchors = predict.anchor_values(packed, model, score)
    plan = coalitions.plan(packed, k, shards, policy, paired).repartition(max(tasks, min(t * shards, 4 * tasks)), "target", "shard")
    rows = predict.score_rows(plan, model, seed, policy, members, paired, score, batch)
    report = solve.SolveReport()
    if chosen in ("cgls", "fused"):
        phi = solve.cgls(rows, anchors, constraint, fused=chosen == "fused", report=report)
    elif chosen == "tsqr":
        phi = solve.tsqr(rows, anchors, constraint)
    else:
        sums = predict.score_grams(plan, model, seed, policy, members, paired, score, batch, constraint)
        phi = solve.solve_grams(sums, anchors, constraint, method="cg" if chosen == "cg" else "direct")
    return RunResult(gc, packed, anchors, rows, phi, chosen, report)


def exact_values(packed: DataFrame, model, score: str = "prob", most: int = 12) -> DataFrame:
    return exact.shapley_enumerate(exact.game_table(packed, model, score, most))
