"""Random-walk scores: classic and accumulative rank in three modes, base sets, hubs and authorities.

Ranks are not normalised: every vertex has the base 1 - d.  A vertex without out-edges forwards
nothing (``dangling="drop"``); the classic form can also spread its mass evenly (``"uniform"``).
"""

from __future__ import annotations

from collections.abc import Callable, Iterable

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockgraph.functions.kernels import schedule
from blockgraph.model import Graph, PGraph, RunResult
from blockgraph.plans.block import BlockProgram, BlockView, run_block
from blockgraph.plans.hybrid import ScalarProgram, run_hybrid
from blockgraph.plans.loop import cut, derived, layout, run_supersteps, state_paths
from blockgraph.plans.vertex import VertexProgram, run_vertex
from blockgraph.storage import drop_path


def _named(run: RunResult) -> RunResult:
    return run.renamed("vid", F.col("value").alias("rank"))


def rank_classic(g: Graph, iters: int = 20, d: float = 0.85, dangling: str = "drop", **loop) -> RunResult:
    """Every iteration recomputes all ranks from all ranks of the last one, starting from 1 - d."""
    spark = g.edges.sparkSession
    degree = g.edges.groupBy("src").agg(F.count("*").alias("degree"))
    edges = layout(g.edges.select("src", "dst").join(degree, "src"), "src")
    state = {"rank": cut(g.vertices.select("vid", F.lit(1 - d).alias("rank")).join(degree.select(F.col("src").alias("vid"), "degree"), "vid", "left"), "rank")[0]}
    n = g.vertices.count() if dangling == "uniform" else 0

    def step(i: int, s: dict[str, DataFrame]) -> tuple[dict[str, DataFrame], dict, bool]:
        extra = 0.0
        if dangling == "uniform":
            extra = d * (s["rank"].where("degree is null").agg(F.sum("rank")).first()[0] or 0.0) / n
        flow = s["rank"].select(F.col("vid").alias("src"), "rank").join(edges, "src").groupBy("dst").agg(F.sum(F.col("rank") / F.col("degree")).alias("flow"), F.count("*").alias("raw"))
        body = s["rank"].join(flow.withColumnRenamed("dst", "vid"), "vid", "left").select("vid", (F.lit(1 - d + extra) + d * F.coalesce("flow", F.lit(0.0))).alias("rank"), "degree", F.coalesce("raw", F.lit(0)).alias("raw"))
        fresh, c = cut(body, "rank", msg_raw=F.sum("raw"))
        return {"rank": derived(fresh.drop("raw"), fresh)}, c, True

    final, metrics = run_supersteps(spark, state, step, iters, **loop)
    edges.unpersist()
    return RunResult(final["rank"].select("vid", "rank"), metrics)


def rank_vertex(pg: PGraph, max_iter: int = 20, d: float = 0.85, base_set: DataFrame | None = None, **options) -> RunResult:
    """Accumulative form: add what arrives, forward d times that over the out-degree.

    After ``max_iter`` rounds of messages a rank holds the first ``max_iter + 1`` terms, which
    equals as many classic iterations started from 1 - d.  base_set(vid): only these get the base.
    """
    start = F.lit(1 - d) if base_set is None else F.when(F.col("in_base"), F.lit(1 - d)).otherwise(F.lit(0.0))
    program = VertexProgram(
        init=start, send=F.when((F.col("degree") > 0) & (F.col("sent") > 0), F.lit(d) * F.col("sent") / F.col("degree")),
        update=lambda v, box: v + F.coalesce(box, F.lit(0.0)), combine="sum", steps=max_iter, sent=lambda v, box: F.coalesce(box, F.lit(0.0)), active=lambda v, box: box > 0,
    )
    attributes = None if base_set is None else base_set.select("vid").distinct().withColumn("in_base", F.lit(True))
    return _named(run_vertex(pg, program, attributes, **options))


def _position(v: BlockView, order: str) -> np.ndarray:
    """Place of every owned vertex in the scan."""
    if order == "id":
        return np.arange(v.n)
    scan = np.random.default_rng(v.pid).permutation(v.n) if order == "random" else np.argsort(-np.diff(v.indptr), kind="stable")
    at = np.empty(v.n, dtype=np.int64)
    at[scan] = np.arange(v.n)
    return at


def rank_block(pg: PGraph, max_iter: int = 20, d: float = 0.85, order: str = "id", inner_sweeps: int = 1, tol: float | None = None, blocks: DataFrame | None = None, **options) -> RunResult:
    """Accumulative form per block, asynchronous: a push to a local neighbour counts at once.

    The scan goes through the vertices in ``order``; those that touch no unscanned earlier one are
    worked at once, which changes nothing.  Ghosts gather what they are pushed and send it once at
    the end of the superstep.  The residual is all that is pending, so the true error is at most residual / (1 - d).
    """

    def step(v: BlockView, state: dict[str, np.ndarray]) -> dict[str, np.ndarray]:
        if v.superstep == 0:
            rank, delta = np.zeros(v.n), np.zeros(v.size)
            delta[: v.n] = 1 - d
            scan, ends = schedule(v.indptr, v.targets, v.n, _position(v, order))
        else:
            rank, delta = state["rank"], np.concatenate([state["delta"], np.zeros(v.size - v.n)])
            np.add.at(delta, v.inbox_index, v.inbox_value)
            scan, ends = state["scan"], state["ends"]
        for _ in range(inner_sweeps):
            for a, b in zip(ends[:-1], ends[1:], strict=True):
                i = scan[a:b]
                x = delta[i]
                rank[i] += x
                delta[i] = 0.0
                edge, count = v.edges_of(i)
                np.add.at(delta, v.targets[edge], np.repeat(d * x / np.maximum(count, 1), count))
        out = v.n + np.flatnonzero(delta[v.n :] > 0)
        v.send(out, delta[out])
        return {"rank": rank, "delta": delta[: v.n], "pending": np.concatenate([delta[: v.n], delta[out]]), "scan": scan, "ends": ends}

    return _named(run_block(pg, BlockProgram(step, "sum", "rank", max_iter + 1, "pending", tol), blocks, **options))


def rank_program(max_iter: int, d: float = 0.85) -> ScalarProgram:
    def compute(n: int, ids: np.ndarray, value: np.ndarray, mail: np.ndarray, has: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        delta = (1 - d if n == 0 else 0.0) + np.where(has, mail, 0.0)
        return value + delta, d * delta, delta > 0

    return ScalarProgram("accumulative rank", lambda ids: np.zeros(len(ids)), compute, "sum", share=True, steps=max_iter + 1)


def classic_rank_program(d: float = 0.85) -> ScalarProgram:
    """The classic rule as a vertex program: right only if a superstep's messages come together."""

    def compute(n: int, ids: np.ndarray, value: np.ndarray, mail: np.ndarray, has: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        fresh = 1 - d + d * np.where(has, mail, 0.0)
        return fresh, fresh, np.ones(len(ids), dtype=bool)

    return ScalarProgram("classic rank", lambda ids: np.full(len(ids), 1 - d), compute, "sum", share=True, order_tolerant=False)


def rank_hybrid(pg: PGraph, max_iter: int = 20, d: float = 0.85, **options) -> RunResult:
    return _named(run_hybrid(pg, rank_program(max_iter, d), **options))


#: a graph of so many edges runs hundreds of supersteps in one task
ONE_TASK_EDGES = 2_000_000


def rank_truth(pg: PGraph, supersteps: int = 200) -> RunResult:
    return rank_block(pg, supersteps, one_task_edges=ONE_TASK_EDGES)


def l1_error(df: DataFrame, truth: DataFrame) -> DataFrame:
    """Mean and total absolute difference of two rankings."""
    pair = df.select("vid", "rank").join(truth.select("vid", F.col("rank").alias("true_rank")), "vid")
    gap = F.abs(F.col("rank") - F.col("true_rank"))
    return pair.agg(F.avg(gap).alias("mean_l1"), F.sum(gap).alias("total_l1"))


def convergence_curve(run: Callable[..., RunResult], truth: DataFrame, steps: Iterable[int], d: float = 0.85) -> list[dict]:
    """L1 error after given supersteps of one run, with the seconds and messages spent by then.

    run(k, watch=...): a run of k supersteps that shows its ranks on the way.
    """
    wanted = sorted(set(steps))

    def watch(n: int, values: DataFrame) -> dict | None:
        if n not in wanted:
            return None
        e = l1_error(values.select("vid", F.col("value").alias("rank")), truth).first()
        return {"steps": n, "mean_l1": e["mean_l1"], "total_l1": e["total_l1"]}

    r = run(wanted[-1], watch=watch)
    rows, seconds, messages = [], 0.0, 0
    for m in r.metrics:
        seconds, messages = seconds + m["step_s"], messages + int(m["msg_network"])
        if "steps" in m:
            rows.append({"steps": m["steps"], "mean_l1": m["mean_l1"], "total_l1": m["total_l1"], "bound": (m["residual_l1"] or 0.0) / (1 - d), "seconds": round(seconds, 3), "msg_network": messages})
    r.close()
    return rows


def error_bound(run: RunResult, d: float = 0.85) -> list[float]:
    """Per superstep, the bound on the total L1 error from what is still pending."""
    return [(m.get("residual_l1") or 0.0) / (1 - d) for m in run.metrics]


def top_ranks(df: DataFrame, k: int = 10, normalize: bool = False) -> DataFrame:
    if normalize:
        total = df.agg(F.sum("rank")).first()[0] or 1.0
        df = df.withColumn("rank", F.col("rank") / total)
    return df.orderBy(F.desc("rank"), "vid").limit(k)


def hits(g: Graph, iters: int = 10, **loop) -> RunResult:
    """Hubs and authorities, scores of Euclidean length 1 after every half step."""
    spark = g.edges.sparkSession
    edges = layout(g.edges.select("src", "dst"), "src")
    back = layout(g.edges.select("src", "dst"), "dst")
    state = {"s": cut(g.vertices.select("vid", F.lit(1.0).alias("hub"), F.lit(1.0).alias("authority")), "hits")[0]}

    def side(s: DataFrame, along: DataFrame, key: str, other: str, score: str, name: str) -> tuple[DataFrame, float]:
        """Gathered scores, written once, and their Euclidean length, observed on the write."""
        gathered = s.select(F.col("vid").alias(key), score).join(along, key).groupBy(other).agg(F.sum(score).alias(name)).withColumnRenamed(other, "vid")
        out, c = cut(gathered, name, square=F.sum(F.col(name) ** 2))
        return out, float(np.sqrt(c["square"])) or 1.0

    def step(i: int, s: dict[str, DataFrame]) -> tuple[dict[str, DataFrame], dict, bool]:
        authority, a = side(s["s"], edges, "src", "dst", "hub", "authority")
        scaled = authority.select("vid", (F.col("authority") / a).alias("authority"))
        hub, h = side(scaled, back, "dst", "src", "authority", "hub")
        body = s["s"].select("vid").join(scaled, "vid", "left").join(hub.select("vid", (F.col("hub") / h).alias("hub")), "vid", "left").fillna(0.0)
        fresh, _ = cut(body.select("vid", "hub", "authority"), "hits")
        for half in (authority, hub):
            drop_path(spark, half._state_path)
        return {"s": fresh}, {}, True

    final, metrics = run_supersteps(spark, state, step, iters, **loop)
    edges.unpersist(), back.unpersist()
    return RunResult(final["s"], metrics, paths=state_paths(final))
