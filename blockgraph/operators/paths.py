"""Traversals: shortest distances in three modes, reachability, and transitive closure to a depth."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockgraph.functions.kernels import dijkstra
from blockgraph.model import PGraph, RunResult
from blockgraph.plans.block import BlockProgram, BlockView, run_block
from blockgraph.plans.hybrid import ScalarProgram, run_hybrid
from blockgraph.plans.loop import cut, layout, run_supersteps, state_paths
from blockgraph.plans.vertex import VertexProgram, run_vertex

_INF = float("inf")


def _named(run: RunResult) -> RunResult:
    return RunResult(run.df.where(F.col("value") < F.lit(_INF)).select("vid", F.col("value").alias("distance")), run.metrics, run.info, run.held, run.paths)


def sssp_vertex(pg: PGraph, sources: list[int], **options) -> RunResult:
    """Least sum of edge weights from any source; unreached vertices have no row."""
    start = F.when(F.col("vid").isin(sources), F.lit(0.0)).otherwise(F.lit(_INF))
    program = VertexProgram(init=start, send=F.when(F.col("value") < F.lit(_INF), F.col("value") + F.col("w")), update=lambda v, box: F.least(v, box), combine="min")
    return _named(run_vertex(pg, program, **options))


def sssp_block(pg: PGraph, sources: list[int], **options) -> RunResult:
    """A sequential shortest-path search per block; ghosts send when their distance shrinks."""

    def step(v: BlockView, state: dict[str, np.ndarray]) -> dict[str, np.ndarray]:
        if v.superstep == 0:
            distance = np.full(v.size, _INF)
            seeds = np.flatnonzero(np.isin(v.owned, sources))
            distance[seeds] = 0.0
        else:
            distance = state["distance"].copy()
            better = v.inbox_value < distance[v.inbox_index]
            seeds = v.inbox_index[better]
            distance[seeds] = v.inbox_value[better]
        before = distance[v.n :].copy()
        distance = dijkstra(v.indptr, v.targets, v.weights, distance, seeds)
        out = v.n + np.flatnonzero(distance[v.n :] < before)
        v.send(out, distance[out])
        v.all_halt()
        return {"distance": distance}

    return _named(run_block(pg, BlockProgram(step, "min", "distance"), **options))


def sssp_hybrid(pg: PGraph, sources: list[int], **options) -> RunResult:
    known = np.asarray(sources, dtype=np.int64)

    def compute(n: int, ids: np.ndarray, value: np.ndarray, mail: np.ndarray, has: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        fresh = np.where(has, np.minimum(value, mail), value)
        if n == 0:
            fresh = np.where(np.isin(ids, known), 0.0, fresh)
        return fresh, fresh, fresh < value

    return _named(run_hybrid(pg, ScalarProgram("distances", lambda ids: np.full(len(ids), _INF), compute, "min", along=True), **options))


def reach(pg: PGraph, sources: DataFrame, **loop) -> RunResult:
    """(vid, hops): vertices reachable from sources(vid), by semi-naive expansion."""
    edges = layout(pg.edges.select("src", "dst"), "src")
    state = {"seen": cut(sources.select("vid", F.lit(0).alias("hops")).distinct(), "seen")[0]}

    def step(n: int, s: dict[str, DataFrame]) -> tuple[dict[str, DataFrame], dict, bool]:
        wave = s["seen"].where(F.col("hops") == n).select(F.col("vid").alias("src"))
        found = wave.join(edges, "src").select(F.col("dst").alias("vid")).distinct().join(s["seen"], "vid", "left_anti")
        fresh, c = cut(s["seen"].union(found.select("vid", F.lit(n + 1).alias("hops"))), "seen", new=F.sum((F.col("hops") == n + 1).cast("long")))
        return {"seen": fresh}, {"active": c["new"]}, bool(c["new"])

    final, metrics = run_supersteps(pg.edges.sparkSession, state, step, **loop)
    edges.unpersist()
    return RunResult(final["seen"], metrics, paths=state_paths(final))


def closure(edges: DataFrame, depth: int = 2) -> DataFrame:
    """(src, dst, hops): pairs joined by a path of at most ``depth`` edges, with the least length."""
    found = edges.select("src", "dst", F.lit(1).alias("hops"))
    wave = found
    for n in range(2, depth + 1):
        wave = wave.select("src", F.col("dst").alias("mid")).join(edges.select(F.col("src").alias("mid"), "dst"), "mid").where("src <> dst").select("src", "dst").distinct().withColumn("hops", F.lit(n))
        found = found.union(wave)
    return found.groupBy("src", "dst").agg(F.min("hops").alias("hops"))
