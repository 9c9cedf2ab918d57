"""The coarsening-based partitioner: coarsen, partition the coarse graph in one task, project back.

The cluster coarsens until the graph fits one task, which coarsens it on before it partitions it:
a superstep of a small graph costs the driver as much as one of a large graph.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockgraph.functions.kernels import multilevel_kway
from blockgraph.model import Graph, RunResult, partition_graph
from blockgraph.operators.coarsen import coarsen
from blockgraph.operators.partition import hash_partition
from blockgraph.operators.star import star_components
from blockgraph.storage import materialize

MOST_COARSE_EDGES = 4_000_000


def kway_local(vertices: DataFrame, edges: DataFrame, k: int, seed: int = 0, target: int | None = None) -> DataFrame:
    """(vid, pid) of a small weighted graph, in one task of checked size; target: vertices it is first coarsened to."""
    m = edges.count()
    if m > MOST_COARSE_EDGES:
        raise ValueError(f"{m} coarse edges do not fit one task: coarsen further")

    def solve(v: pa.Table, e: pa.Table) -> pa.Table:
        order = np.argsort(v.column("vid").to_numpy())
        ids, weight = v.column("vid").to_numpy()[order], v.column("weight").to_numpy()[order].astype(float)
        src, dst = (np.searchsorted(ids, e.column(c).to_numpy()) for c in ("src", "dst"))
        part = multilevel_kway(weight, src, dst, e.column("w").to_numpy(), k, len(ids) if target is None else target, seed)
        return pa.table({"vid": pa.array(ids), "pid": pa.array(part.astype(np.int32))})

    one = F.lit(1).alias("one")
    return vertices.select(one, "vid", "weight").groupBy("one").cogroup(edges.select(one, "src", "dst", "w").groupBy("one")).applyInArrow(solve, "vid long, pid int")


def project(merge_log: DataFrame, coarse: DataFrame) -> DataFrame:
    """(vid, pid) of all vertices: every tree of merges takes the block of its unmerged root.

    Component labels are smallest ids, not roots, so the label of each root is looked up.
    """
    trees = star_components(merge_log.select(F.col("vid").alias("src"), F.col("merged_to").alias("dst")))
    tree = coarse.join(trees.hint("merge"), "vid", "left").select(F.coalesce("component", "vid").alias("component"), "pid")
    merged = trees.join(coarse.select("vid").hint("merge"), "vid", "left_anti").join(tree.hint("merge"), "component").select("vid", "pid")
    return coarse.select("vid", "pid").union(merged)


def graph_partition(g: Graph, k: int, rounds: int | None = None, target_coarse: int | None = None, mode: str = "block", seed: int = 7, max_supersteps: int = 100) -> RunResult:
    """Assignment (vid, pid) of the whole graph; info holds the coarse graph and its merge log.

    Coarsening goes on until ``target_coarse`` vertices are left, a round removes under a twentieth
    of them, or the superstep budget is spent; a coarse graph that fits no task is an error then.
    Without ``rounds`` the cluster's part ends after the first round that leaves a graph for one task.
    """
    pg = partition_graph(g, hash_partition(g.vertices, k), k)
    target = target_coarse or max(250 * k, 2000)
    run = coarsen(pg, mode, rounds, target, seed=seed, max_supersteps=max_supersteps, least_shrink=0.05, target_edges=MOST_COARSE_EDGES if rounds is None else None)
    coarse = materialize(kway_local(run.df, run.info["edges"], k, seed, target if rounds is None else None), "coarse-parts")
    out = RunResult(materialize(project(run.info["merge_log"], coarse), "assignment"), run.metrics, run.info, paths=run.paths | pg.paths)
    return out
