"""Connected components in three modes, with stand-ins for other engines' strategies."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockgraph.functions.kernels import LabelUnion, bfs_components, local_components
from blockgraph.model import PGraph, RunResult
from blockgraph.operators.star import star_components
from blockgraph.plans.block import BlockProgram, BlockView, check_blocks, run_block
from blockgraph.plans.hybrid import ScalarProgram, run_hybrid
from blockgraph.plans.loop import Checkpointer, cut, derived, layout, run_supersteps, state_paths
from blockgraph.plans.vertex import VertexProgram, run_vertex
from blockgraph.storage import drop_path, materialize, work_path


def _named(run: RunResult) -> RunResult:
    return run.renamed("vid", F.col("value").alias("component"))


def label_program() -> VertexProgram:
    return VertexProgram(init=F.col("vid"), send=F.col("value"), update=lambda v, box: F.least(v, box), combine="min")


def cc_vertex(pg: PGraph, **options) -> RunResult:
    """Every vertex keeps the smallest id it has seen and passes it on when it shrinks."""
    return _named(run_vertex(pg, label_program(), **options))


def _least_label(n: int, ids: np.ndarray, value: np.ndarray, mail: np.ndarray, has: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    smaller = has & (mail < value)
    fresh = np.where(smaller, mail, value)
    return fresh, fresh, smaller | (n == 0)


SCALAR_LABELS = ScalarProgram("components", lambda ids: ids, _least_label, "min", kind="long")


def cc_hybrid(pg: PGraph, **options) -> RunResult:
    return _named(run_hybrid(pg, SCALAR_LABELS, **options))


def cc_block(pg: PGraph, local: str = "union", max_supersteps: int = 10_000, ckpt: Checkpointer | None = None, resume: bool = False, fail_at: int | None = None) -> RunResult:
    """Components inside every block first, then label equivalences across blocks.

    All vertices of a local component always share a label, so after superstep 0 only three small
    tables matter: a label per local component, and which local component each ghost and each
    vertex that is a ghost elsewhere belongs to.  Vertices and edges are not read again until the end.
    """
    spark = pg.edges.sparkSession

    def solve(vertices: pa.Table, edges: pa.Table) -> pa.Table:
        pid = (vertices if vertices.num_rows else edges).column("pid")[0].as_py()
        owned = np.unique(vertices.column("vid").to_numpy())
        src, dst = edges.column("src").to_numpy(), edges.column("dst").to_numpy()
        ids = np.union1d(owned, dst)
        a, b = np.searchsorted(ids, src), np.searchsorted(ids, dst)
        if local == "bfs":
            both = np.lexsort((np.concatenate([b, a]), np.concatenate([a, b])))
            row, to = np.concatenate([a, b])[both], np.concatenate([b, a])[both]
            label = bfs_components(np.concatenate([[0], np.cumsum(np.bincount(row, minlength=len(ids)))]), to, len(ids))
        else:
            label = local_components(len(ids), a, b)
        # ids are sorted, so the smallest index is the smallest id
        return pa.table({"pid": pa.array(np.full(len(ids), pid, np.int32)), "vid": pa.array(ids), "lc": pa.array(ids[label]), "owned": pa.array(np.isin(ids, owned, assume_unique=True))})

    check_blocks(pg)
    e = pg.edges.select(F.col("src_pid").alias("pid"), "src", "dst")
    local_path = work_path(spark, "local-components")
    solved = materialize(pg.vertices.select("pid", "vid").groupBy("pid").cogroup(e.groupBy("pid")).applyInArrow(solve, "pid int, vid long, lc long, owned boolean"), "local-components", local_path)
    ports = pg.ghosts.select("pid", "vid", "owner_pid").join(solved.where("not owned").select("pid", "vid", "lc"), ["pid", "vid"])
    port_out = layout(ports.select("pid", "lc", "vid", "owner_pid"), "pid", "lc")
    port_in = layout(solved.where("owned").select("pid", "vid", "lc").join(pg.ghosts.select(F.col("owner_pid").alias("pid"), "vid").distinct(), ["pid", "vid"]), "pid", "vid")
    state = {"comp": cut(solved.select("pid", "lc").distinct().select("pid", "lc", F.col("lc").alias("label"), F.lit(True).alias("changed")), "comp")[0]}

    def unite(rows: pa.Table) -> pa.Table:
        pid = rows.column("pid")[0].as_py()
        sets = LabelUnion()
        for a, b in zip(rows.column("label").to_pylist(), rows.column("mail").to_pylist(), strict=True):
            sets.add(a, b)
        moved = [(a, b) for a, b in sets.consolidate().items() if a != b]
        return pa.table({"pid": pa.array([pid] * len(moved), pa.int32()), "label": pa.array([m[0] for m in moved], pa.int64()), "fresh": pa.array([m[1] for m in moved], pa.int64())})

    def step(n: int, s: dict[str, DataFrame]) -> tuple[dict[str, DataFrame], dict, bool]:
        # superstep n + 1 receives what the components changed in superstep n send
        sent = s["comp"].where("changed").select("pid", "lc", "label").join(port_out, ["pid", "lc"]).select(F.col("owner_pid").alias("pid"), "vid", "label")
        mail = sent.groupBy("pid", "vid").agg(F.min("label").alias("mail"), F.count("*").alias("raw"))
        met = mail.join(port_in, ["pid", "vid"]).join(s["comp"].select("pid", "lc", "label"), ["pid", "lc"]).select("pid", "label", "mail", "raw")
        hit, c = cut(met, "mail", raw=F.sum("raw"), smaller=F.sum((F.col("mail") < F.col("label")).cast("long")))
        counters = {"msg_raw": c["raw"], "msg_combined": c["raw"], "msg_cross": c["raw"], "msg_network": c["raw"]}
        if not c["smaller"]:
            quiet = derived(s["comp"].withColumn("changed", F.lit(False)), s["comp"])
            drop_path(spark, hit._state_path)
            return {"comp": quiet}, counters | {"active": 0}, bool(c["raw"])
        moves = hit.where("mail < label").select("pid", "label", "mail").distinct().groupBy("pid").applyInArrow(unite, "pid int, label long, fresh long")
        body = s["comp"].select("pid", "lc", "label").join(moves, ["pid", "label"], "left").select("pid", "lc", F.coalesce("fresh", "label").alias("label"), F.col("fresh").isNotNull().alias("changed"))
        fresh, moved = cut(body, "comp", active=F.sum(F.col("changed").cast("long")))
        drop_path(spark, hit._state_path)
        return {"comp": fresh}, counters | moved, True

    final, metrics = run_supersteps(spark, state, step, max_supersteps, ckpt=ckpt, resume=resume, fail_at=fail_at)
    df = solved.where("owned").select("pid", "vid", "lc").join(final["comp"].select("pid", "lc", "label"), ["pid", "lc"]).select("vid", F.col("label").alias("component"))
    port_out.unpersist(), port_in.unpersist()
    return RunResult(df, metrics, paths=state_paths(final) | {local_path})


def cc_async_block(pg: PGraph, **options) -> RunResult:
    """Every block repeats the vertex rule to a local fixed point before it exchanges anything."""

    def step(v: BlockView, state: dict[str, np.ndarray]) -> dict[str, np.ndarray]:
        first = v.superstep == 0
        label = v.ids() if first else state["label"].copy()
        before = label.copy()
        if not first:
            np.minimum.at(label, v.inbox_index, v.inbox_value)
        src = np.repeat(np.arange(v.n), np.diff(v.indptr))
        while True:
            last = label.copy()
            np.minimum.at(label, v.targets, label[src])
            np.minimum.at(label, src, label[v.targets])
            if (label == last).all():
                break
        ghosts = np.arange(v.n, v.size)
        out = ghosts if first else ghosts[label[v.n :] < before[v.n :]]
        v.send(out, label[out])
        v.all_halt()
        return {"label": label}

    return _named(run_block(pg, BlockProgram(step, "min", "label", kind="long"), **options))


def cc_pull_sync(pg: PGraph, max_supersteps: int = 10_000, **loop) -> RunResult:
    """Synchronous gather: vertices next to a changed one take the least label around them."""
    state = {"label": cut(pg.vertices.select("vid", F.col("vid").alias("component"), F.lit(True).alias("changed")), "label")[0]}
    edges = layout(pg.edges.select("src", "dst"), "src")

    def step(n: int, s: dict[str, DataFrame]) -> tuple[dict[str, DataFrame], dict, bool]:
        moved = s["label"].where("changed").select(F.col("vid").alias("src"), "component")
        least = moved.join(edges, "src").groupBy("dst").agg(F.min("component").alias("least"), F.count("*").alias("raw"))
        body = s["label"].select("vid", "component").join(least.withColumnRenamed("dst", "vid"), "vid", "left").select("vid", F.least("component", "least").alias("component"), F.coalesce(F.col("least") < F.col("component"), F.lit(False)).alias("changed"), "raw")
        fresh, c = cut(body, "label", active=F.sum(F.col("changed").cast("long")), msg_raw=F.sum("raw"))
        return {"label": fresh}, c, bool(c["active"])

    final, metrics = run_supersteps(pg.edges.sparkSession, state, step, max_supersteps, **loop)
    edges.unpersist()
    return RunResult(final["label"].select("vid", "component"), metrics, paths=state_paths(final))


def cc_star(pg: PGraph) -> RunResult:
    """Logarithmic rounds of star contraction; isolated vertices stand alone."""
    found = star_components(pg.edges.select("src", "dst"))
    return RunResult(pg.vertices.select("vid").join(found, "vid", "left").select("vid", F.coalesce("component", "vid").alias("component")))


def component_sizes(df: DataFrame) -> DataFrame:
    return df.groupBy("component").agg(F.count("*").alias("vertices"))


def size_histogram(df: DataFrame) -> DataFrame:
    return component_sizes(df).groupBy("vertices").agg(F.count("*").alias("components"))
