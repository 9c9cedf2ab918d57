"""Graph aggregation: coarsening by matching in two modes, contraction, sparsification, summaries.

All joins are merge joins: either side may have a row per vertex, and a broadcast is built in the
driver, where a few million ids that shuffle as 10 MB take hundreds.

A vertex is FREE, ASKED (it sent a request), ABSORBED (it will merge into another) or HOST.  Each
round has ``phases`` matching phases of two supersteps and one collapse.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from blockgraph.functions import send_prob, uniform
from blockgraph.model import Graph, PGraph, RunResult
from blockgraph.plans.block import check_blocks
from blockgraph.plans.loop import Checkpointer, State, cut, derived, run_supersteps, state_paths

FREE, ABSORBED, HOST = "FREE", "ABSORBED", "HOST"


def contract(edges: DataFrame, merge: DataFrame) -> DataFrame:
    """Edges(src, dst, w) after merging vid -> target: parallel edges add up, loops go."""
    m = merge.select("vid", "target")
    a = edges.join(m.select(F.col("vid").alias("src"), F.col("target").alias("a")).hint("merge"), "src", "left")
    b = a.join(m.select(F.col("vid").alias("dst"), F.col("target").alias("b")).hint("merge"), "dst", "left")
    moved = b.select(F.coalesce("a", "src").alias("src"), F.coalesce("b", "dst").alias("dst"), "w")
    return moved.where("src <> dst").groupBy("src", "dst").agg(F.sum("w").alias("w"))


def add_edges(edges: DataFrame, more: DataFrame) -> DataFrame:
    return edges.select("src", "dst", "w").union(more.select("src", "dst", "w")).groupBy("src", "dst").agg(F.sum("w").alias("w"))


def remove_edges(edges: DataFrame, gone: DataFrame) -> DataFrame:
    return edges.join(gone.select("src", "dst").hint("merge"), ["src", "dst"], "left_anti")


def leaf_merges(edges: DataFrame) -> DataFrame:
    """(vid, target): every vertex with one neighbour goes to it; of a lone pair the smaller stays."""
    d = edges.groupBy("src").agg(F.count("*").alias("degree"))
    both = edges.join(d.hint("merge"), "src").join(d.select(F.col("src").alias("dst"), F.col("degree").alias("other")).hint("merge"), "dst")
    return both.where("degree = 1 and (other > 1 or src > dst)").select(F.col("src").alias("vid"), F.col("dst").alias("target"))


def _local_pass(rows: pa.Table, phase: int, seed: int) -> pa.Table:
    """Random scan of a block's free vertices: match local free neighbours at once, else ask."""
    src, dst, w, away = (rows.column(c).to_numpy() for c in ("src", "dst", "w", "dst_pid"))
    local, free = (rows.column(c).to_numpy(zero_copy_only=False) for c in ("local", "dst_free"))
    pid = int(rows.column("pid")[0].as_py())
    order = np.lexsort((dst, -w, src))
    src, dst, w, local, free, away = src[order], dst[order], w[order], local[order], free[order], away[order]
    ids, first = np.unique(src, return_index=True)
    ends, place = np.unique(np.concatenate([src, dst]), return_inverse=True)
    me, you = place[: len(src)], place[len(src) :]
    last = np.append(first[1:], len(src)).tolist()
    first_of, of = first.tolist(), me[first].tolist()
    absorbed, taken = np.zeros(len(ends), bool), np.zeros(len(ends), bool)
    chosen: list[int] = []
    local_match = local & free
    for k in np.random.default_rng([seed, phase, pid]).permutation(len(ids)).tolist():
        u = of[k]
        if absorbed[u] or taken[u]:
            continue
        row = slice(first_of[k], last[k])
        left = np.flatnonzero(~absorbed[you[row]])  # a replaced neighbour does not count
        if not len(left):
            continue
        i = first_of[k] + int(left[0])
        v = you[i]
        if local[i]:
            if local_match[i] and not taken[v]:
                absorbed[u], taken[v] = True, True
                chosen.append(i)
        elif (src[i] < dst[i]) == (phase % 2 == 0):
            chosen.append(i)
    at = np.array(chosen, dtype=np.int64)
    kind = np.where(local[at], 0, 1).astype(np.int32) if len(at) else np.zeros(0, np.int32)
    keep = (kind == 0) | ~taken[me[at]]  # who was taken after asking does not ask
    at, kind = at[keep], kind[keep]
    return pa.table({"src": src[at], "dst": dst[at], "w": w[at], "kind": kind, "pid": np.full(len(at), pid, np.int32), "dst_pid": away[at].astype(np.int32)})


_EMPTY_MATCH = "vid long, pid int, degree long, away long, status string, merged_to long, host_pid int"
_EMPTY_ASKED = "src long, dst long, w double, kind int, pid int, dst_pid int"


def coarsen(
    pg: PGraph, mode: str = "block", rounds: int | None = 2, target_n: int | None = None, phases: int = 4, seed: int = 7, leaf_rule: bool = True, hub_damping: bool = True,
    stop_matched: float | None = None, max_supersteps: int = 10_000, least_shrink: float = 0.0, target_edges: int | None = None, ckpt: Checkpointer | None = None, resume: bool = False, fail_at: int | None = None,
) -> RunResult:
    """Coarse vertices (vid, pid, weight); info: edges, merge_log(vid, merged_to, round), match, vertices.

    mode "block" matches local pairs at once and only asks across blocks; "vertex" asks for every
    pair.  Supersteps: the degree-one rule takes two; a round takes ``phases`` times a request and a
    grant, and a collapse.  The run ends after ``rounds`` rounds, at ``target_n`` vertices, when a
    collapse removes no more than ``least_shrink`` of them, when a round leaves ``target_edges``
    directed edges or fewer, or with the superstep budget.
    stop_matched ends a round's phases once that share of its vertices is matched.

    Counters: active vertices; all messages (raw); messages between blocks (cross).  In block mode
    only the latter leave a task (network); in vertex mode every message does.
    """
    if mode not in ("block", "vertex"):
        from blockgraph.plans.block import ModeNotSupported

        raise ModeNotSupported(f"coarsening has no {mode} mode: its stages must not mix")
    if mode == "block":
        check_blocks(pg)
    spark = pg.edges.sparkSession
    verts, c = cut(pg.vertices.select("vid", "pid", F.lit(1).cast("long").alias("weight")), "verts", n=F.count("*"))
    none = lambda schema: spark.createDataFrame([], schema)
    state = {
        "verts": verts, "edges": pg.edges.select("src", "dst", "w", "src_pid", "dst_pid"), "match": none(_EMPTY_MATCH), "asked": none(_EMPTY_ASKED),
        "log": none("vid long, merged_to long, round int"),
    }
    metrics: list[dict] = []
    # what the next superstep does is part of the counters, so a checkpoint knows it
    begin = {"do": "leaves" if leaf_rule else "ask", "round": 0 if leaf_rule else 1, "phase": 0, "n": c["n"], "matched": 0, "fresh": True}

    def counted(n: int, raw: int, cross: int) -> dict[str, int]:
        return {"active": n, "msg_raw": raw, "msg_combined": raw, "msg_cross": cross, "msg_network": cross if mode == "block" else raw}

    def step(_: int, s: State) -> tuple[State, dict, bool]:
        at = dict(metrics[-1]["next"]) if metrics else dict(begin)
        number, n = at["round"], at["n"]
        if at["do"] == "leaves":
            match, c = _leaf_match(s["verts"], s["edges"])
            return s | {"match": match}, counted(n, c["raw"], c["cross"]) | {"next": at | {"do": "collapse"}}, True
        if at["do"] == "collapse":
            fresh, c = _collapse(s, number)
            left = c["n"]
            done = (rounds is not None and number >= rounds) or (target_n is not None and left <= target_n) or (number > 0 and (n - left <= least_shrink * n or (target_edges is not None and c["edges"] <= target_edges)))
            nxt = {"do": "ask", "round": number + 1, "phase": 0, "n": left, "matched": 0, "fresh": True}
            return fresh, counted(left, n - left, c["cross"]) | {"next": nxt}, not done
        if at["do"] == "ask":
            if at["fresh"]:
                s = s | {"match": _free(s["verts"], s["edges"])}
            asked, c = _ask(s["match"], s["edges"], mode, at["phase"], seed + 101 * number, hub_damping)
            return s | {"asked": asked}, counted(n, c["raw"], c["cross"]) | {"next": at | {"do": "grant", "fresh": False}}, True
        match, c = _grant(s["match"], s["asked"], mode)
        matched = at["matched"] + 2 * c["pairs"]
        last = at["phase"] + 1 == phases or (not c["pairs"] and at["phase"]) or (stop_matched is not None and matched >= stop_matched * n)
        nxt = at | {"matched": matched} | ({"do": "collapse"} if last else {"do": "ask", "phase": at["phase"] + 1})
        return s | {"match": match, "asked": none(_EMPTY_ASKED)}, counted(n, c["raw"], c["cross"]) | {"next": nxt, "pairs": c["pairs"]}, True

    if rounds == 0 and not leaf_rule:
        return RunResult(verts, [], {"edges": state["edges"], "merge_log": state["log"], "match": state["match"], "vertices": c["n"]})
    final, metrics = run_supersteps(spark, state, step, max_supersteps, ckpt=ckpt, resume=resume, fail_at=fail_at, metrics=metrics)
    return RunResult(final["verts"], metrics, {"edges": final["edges"], "merge_log": final["log"], "match": final["match"], "vertices": metrics[-1]["next"]["n"]}, paths=state_paths(final))


def _free(verts: DataFrame, edges: DataFrame) -> DataFrame:
    """Matching state of a round: every vertex free, with its degree and its edges into other blocks."""
    degree = edges.groupBy(F.col("src").alias("vid")).agg(F.count("*").alias("degree"), F.sum((F.col("src_pid") != F.col("dst_pid")).cast("long")).alias("away"))
    nought = lambda c: F.coalesce(c, F.lit(0)).cast("long").alias(c)
    return cut(verts.join(degree.hint("merge"), "vid", "left").select("vid", "pid", nought("degree"), nought("away"), F.lit(FREE).alias("status"), F.lit(None).cast("long").alias("merged_to"), F.lit(None).cast("int").alias("host_pid")), "match")[0]


def _leaf_match(verts: DataFrame, edges: DataFrame) -> tuple[DataFrame, dict]:
    """The degree-one rule as a matching state; a leaf tells its only neighbour."""
    merges = leaf_merges(edges).join(verts.select(F.col("vid").alias("target"), F.col("pid").alias("host_pid")).hint("merge"), "target")
    merged = F.col("target").isNotNull()
    body = verts.join(merges.hint("merge"), "vid", "left").select(
        "vid", "pid", F.lit(1).cast("long").alias("degree"), (F.col("pid") != F.col("host_pid")).cast("long").alias("away"), F.when(merged, ABSORBED).otherwise(FREE).alias("status"), F.col("target").alias("merged_to"), "host_pid"
    )
    return cut(body, "match", raw=F.sum(F.col("merged_to").isNotNull().cast("long")), cross=F.sum("away"))


def _ask(match: DataFrame, edges: DataFrame, mode: str, phase: int, seed: int, hub_damping: bool) -> tuple[DataFrame, dict]:
    """Match requests (kind 1), and in block mode the pairs that were matched locally (kind 0)."""
    free = match.where(F.col("status") == FREE)
    coin = uniform("vid", seed, phase) < (send_prob("degree") if hub_damping else F.lit(1.0))
    senders = free.where(coin).select(F.col("vid").alias("src"))
    around = match.where(F.col("status") != ABSORBED).select(F.col("vid").alias("dst"), (F.col("status") == FREE).alias("dst_free"))
    choice = edges.join(senders.hint("merge"), "src").join(around.hint("merge"), "dst").select(F.col("src_pid").alias("pid"), "src", "dst", "w", (F.col("src_pid") == F.col("dst_pid")).alias("local"), "dst_free", "dst_pid")
    if mode == "block":
        asked = choice.groupBy("pid").applyInArrow(lambda rows: _local_pass(rows, phase, seed), "src long, dst long, w double, kind int, pid int, dst_pid int")
    else:
        best = choice.groupBy("src").agg(F.max(F.struct("w", F.xxhash64("src", "dst", F.lit(seed)).alias("tie"), "dst", "pid", "dst_pid")).alias("b"))
        asked = best.select("src", F.col("b.dst").alias("dst"), F.col("b.w").alias("w"), F.lit(1).alias("kind"), F.col("b.pid").alias("pid"), F.col("b.dst_pid").alias("dst_pid"))
        asked = asked.where((F.col("src") < F.col("dst")) == F.lit(phase % 2 == 0))
    return cut(asked, "asked", raw=F.sum("kind"), cross=F.sum(((F.col("kind") == 1) & (F.col("pid") != F.col("dst_pid"))).cast("long")))


def _grant(match: DataFrame, asked: DataFrame, mode: str) -> tuple[DataFrame, dict]:
    """Free vertices that did not ask take their heaviest request; the absorbed tell their neighbours."""
    free = match.where(F.col("status") == FREE)
    here = asked.where("kind = 0").select("src", "dst", "dst_pid")
    requests = asked.where("kind = 1").select("src", "dst", "w", "pid")
    # a vertex matched locally after it asked does not count as a requester
    requests = requests.join(here.select(F.col("dst").alias("src")).hint("merge"), "src", "left_anti")
    busy = here.select(F.col("src").alias("dst")).union(here.select("dst")).union(requests.select("src"))
    open_targets = free.select(F.col("vid").alias("dst")).join(busy.hint("merge"), "dst", "left_anti")
    best = F.max(F.struct("w", (-F.col("src")).alias("low"), "src", "pid")).alias("b")
    grants = requests.join(open_targets.hint("merge"), "dst").groupBy("dst").agg(best)
    # a requester asks one vertex only, so it is granted once at most
    pairs = here.select(F.col("src").alias("vid"), F.col("dst").alias("host"), F.col("dst_pid").alias("to_pid"), F.lit(0).alias("granted")).union(
        grants.select(F.col("dst").alias("vid"), F.col("b.src").alias("host"), F.col("b.pid").alias("to_pid"), F.lit(1).alias("granted"))
    )
    hosts = pairs.select(F.col("host").alias("vid"), F.lit(True).alias("hosts")).distinct()
    taken = F.col("host").isNotNull()
    body = match.join(pairs.hint("merge"), "vid", "left").join(hosts.hint("merge"), "vid", "left").select(
        "vid", "pid", "degree", "away", F.when(taken, ABSORBED).when(F.col("hosts"), HOST).otherwise(F.col("status")).alias("status"), F.coalesce("host", "merged_to").alias("merged_to"), F.coalesce("to_pid", "host_pid").alias("host_pid"),
        taken.alias("taken"), F.coalesce("granted", F.lit(0)).alias("granted"),
    )
    now = F.col("taken")
    raw = F.sum(F.when(now, F.col("granted") + F.col("degree")).otherwise(0))
    cross = F.sum(F.when(now, F.col("away") + F.when(F.col("pid") != F.col("host_pid"), F.col("granted")).otherwise(0)).otherwise(0))
    fresh, c = cut(body, "match", raw=raw, cross=cross, pairs=F.sum(now.cast("long")))
    return derived(fresh.drop("taken", "granted"), fresh), c


def _collapse(s: State, number: int) -> tuple[State, dict]:
    """Move the absorbed vertices' weights and edges to their hosts; hosts become free."""
    merge = s["match"].where(F.col("status") == ABSORBED).select("vid", F.col("merged_to").alias("target"), F.col("host_pid").alias("target_pid")).hint("merge")
    joined = s["verts"].join(merge, "vid", "left")
    weights = joined.groupBy(F.coalesce("target", "vid").alias("vid")).agg(F.sum("weight").alias("weight"), F.sum((F.col("pid") != F.col("target_pid")).cast("long")).alias("moved"))
    verts, c = cut(s["verts"].select("vid", "pid").join(merge, "vid", "left_anti").join(weights.hint("merge"), "vid").select("vid", "pid", "weight", "moved"), "verts", n=F.count("*"), cross=F.sum("moved"))
    a = merge.select(F.col("vid").alias("src"), F.col("target").alias("a"), F.col("target_pid").alias("a_pid")).hint("merge")
    b = merge.select(F.col("vid").alias("dst"), F.col("target").alias("b"), F.col("target_pid").alias("b_pid")).hint("merge")
    moved = s["edges"].join(a, "src", "left").join(b, "dst", "left").select(
        F.coalesce("a", "src").alias("src"), F.coalesce("b", "dst").alias("dst"), "w", F.coalesce("a_pid", "src_pid").alias("src_pid"), F.coalesce("b_pid", "dst_pid").alias("dst_pid")
    )
    edges, m = cut(moved.where("src <> dst").groupBy("src", "dst", "src_pid", "dst_pid").agg(F.sum("w").alias("w")).select("src", "dst", "w", "src_pid", "dst_pid"), "edges", edges=F.count("*"))
    log, _ = cut(s["log"].union(merge.select("vid", "target", F.lit(number))), "merge-log")
    return s | {"verts": derived(verts.drop("moved"), verts), "edges": edges, "log": log}, c | m


def check_matching(pairs: DataFrame) -> DataFrame:
    """Vertices that occur in more than one pair(vid, host) of a matching: none if it is valid."""
    ends = pairs.select("vid").union(pairs.select(F.col("host").alias("vid")))
    return ends.groupBy("vid").agg(F.count("*").alias("uses")).where("uses > 1")


def free_edges(match: DataFrame, edges: DataFrame) -> DataFrame:
    """Edges of edges(src, dst) with two free ends: none if the matching(vid, status) is maximal."""
    free = match.where(F.col("status") == FREE).select("vid")
    return edges.select("src", "dst").join(free.withColumnRenamed("vid", "src"), "src").join(free.withColumnRenamed("vid", "dst"), "dst")


def sparsify(edges: DataFrame, p: float | None = None, top: int | None = None, seed: int = 3) -> DataFrame:
    """A seeded share of the undirected edges (both directions together), or each vertex's heaviest."""
    if p is not None:
        return edges.where(uniform(F.least("src", "dst"), F.greatest("src", "dst"), seed) < p)
    rank = F.row_number().over(Window.partitionBy("src").orderBy(F.desc("w"), "dst"))
    return edges.withColumn("r", rank).where(F.col("r") <= top).drop("r")


def summarize(g: Graph, groups: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Super-vertices and super-edges for groups(vid, target): sizes and summed weights."""
    sizes = g.vertices.join(groups, "vid").groupBy(F.col("target").alias("vid")).agg(F.count("*").alias("weight"))
    return sizes, contract(g.edges, groups)
