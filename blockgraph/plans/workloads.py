"""The experiment workloads over the given tables: rows of measures, comparable across modes.

Signature: run_workload(id, spark, sf_dir) -> rows (dicts).  Graphs are built and partitioned, and
their tables written, before a clock starts: ``total_s`` is the time of the supersteps alone, and the
fixed overhead every mode shares is reported as build_s and partition_s.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from typing import Any

from pyspark.sql import SparkSession

from blockgraph.graph_queries import assignment
from blockgraph.model import Graph, PGraph, RunResult, partition_graph
from blockgraph.operators import coarsen as co
from blockgraph.operators import components as cc
from blockgraph.operators import partition, rank
from blockgraph.plans.loop import Checkpointer, InjectedFailure
from blockgraph.sources.graphs import DIRECTED, build_graph, graph_names
from blockgraph.storage import materialize, work_path

Row = dict[str, Any]
CC = {"vertex": cc.cc_vertex, "hybrid": cc.cc_hybrid, "block": cc.cc_block}
RANK = {"vertex": rank.rank_vertex, "hybrid": rank.rank_hybrid, "block": rank.rank_block}
PER_STEP = ("superstep", "active", "msg_raw", "msg_network", "residual_l1", "step_s")

#: what each workload runs on; a caller may pass other graphs, supersteps or partitionings
DEFAULTS: dict[str, dict[str, Any]] = {
    "W1": {"graphs": tuple(n for n in graph_names() if n != "knn"), "hows": ("hash", "quantile", "gp")},
    "W2": {"graphs": ("event_chain", "sparse_trade"), "hows": ("hash", "gp")},
    "W3": {"graphs": ("order_part", "part_supp", "event_chain", "order_tree", "doc_lines", "web_paths"), "hows": ("hash", "gp")},
    "W4": {"graphs": ("trade_flow", "event_chain"), "hows": ("hash", "gp"), "steps": (1, 2, 3, 5, 8, 12, 20, 30, 45, 60), "truth": 200},
    "W5": {"graphs": ("trade_flow", "order_part", "event_chain", "web_links"), "hows": ("hash", "gp"), "steps": 30},
    "W6": {"graphs": ("order_part", "part_supp", "doc_lines", "order_tree"), "hows": ("hash",), "steps": 100},
    "W7": {"graphs": ("order_tree",), "hows": ("hash",), "steps": 100},
    "W8": {"graphs": ("event_chain",), "hows": ("hash", "sp", "gp"), "steps": 30},
    "W9": {"graphs": ("order_part",), "hows": ("hash", "gp"), "steps": 30, "coarsen_steps": 100, "every": 10},
    "W10": {"graphs": ("event_chain",), "hows": ("hash", "gp")},
    "W11": {"graphs": ("event_chain",), "hows": ("hash",), "steps": 30},
}


def prepare(spark: SparkSession, d: str, name: str, how: str, k: int, directed: bool | None = None) -> tuple[PGraph, Row]:
    """A written, partitioned graph, and the seconds of building and of partitioning it."""
    began = time.time()
    g = build_graph(spark, d, name, directed)
    g = Graph(materialize(g.vertices, "vertices"), materialize(g.edges, "edges"), g.directed)
    built = time.time()
    given = materialize(assignment(spark, d, g, how, k), "assignment")
    assigned = time.time()
    pg = partition_graph(g, given, k)
    return pg, {"build_s": round(built - began, 3), "partition_s": round(assigned - built, 3), "layout_s": round(time.time() - assigned, 3)}


def _measured(r: RunResult, labels: Row, per_step: bool = False) -> list[Row]:
    """A row of totals, and with ``per_step`` one for each superstep; frees the run."""
    r.df.count()
    total = {"total_s": round(sum(m["step_s"] for m in r.metrics), 3), "supersteps": r.supersteps, "msg_raw": int(r.total("msg_raw")), "msg_network": int(r.total("msg_network"))}
    rows = [labels | total]
    if per_step:
        rows += [labels | {"report": "superstep"} | {c: m.get(c) for c in PER_STEP} for m in r.metrics]
    r.close()
    return rows


def _quality(pg: PGraph) -> Row:
    return {"ncut": round(partition.ncut(pg).first()[0] or 0.0, 4), "imbalance": round(partition.imbalance(pg).first()[0] or 0.0, 4)}


def ratios(rows: list[Row], base: str = "vertex") -> list[Row]:
    """Speed-up and message reduction of each mode against ``base`` on the same graph, blocks and method."""
    key = lambda r: (r["graph"], r["partitioning"], r.get("method"))
    totals = [r for r in rows if "mode" in r and "total_s" in r]
    at = {(key(r), r["mode"]): r for r in totals}
    out = []
    for r in totals:
        b = at.get((key(r), base))
        if b and r["mode"] != base:
            out.append({c: r[c] for c in ("workload", "graph", "partitioning", "method", "mode") if c in r} | {
                "report": "ratio", "time_ratio": round(b["total_s"] / max(r["total_s"], 1e-9), 2), "message_ratio": round(b["msg_network"] / max(r["msg_network"], 1), 2), "superstep_ratio": round(b["supersteps"] / max(r["supersteps"], 1), 2),
            })
    return out


def run_workload(wid: str, spark: SparkSession, d: str, k: int = 8, **changes: Any) -> list[Row]:
    if wid not in DEFAULTS:
        raise ValueError(f"no workload {wid}")
    plan = DEFAULTS[wid] | changes
    rows: list[Row] = []
    for name in plan["graphs"]:
        for directed in (True, False) if wid == "W1" and name in DIRECTED else (None,):
            for how in plan["hows"]:
                pg, setup = prepare(spark, d, name, how, k, directed)
                rows += _RUN[wid](spark, pg, {"workload": wid, "graph": name, "partitioning": how}, setup, plan)
                pg.close()
                spark.catalog.clearCache()
    return rows + ratios(rows)


def _sizes(spark: SparkSession, pg: PGraph, labels: Row, setup: Row, plan: Row) -> list[Row]:
    stats = partition.degree_stats(Graph(pg.vertices.select("vid"), pg.edges.select("src", "dst", "w"), pg.directed)).first().asDict()
    return [labels | {"directed": pg.directed} | stats | _quality(pg) | setup]


def _components(per_step: bool, modes: dict[str, Callable[..., RunResult]] = CC, quality: bool = False) -> Callable[..., list[Row]]:
    def run(spark: SparkSession, pg: PGraph, labels: Row, setup: Row, plan: Row) -> list[Row]:
        extra = _quality(pg) if quality else {}
        return [r for mode, f in modes.items() for r in _measured(f(pg), labels | {"method": "components", "mode": mode} | extra, per_step)]

    return run


def _convergence(spark: SparkSession, pg: PGraph, labels: Row, setup: Row, plan: Row) -> list[Row]:
    long = rank.rank_truth(pg, plan["truth"])
    truth = materialize(long.df, "truth")
    long.close()
    return [labels | {"method": "rank", "mode": mode} | point for mode, f in RANK.items() for point in rank.convergence_curve(lambda n, f=f, **o: f(pg, n, **o), truth, plan["steps"])]


def _ranks(spark: SparkSession, pg: PGraph, labels: Row, setup: Row, plan: Row) -> list[Row]:
    rows = [r for mode, f in RANK.items() for r in _measured(f(pg, plan["steps"]), labels | {"method": "rank", "mode": mode}, True)]
    return [r | {"step_s": round(r["total_s"] / r["supersteps"], 4), "msg_per_step": r["msg_network"] // r["supersteps"]} if "total_s" in r else r for r in rows]


def _coarsening(spark: SparkSession, pg: PGraph, labels: Row, setup: Row, plan: Row) -> list[Row]:
    rows = []
    for mode in ("vertex", "block"):
        run = co.coarsen(pg, mode, None, max_supersteps=plan["steps"])
        seconds = 0.0
        curve = []
        for m in run.metrics:
            seconds += m["step_s"]
            curve.append(labels | {"report": "superstep", "method": "coarsening", "mode": mode, "superstep": m["superstep"], "active": m["active"], "seconds": round(seconds, 3), "msg_network": int(m["msg_network"])})
        left = run.info["vertices"]
        rows += _measured(run, labels | {"method": "coarsening", "mode": mode, "vertices_left": left}) + curve
    return rows


def _sensitivity(spark: SparkSession, pg: PGraph, labels: Row, setup: Row, plan: Row) -> list[Row]:
    rows = _components(False)(spark, pg, labels, setup, plan)
    rows += [r for mode, f in RANK.items() for r in _measured(f(pg, plan["steps"]), labels | {"method": "rank", "mode": mode})]
    quality = _quality(pg)
    return [r | quality for r in rows]


def _recovery(spark: SparkSession, pg: PGraph, labels: Row, setup: Row, plan: Row) -> list[Row]:
    rows = []
    jobs: dict[tuple[str, str], Callable[..., RunResult]] = {("rank", m): lambda f=f, **o: f(pg, plan["steps"], **o) for m, f in RANK.items()}
    if labels["partitioning"] == "hash":
        jobs |= {("coarsening", m): lambda m=m, **o: co.coarsen(pg, m, None, max_supersteps=plan["coarsen_steps"], **o) for m in ("vertex", "block")}
    for (method, mode), job in jobs.items():
        ckpt = Checkpointer(work_path(spark, "ckpt"), plan["every"])
        r = job(ckpt=ckpt)
        want = {x[0]: round(float(x[-1]), 6) for x in r.df.collect()} if method == "rank" else r.info["vertices"]
        done = r.supersteps
        row = _measured(r, labels | {"method": method, "mode": mode, "ckpt_s": round(ckpt.seconds, 3), "ckpt_worker_s": round(ckpt.worker_seconds, 3), "ckpt_bytes": ckpt.bytes, "ckpt_at": list(ckpt.written)})[0]
        fail_at = max(1, done * 4 // 5)
        again = Checkpointer(work_path(spark, "ckpt"), plan["every"])
        try:
            job(ckpt=again, fail_at=fail_at)
        except InjectedFailure:
            pass
        began = time.time()
        back = job(ckpt=Checkpointer(again.folder, plan["every"]), resume=True)
        got = {x[0]: round(float(x[-1]), 6) for x in back.df.collect()} if method == "rank" else back.info["vertices"]
        rows.append(row | {"failed_at": fail_at, "recovery_s": round(time.time() - began, 3), "same_result": got == want})
        back.close()
    return rows


def _overhead(spark: SparkSession, pg: PGraph, labels: Row, setup: Row, plan: Row) -> list[Row]:
    overhead = sum(setup.values())
    rows = _components(False)(spark, pg, labels, setup, plan) + [r for mode, f in RANK.items() for r in _measured(f(pg, plan["steps"]), labels | {"method": "rank", "mode": mode})]
    return [r | setup | {"overhead_s": round(overhead, 3), "share": round(overhead / (overhead + r["total_s"]), 3)} for r in rows]


_RUN: dict[str, Callable[..., list[Row]]] = {
    "W1": _sizes, "W2": _components(True), "W3": _components(False), "W4": _convergence, "W5": _ranks, "W6": _coarsening, "W7": _coarsening, "W8": _sensitivity, "W9": _recovery,
    "W10": _components(False, CC | {"pull_sync": cc.cc_pull_sync, "async_block": cc.cc_async_block, "star": cc.cc_star}), "W11": _overhead,
}


def headline() -> dict[str, Callable[[SparkSession, str], Row]]:
    """Queries of the bench: the main methods, modes and partitionings; each returns its counters.

    total_s leaves building and partitioning out; they are in the row as well.
    """

    def job(run: Callable[..., RunResult], name: str, how: str, *args: Any, **options: Any) -> Callable[[SparkSession, str], Row]:
        def f(s: SparkSession, d: str) -> Row:
            pg, setup = prepare(s, d, name, how, 8)
            row = _measured(run(pg, *args, **options), setup)[0]
            pg.close()
            return row

        return f

    return {
        "cc_vertex_order_part_hash": job(cc.cc_vertex, "order_part", "hash"),
        "cc_block_order_part_hash": job(cc.cc_block, "order_part", "hash"),
        "cc_hybrid_order_part_hash": job(cc.cc_hybrid, "order_part", "hash"),
        "cc_block_order_tree_hash": job(cc.cc_block, "order_tree", "hash"),
        "rank_vertex_trade_flow_10": job(rank.rank_vertex, "trade_flow", "hash", 10),
        "rank_block_trade_flow_10": job(rank.rank_block, "trade_flow", "hash", 10),
        "rank_hybrid_trade_flow_10": job(rank.rank_hybrid, "trade_flow", "hash", 10),
        "coarsen_block_order_tree": job(co.coarsen, "order_tree", "hash", "block", 1),
    }
