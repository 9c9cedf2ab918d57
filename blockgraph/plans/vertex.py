"""Per-vertex mode: programs as column expressions, supersteps as joins and aggregations."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from blockgraph.model import PGraph, RunResult
from blockgraph.plans.loop import Checkpointer, cut, derived, layout, run_supersteps, state_paths
from blockgraph.storage import drop_path

#: edges that a part of the topology is meant to hold
PART_EDGES = 100_000

_FOLD = {"min": F.min, "max": F.max, "sum": F.sum, "collect": F.collect_list}


@dataclass(frozen=True)
class VertexProgram:
    """A program over one value per vertex.

    init: value at superstep 0; send: message along an edge from columns value, w, degree, superstep
    and sent (what the vertex changed by); update: new value from value and inbox (``superstep`` is
    a column here too); combine: min, max or sum, or collect for the array of all messages; steps:
    fixed number of supersteps or None (until quiet); order_tolerant: safe when messages are seen
    early (hybrid mode); active: who sends next, by default who changed; direct: messages to ids
    of the vertex's choice, an array of structs (dst, msg); mutate: new edges(src, dst, w) from
    (superstep, state, edges), or None to leave them.
    """

    init: Column
    send: Column
    update: Callable[[Column, Column], Column]
    combine: str = "min"
    steps: int | None = None
    order_tolerant: bool = True
    sent: Callable[[Column, Column], Column] | None = None
    active: Callable[[Column, Column], Column] | None = None
    direct: Column | None = None
    mutate: Callable[[int, DataFrame, DataFrame], DataFrame | None] | None = None


def combine_messages(messages: DataFrame, how: str, level: str = "full") -> DataFrame:
    """Fold messages(src_pid, dst, msg): not at all ("none"), per sending block ("sender"), or per receiver.

    Columns besides these are dropped by folding; ``raw`` counts what was folded.
    """
    if level == "none":
        return messages.withColumn("raw", F.lit(1).cast("long"))
    keys = ["src_pid", "dst"] if level == "sender" else ["dst"]
    if "dst_pid" in messages.columns:
        keys.append("dst_pid")
    raw = F.sum("raw") if "raw" in messages.columns else F.count("*")
    fold = F.flatten(F.collect_list("msg")) if how == "collect" and "raw" in messages.columns and messages.schema["msg"].dataType.typeName() == "array" else _FOLD[how]("msg")
    return messages.groupBy(*keys).agg(fold.alias("msg"), raw.alias("raw"), *([F.count("*").alias("combined"), F.sum((F.col("src_pid") != F.col("dst_pid")).cast("long")).alias("cross")] if level == "full" and "dst_pid" in messages.columns else []))


def run_vertex(
    pg: PGraph, program: VertexProgram, attributes: DataFrame | None = None, max_supersteps: int = 10_000, ckpt: Checkpointer | None = None, resume: bool = False, fail_at: int | None = None, combiner: bool = True,
    watch: Callable[[int, DataFrame], dict | None] | None = None, hub_edges: int = 1_000_000,
) -> RunResult:
    """Run to quiet or to ``program.steps``; returns (vid, value) and a row of counters per superstep.

    Only vertices that changed send: the frontier is its own small table joined with the
    topology, messages are folded per sender block (unless ``combiner`` is off) and then per
    receiver.  attributes(vid, ...) are columns that ``program.init`` may use; a vertex without a
    row has nulls.  watch(rounds of messages so far, (vid, value)) may add counters.
    """
    spark = pg.edges.sparkSession
    degree = pg.edges.groupBy(F.col("src").alias("vid")).agg(F.count("*").alias("degree"))
    start = pg.vertices.join(degree, "vid", "left").select("vid", "pid", F.coalesce("degree", F.lit(0)).alias("degree"))
    if attributes is not None:
        start = start.join(attributes, "vid", "left")
    begin, c = cut(start.select("vid", "pid", "degree", program.init.alias("value"), program.init.alias("sent"), F.lit(True).alias("active")), "vertices", heaviest=F.max("degree"), edges=F.sum("degree"))
    state = {"state": begin}
    # a vertex with more edges than this is a hub: there are fewer than 100,000 of them, so what
    # hubs send is broadcast to their edges, which lie in many tasks
    limit = max(hub_edges, c["edges"] // 100_000)
    plain = pg.edges.select("src", "dst", "w", "src_pid", "dst_pid")
    parts = max(spark.sparkContext.defaultParallelism, -(-c["edges"] // PART_EDGES))
    topology = {"edges": layout(plain, "src", most=parts)}
    if c["heaviest"] > limit:
        hubs = cut(start.where(F.col("degree") > limit).select(F.col("vid").alias("src")), "hubs")[0]
        topology = {"edges": layout(plain.join(F.broadcast(hubs), "src", "left_anti"), "src", most=parts), "hubs": layout(plain.join(F.broadcast(hubs), "src", "left_semi"), "dst", most=parts)}
    nought = lambda c: F.coalesce(c, F.lit(0))

    def current() -> DataFrame:
        edges = topology["edges"]
        return (edges.unionByName(topology["hubs"]) if "hubs" in topology else edges).select("src", "dst", "w")

    def step(n: int, s: dict[str, DataFrame]) -> tuple[dict[str, DataFrame], dict, bool]:
        frontier = s["state"].where("active").select(F.col("vid").alias("src"), F.col("pid").alias("from_pid"), "value", "sent", "degree", F.lit(n).alias("superstep"))
        along = frontier.join(topology["edges"], "src")
        if "hubs" in topology:
            along = along.unionByName(F.broadcast(frontier.where(F.col("degree") > limit)).join(topology["hubs"], "src"))
        raw = along.select("src_pid", "dst_pid", "dst", program.send.alias("msg")).where("msg is not null")
        if program.direct is not None:
            chosen = frontier.select(F.col("from_pid").alias("src_pid"), F.explode(program.direct).alias("m")).select("src_pid", F.col("m.dst").alias("dst"), F.col("m.msg").alias("msg"))
            raw = raw.unionByName(chosen.join(pg.vertices.select(F.col("vid").alias("dst"), F.col("pid").alias("dst_pid")), "dst"))
        folded = combine_messages(raw, program.combine, "sender" if combiner else "none")
        inbox = combine_messages(folded, program.combine, "full").withColumnRenamed("msg", "inbox")
        value, box = F.col("value"), F.col("inbox")
        joined = s["state"].join(inbox.drop("dst_pid").withColumnRenamed("dst", "vid"), "vid", "left").withColumn("superstep", F.lit(n))
        moved = program.active(value, box) if program.active else program.update(value, box) != value
        body = joined.select(
            "vid", "pid", "degree", program.update(value, box).alias("value"),
            (program.sent(value, box) if program.sent else program.update(value, box)).alias("sent"),
            F.coalesce(moved, F.lit(False)).alias("active"), nought("raw").alias("raw"), nought("combined").alias("combined"), nought("cross").alias("cross"),
        )
        number = body.schema["sent"].dataType.typeName() in ("double", "float", "long", "integer")
        pending = F.sum(F.when(F.col("active"), F.abs("sent").cast("double")).otherwise(0.0)) if number else F.lit(0.0)
        fresh, c = cut(body, "vertices", msg_raw=F.sum("raw"), msg_combined=F.sum("combined"), msg_cross=F.sum("cross"), active=F.sum(F.col("active").cast("long")), residual_l1=F.max(F.lit(0.0)) if not number else pending)
        counters = c | {"msg_network": c["msg_combined"]}
        fresh = derived(fresh.select("vid", "pid", "degree", "value", "sent", "active"), fresh)
        if program.mutate is not None and (changed := program.mutate(n, fresh, current())) is not None:
            for old in topology.values():
                old.unpersist()
            topology.pop("hubs", None)
            pid = fresh.select(F.col("vid").alias("src"), F.col("pid").alias("src_pid"))
            placed = changed.join(pid, "src").join(pid.select(F.col("src").alias("dst"), F.col("src_pid").alias("dst_pid")), "dst")
            topology["edges"] = layout(cut(placed.select("src", "dst", "w", "src_pid", "dst_pid"), "topology")[0], "src")
            count = topology["edges"].groupBy(F.col("src").alias("vid")).agg(F.count("*").alias("now"))
            counted = fresh.join(count, "vid", "left").withColumn("degree", nought("now").cast("long")).drop("now")
            again, _ = cut(counted, "vertices")
            drop_path(spark, fresh_path(fresh))
            fresh = again
        # superstep n + 1 exists if a message was sent: its receivers look at it
        go_on = (n < program.steps) if program.steps is not None else counters["msg_raw"] > 0
        return {"state": fresh}, counters, go_on

    most = max_supersteps if program.steps is None else min(max_supersteps, program.steps)
    look = None if watch is None else lambda n, s: watch(n + 1, s["state"].select("vid", "value"))
    final, metrics = run_supersteps(spark, state, step, most, ckpt=ckpt, resume=resume, fail_at=fail_at, watch=look)
    for old in topology.values():
        old.unpersist()
    return RunResult(final["state"].select("vid", "value"), metrics, paths=state_paths(final))


def fresh_path(df: DataFrame) -> str:
    return next(iter(df._state_paths))
