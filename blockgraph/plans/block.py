"""Per-subgraph mode: packed blocks, sequential kernels, and only ghost messages between blocks."""

from __future__ import annotations

import io
import json
import time
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field
from typing import Any

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockgraph.model import PGraph, RunResult
from blockgraph.plans.loop import Checkpointer, cut, derived, keep, paths_of, run_supersteps, state_paths, track
from blockgraph.storage import materialize

MAX_BLOCK_EDGES = 20_000_000


class ModeNotSupported(ValueError):
    """The program is not safe in the requested mode."""


@dataclass
class BlockView:
    """One block: owned ids, then ghost ids, and compressed rows of out-edges over local indexes."""

    pid: int
    owned: np.ndarray
    ghosts: np.ndarray
    ghost_owner: np.ndarray
    indptr: np.ndarray
    targets: np.ndarray
    weights: np.ndarray
    superstep: int = 0
    message: type = np.float64
    inbox_index: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))
    inbox_value: np.ndarray = field(default_factory=lambda: np.zeros(0))
    outbox: list[tuple[np.ndarray, np.ndarray]] = field(default_factory=list)
    halted: bool = False

    @property
    def n(self) -> int:
        return len(self.owned)

    @property
    def size(self) -> int:
        return len(self.owned) + len(self.ghosts)

    def ids(self) -> np.ndarray:
        return np.concatenate([self.owned, self.ghosts])

    def index(self, vid: int) -> int:
        """Local index of a vertex, or -1."""
        for base, ids in ((0, self.owned), (self.n, self.ghosts)):
            at = int(np.searchsorted(ids, vid))
            if at < len(ids) and ids[at] == vid:
                return base + at
        return -1

    def contains(self, vid: int) -> bool:
        return self.index(vid) >= 0

    def is_owned(self, vid: int) -> bool:
        return 0 <= self.index(vid) < self.n

    def is_ghost(self, vid: int) -> bool:
        return self.index(vid) >= self.n

    def vertex(self, vid: int) -> dict[str, Any]:
        """What a block knows of a vertex: local index, ownership, and an owned one's out-edges."""
        i = self.index(vid)
        if i < 0:
            raise KeyError(vid)
        row = slice(self.indptr[i], self.indptr[i + 1]) if i < self.n else slice(0, 0)
        return {"index": i, "vid": vid, "owned": i < self.n, "neighbours": self.ids()[self.targets[row]], "weights": self.weights[row], "degree": row.stop - row.start}

    def owned_indexes(self) -> np.ndarray:
        return np.arange(self.n)

    def active_indexes(self) -> np.ndarray:
        """Owned vertices that have mail; all of them in superstep 0."""
        return np.arange(self.n) if self.superstep == 0 else np.unique(self.inbox_index)

    def ghost_indexes(self) -> np.ndarray:
        return np.arange(self.n, self.size)

    def all_indexes(self) -> np.ndarray:
        return np.arange(self.size)

    def neighbours(self, i: int) -> np.ndarray:
        return self.targets[self.indptr[i] : self.indptr[i + 1]]

    def edges_of(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Positions of the out-edges of owned vertices ``rows``, and how many each has."""
        count = self.indptr[rows + 1] - self.indptr[rows]
        return np.repeat(self.indptr[rows] - np.cumsum(count) + count, count) + np.arange(int(count.sum())), count

    def send(self, local: np.ndarray, value: np.ndarray) -> None:
        """Messages to the owners of ghosts; an owned vertex is changed in place instead."""
        local = np.asarray(local)
        if len(local) and local.min() < self.n:
            raise ValueError("only a ghost's copy is sent, to its owner")
        self.outbox.append((local, np.asarray(value, dtype=self.message)))

    def all_halt(self) -> None:
        self.halted = True


@dataclass(frozen=True)
class BlockProgram:
    """step(view, state) -> state, a dict of arrays; combine folds messages per receiver.

    result: name of the owned array that is the answer; residual: optional array whose absolute
    sum is reported, which a later superstep does not get back; steps: fixed number of supersteps or None (until no message and all halted);
    kind: type of messages and of the answer, "double" or "long" (vertex ids and labels are long).
    """

    step: Callable[[BlockView, dict[str, np.ndarray]], dict[str, np.ndarray]]
    combine: str
    result: str
    steps: int | None = None
    residual: str | None = None
    tol: float | None = None
    kind: str = "double"

    @property
    def dtype(self) -> type:
        return {"double": np.float64, "long": np.int64}[self.kind]


def check_blocks(pg: PGraph) -> None:
    """Refuse a partitioning whose largest block one task should not hold."""
    heavy = pg.edges.groupBy("src_pid").agg(F.count("*").alias("m")).agg(F.max("m")).first()[0] or 0
    if heavy > MAX_BLOCK_EDGES:
        raise ValueError(f"a block holds {heavy} edges, over {MAX_BLOCK_EDGES}: use more blocks")


def pack_blocks(pg: PGraph) -> DataFrame:
    """One row per block: sorted owned and ghost ids and the edge rows, built once and written."""
    check_blocks(pg)
    schema = "pid int, owned array<long>, ghosts array<long>, ghost_owner array<int>, indptr array<long>, targets array<int>, weights array<double>"

    def pack(vertices: pa.Table, edges: pa.Table) -> pa.Table:
        pid = (vertices if vertices.num_rows else edges).column("pid")[0].as_py()
        owned = np.unique(vertices.column("vid").to_numpy())
        src, dst, w, to = (edges.column(c).to_numpy() for c in ("src", "dst", "w", "dst_pid"))
        away = to != pid
        ghosts, first = np.unique(dst[away], return_index=True)
        owner = to[away][first]
        local = np.where(away, len(owned) + np.searchsorted(ghosts, dst), np.searchsorted(owned, dst))
        row = np.searchsorted(owned, src)
        order = np.lexsort((dst, row))
        indptr = np.concatenate([[0], np.cumsum(np.bincount(row, minlength=len(owned)))])
        return pa.table({
            "pid": pa.array([pid], pa.int32()), "owned": pa.array([owned], pa.list_(pa.int64())), "ghosts": pa.array([ghosts], pa.list_(pa.int64())), "ghost_owner": pa.array([owner.astype(np.int32)], pa.list_(pa.int32())),
            "indptr": pa.array([indptr], pa.list_(pa.int64())), "targets": pa.array([local[order].astype(np.int32)], pa.list_(pa.int32())), "weights": pa.array([w[order]], pa.list_(pa.float64())),
        })

    edges = pg.edges.select(F.col("src_pid").alias("pid"), "src", "dst", "w", "dst_pid")
    packed = pg.vertices.select("pid", "vid").groupBy("pid").cogroup(edges.groupBy("pid")).applyInArrow(pack, schema)
    return materialize(packed, "blocks")


def dump(state: dict[str, np.ndarray]) -> bytes:
    out = io.BytesIO()
    np.savez(out, **state)
    return out.getvalue()


def load(raw: bytes | None) -> dict[str, np.ndarray]:
    return dict(np.load(io.BytesIO(raw))) if raw else {}


#: directed edges in the blocks that one task is meant to hold
TASK_EDGES = 125_000
#: superstep tables of this many generations are read together before they are merged into one
GENERATIONS = 12


def run_block(pg: PGraph, program: BlockProgram, blocks: DataFrame | None = None, max_supersteps: int = 10_000, ckpt: Checkpointer | None = None, resume: bool = False, fail_at: int | None = None, watch: Callable[[int, DataFrame], dict | None] | None = None, one_task_edges: int = 0) -> RunResult:
    """Supersteps over packed blocks; only the owners' copies of ghosts receive messages.

    A block takes part in a superstep if it has mail or has not halted; the others reach no task.
    A kernel's state and its messages leave in one table, told apart by ``kind``, that is written
    once; a block that rests keeps its state where it was last written, found by generation.
    watch(superstep, (vid, value)) may add counters.

    one_task_edges: a graph of at most so many edges runs all its supersteps in one task, with the
    same kernels, barriers, mail and counters; a long run is then not a job per superstep.
    """
    spark = pg.edges.sparkSession
    packed = pack_blocks(pg) if blocks is None else blocks
    # a task holds its blocks, their states and their mail at once: the parts follow from the edges
    # where the session's number of parts is too small for them
    edges = packed.agg(F.sum(F.size("targets"))).first()[0] or 0
    parts = max(1, min(max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-edges // TASK_EDGES)), 2 * pg.k))
    blocks = keep(packed.repartition(parts, "pid"))
    fold = {"min": np.minimum, "max": np.maximum, "sum": np.add}[program.combine]
    kind, dtype = program.kind, program.dtype
    value_type = pa.int64() if kind == "long" else pa.float64()
    out_schema = f"kind int, pid int, vid long, value {kind}, blob binary, active boolean, residual double, gen int"
    names = [c.split()[0] for c in out_schema.split(", ")]
    arrow = [pa.int32(), pa.int32(), pa.int64(), value_type, pa.binary(), pa.bool_(), pa.float64(), pa.int32()]
    everyone: dict[str, int] = {}
    start = blocks.select("pid", F.lit(None).cast("binary").alias("blob"), F.lit(True).alias("active"), F.lit(-1).alias("gen"))

    def newest(tables: set[str], schema: Any) -> DataFrame:
        """Blocks' states in the written tables, of every generation (one merged before has no ``kind``)."""
        return spark.read.schema(schema).parquet(*sorted(tables)).where("coalesce(kind, 0) = 0").select("pid", "blob", "active", "gen")

    def gathered(rows: DataFrame) -> DataFrame:
        """Per block its newest state and its mail: rows of both meet in one shuffle and one fold."""
        last = F.max_by(F.struct("blob", "active", "gen"), "gen").alias("last")
        mail = F.collect_list(F.when(F.col("vid").isNotNull(), F.struct("vid", "mail"))).alias("mail")
        return rows.repartition(parts, "pid").groupBy("pid").agg(last, mail).select("pid", "last.blob", "last.active", "last.gen", "mail")

    def together(s: dict[str, DataFrame]) -> DataFrame:
        none = lambda t: F.lit(None).cast(t)
        states = s["blocks"].select("pid", "blob", "active", "gen", none("long").alias("vid"), none(kind).alias("mail"))
        return gathered(states.union(s["mail"].select("pid", none("binary"), none("boolean"), none("int"), "vid", "value")))

    state = {"blocks": start, "mail": spark.createDataFrame([], f"pid int, vid long, value {kind}")}

    def view(batch: pa.RecordBatch, r: int, superstep: int) -> BlockView:
        array = lambda c, t: np.asarray(batch.column(c)[r].values.to_numpy(zero_copy_only=False), dtype=t)
        return BlockView(batch.column(0)[r].as_py(), array(1, np.int64), array(2, np.int64), array(3, np.int32), array(4, np.int64), array(5, np.int64), array(6, np.float64), superstep, dtype)

    def deliver(v: BlockView, to: np.ndarray, mail: np.ndarray) -> None:
        order = np.argsort(to, kind="stable")
        met, first = np.unique(to[order], return_index=True)
        v.inbox_index, v.inbox_value = np.searchsorted(v.owned, met), fold.reduceat(mail[order], first) if len(met) else mail

    def residual_of(after: dict[str, np.ndarray]) -> float:
        return float(np.abs(after[program.residual]).sum()) if program.residual else 0.0

    def kernel_at(superstep: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
        def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for r in range(batch.num_rows):
                    get = lambda c: batch.column(c)[r]  # noqa: B023, E731
                    array = lambda c, t: np.asarray(get(c).values.to_numpy(zero_copy_only=False) if get(c).is_valid else [], dtype=t)
                    v = view(batch, r, superstep)
                    deliver(v, array(8, np.int64), array(9, dtype))
                    after = program.step(v, load(get(7).as_py()))
                    row = (0, v.pid, None, None, dump({name: x for name, x in after.items() if name == program.result or name != program.residual}), not v.halted, residual_of(after), superstep)
                    yield pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(row, arrow, strict=True)], names=names)
                    for local, value in v.outbox:
                        if len(local):
                            g = local - v.n
                            m = len(g)
                            columns = [pa.array(np.ones(m, np.int32)), pa.array(v.ghost_owner[g]), pa.array(v.ghosts[g]), pa.array(value, value_type)]
                            yield pa.RecordBatch.from_arrays(columns + [pa.nulls(m, t) for t in arrow[4:]], names=names)

        return kernel

    def in_one_task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """All supersteps over all blocks, with the barriers and the mail of the distributed loop."""
        views = {v.pid: v for batch in batches for v in (view(batch, r, 0) for r in range(batch.num_rows))}
        state: dict[int, dict[str, np.ndarray]] = {pid: {} for pid in views}
        mail: dict[int, list[tuple[np.ndarray, np.ndarray]]] = {}
        active, counters = set(views), []
        for n in range(limit if views else 0):
            began, sent, residual, fresh = time.time(), 0, 0.0, {}
            due = sorted(active | set(mail))
            for pid in due:
                v, box = views[pid], mail.get(pid, [])
                v.superstep, v.outbox, v.halted = n, [], False
                deliver(v, np.concatenate([np.zeros(0, np.int64), *(b[0] for b in box)]), np.concatenate([np.zeros(0, dtype), *(b[1] for b in box)]))
                state[pid] = program.step(v, state[pid])
                residual += residual_of(state[pid])
                active = active - {pid} if v.halted else active | {pid}
                for local, value in v.outbox:
                    g = local - v.n
                    sent += len(g)
                    for owner in np.unique(v.ghost_owner[g]).tolist():
                        at = v.ghost_owner[g] == owner
                        fresh.setdefault(owner, []).append((v.ghosts[g][at], value[at]))
            mail = fresh
            counters.append(counted(len(active), len(due), sent, residual) | {"superstep": n, "step_s": time.time() - began})
            if not goes_on(n, sent, len(active), residual):
                break
        for pid, v in views.items():
            value = state[pid][program.result][: v.n].astype(dtype)
            yield pa.RecordBatch.from_arrays([pa.array(v.owned), pa.array(value, value_type), pa.nulls(v.n, pa.string())], names=["vid", "value", "counters"])
        yield pa.RecordBatch.from_arrays([pa.nulls(1, pa.int64()), pa.nulls(1, value_type), pa.array([json.dumps(counters)])], names=["vid", "value", "counters"])

    def counted(active: int, computed: int, sent: int, residual: float) -> dict[str, Any]:
        return {"active": active, "computed": computed, "msg_raw": sent, "msg_combined": sent, "msg_cross": sent, "msg_network": sent, "residual_l1": float(residual)}

    def goes_on(n: int, sent: int, active: int, residual: float) -> bool:
        if program.tol is not None and residual < program.tol:
            return False
        return n + 1 < program.steps if program.steps is not None else sent > 0 or bool(active)

    limit = max_supersteps if program.steps is None else min(max_supersteps, program.steps)
    if one_task_edges and ckpt is None and fail_at is None and watch is None and edges <= one_task_edges:
        out, _ = cut(blocks.select("pid", "owned", "ghosts", "ghost_owner", "indptr", "targets", "weights").coalesce(1).mapInArrow(in_one_task, f"vid long, value {kind}, counters string"), "one-task")
        metrics = json.loads(out.where("counters is not null").first()["counters"])
        return RunResult(out.where("counters is null").select("vid", "value"), metrics, {"blocks": blocks}, [blocks], paths_of(out))

    def step(n: int, s: dict[str, DataFrame]) -> tuple[dict[str, DataFrame], dict[str, Any], bool]:
        # a block gets at most one message from each copy of an owned vertex; its kernel folds them
        due = together(s).where(F.col("active") | (F.size("mail") > 0))
        ready = blocks.join(due.hint("shuffle_hash"), "pid").select("pid", "owned", "ghosts", "ghost_owner", "indptr", "targets", "weights", "blob", F.col("mail.vid").alias("to"), F.col("mail.mail").alias("value"))
        is_block = F.col("kind") == 0
        both, c = cut(
            ready.mapInArrow(kernel_at(n), out_schema), "blocks", active=F.sum((is_block & F.col("active")).cast("long")), sent=F.sum((F.col("kind") == 1).cast("long")),
            residual=F.sum("residual"), computed=F.sum(is_block.cast("long")),
        )
        if c["computed"] == everyone.setdefault("n", c["computed"] if n == 0 else -1):
            live, tables = both.where("kind = 0").select("pid", "blob", "active", "gen"), {both._state_path}
        else:
            before = s["blocks"] if paths_of(s["blocks"]) else cut(s["blocks"], "blocks")[0]  # a checkpoint stays as it is
            tables = paths_of(before) | {both._state_path}
            live = newest(tables, both.schema)
            if len(tables) > GENERATIONS:
                merged = gathered(live.select("pid", "blob", "active", "gen", F.lit(None).cast("long").alias("vid"), F.lit(None).cast(kind).alias("mail")))
                live, _ = cut(merged.drop("mail"), "blocks")
                tables = {live._state_path}
        sent = c["sent"]
        counters = counted(c["active"], c["computed"], sent, c["residual"])
        nxt = {"blocks": track(live, tables), "mail": derived(both.where("kind = 1").select("pid", "vid", "value"), both)}
        return nxt, counters, goes_on(n, sent, c["active"], c["residual"])

    def unpack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for owned, blob in zip(batch.column(0), batch.column(1), strict=True):
                ids = owned.values.to_numpy()
                yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(load(blob.as_py())[program.result][: len(ids)].astype(dtype))], names=["vid", "value"])

    def answer(s: dict[str, DataFrame]) -> DataFrame:
        return blocks.select("pid", "owned").join(together(s).hint("shuffle_hash"), "pid").select("owned", "blob").mapInArrow(unpack, f"vid long, value {kind}")

    look = None if watch is None else lambda n, s: watch(n, answer(s))
    final, metrics = run_supersteps(spark, state, step, limit, ckpt=ckpt, resume=resume, fail_at=fail_at, watch=look)
    return RunResult(answer(final), metrics, {"blocks": blocks}, [blocks], state_paths(final))
