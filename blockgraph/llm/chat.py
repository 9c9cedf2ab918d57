"""Chat formatting by minimum-cost role repair.

A legal conversation may open with one system turn, then user and assistant alternate from a
user turn to an assistant turn.  Every turn of the input may keep its role, be relabelled, or be
merged into the turn before it, and empty turns may be inserted; dynamic programming over the
automaton of legal turns finds the cheapest repair.

The table is range-sorted by conversation and turn, so one conversation may span tasks: each
task sends the min-plus transition matrix of its first and last conversation, a few numbers per
task; the driver chains them, and every task then repairs its part between known states.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# automaton states: what the last turn of the output is
NONE, SYSTEM, USER, ASSISTANT = range(4)
ROLES = ("system", "user", "assistant")
_FAR = 1e9


@dataclass(frozen=True)
class ChatParams:
    """Costs of one repair of each kind, and the template of a turn."""

    relabel: float = 2.0
    merge: float = 1.0
    insert: float = 3.0
    head: str = "<|{role}|>\n"
    tail: str = "<|end|>\n"


def _open_paths(p: ChatParams) -> dict[tuple[int, int], tuple[float, tuple[int, ...]]]:
    """(state before, role opened) -> cost of inserted turns and their roles."""
    paths = {}
    for role in (SYSTEM, USER, ASSISTANT):
        for state in range(4):
            if role == SYSTEM:
                found = () if state == NONE else None
            elif role == USER:
                found = (ASSISTANT,) if state == USER else ()
            else:
                found = () if state == USER else (USER,)
            if found is not None:
                paths[state, role] = (p.insert * len(found), found)
    return paths


class Repair:
    """Steps of one turn: (state before, state after) -> cheapest cost and what it does."""

    def __init__(self, p: ChatParams) -> None:
        self.p = p
        self.steps: dict[int, tuple[np.ndarray, list[list[tuple]]]] = {}
        paths = _open_paths(p)
        for given in range(4):  # 0: an unknown or null role
            cost = np.full((4, 4), _FAR)
            what: list[list[tuple]] = [[("", ())] * 4 for _ in range(4)]
            for state in range(4):
                for role in (SYSTEM, USER, ASSISTANT):
                    own = 0.0 if role == given else p.relabel
                    options = []
                    if (state, role) in paths:
                        extra, inserted = paths[state, role]
                        options.append((own + extra, ("keep" if role == given else "relabel", inserted)))
                    if state == role:  # joins the turn before it
                        options.append((p.merge + own, ("merge", ())))
                    if options:
                        best = min(options, key=lambda o: (o[0], o[1][0]))
                        if best[0] < cost[state, role]:
                            cost[state, role], what[state][role] = best
            self.steps[given] = cost, what
        # closing: a conversation ends with an assistant turn
        self.close = np.array([2 * p.insert, 2 * p.insert, p.insert, 0.0])
        self.close_with = [(USER, ASSISTANT), (USER, ASSISTANT), (ASSISTANT,), ()]

    @staticmethod
    def code(role: str | None) -> int:
        name = (role or "").strip().lower()
        return ROLES.index(name) + 1 if name in ROLES else 0

    def matrix(self, roles: list[int]) -> np.ndarray:
        m = np.where(np.eye(4) > 0, 0.0, _FAR)
        for r in roles:
            m = (m[:, :, None] + self.steps[r][0][None, :, :]).min(axis=1)
        return m

    def path(self, roles: list[int], start: int, end: int | None) -> list[tuple[int, tuple]]:
        """Per turn its final role and action, from state ``start`` to ``end`` (None: a close)."""
        cost = np.full((len(roles) + 1, 4), _FAR)
        cost[0, start] = 0
        came = np.zeros((len(roles) + 1, 4), dtype=np.int8)
        for i, r in enumerate(roles):
            total = cost[i][:, None] + self.steps[r][0]
            came[i + 1] = total.argmin(axis=0)
            cost[i + 1] = total.min(axis=0)
        state = int((cost[-1] + self.close).argmin()) if end is None else end
        out = []
        for i in range(len(roles), 0, -1):
            before = int(came[i, state])
            out.append((state, self.steps[roles[i - 1]][1][before][state]))
            state = before
        return out[::-1]


TURNS = "conv_id long, turn long, position long, part int, source_role string, role string, action string, rendered string"


def format_conversations(turns: DataFrame, p: ChatParams = ChatParams()) -> DataFrame:
    """Repair and render conversations(conv_id, turn, role, text).

    One row per output turn or merged piece: conv_id, turn, position and part (order of rows
    within the conversation), source_role, role, action (keep, relabel, merge or insert),
    rendered.  Concatenating ``rendered`` by (part, position) gives the conversation: a row that
    opens a turn closes the one before it, and the last row closes the last turn.

    Null or unknown roles are relabelled; a null text is empty; a null turn orders first; equal
    turns order by role and text; repeated rows are turns of their own; a null conv_id is one
    conversation; texts of any length pass through whole; an empty table gives an empty result.
    """
    spark = turns.sparkSession
    base = turns.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.col("role").cast("string").alias("role"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    order = ["conv_id", "turn", "role", F.xxhash64("text")]
    from blockgraph.storage import shared_root

    shared_root(spark)  # sets a checkpoint folder where none is named
    laid = base.repartitionByRange(n, *order).sortWithinPartitions(*order, "text").checkpoint()

    def groups(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int | None, list[tuple]]]:
        key, rows, any_row = None, [], False
        for batch in batches:
            for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if any_row and row[0] != key:
                    yield key, rows
                    rows = []
                key, any_row = row[0], True
                rows.append(row[1:])
        if any_row:
            yield key, rows

    def edges(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        repair, number = Repair(p), TaskContext.get().partitionId()
        first = last = None
        for key, rows in groups(b.select([0, 2]) for b in batches):
            item = (key, repair.matrix([repair.code(r[0]) for r in rows]), len(rows))
            first, last = (item, last) if first is None else (first, item)
        found = [(0, first), (1, last)]
        found = [(w, x) for w, x in found if x is not None]
        yield pa.RecordBatch.from_arrays(
            [pa.array([number] * len(found), pa.int32()), pa.array([w for w, _ in found], pa.int32()), pa.array([x[0] for _, x in found], pa.int64()), pa.array([x[1].ravel().tolist() for _, x in found], pa.list_(pa.float64()))],
            names=["part", "which", "conv_id", "matrix"],
        )

    # two rows per task
    ends = sorted((r["part"], r["which"], r["conv_id"], np.array(r["matrix"]).reshape(4, 4)) for r in laid.mapInArrow(edges, "part int, which int, conv_id long, matrix array<double>").collect())
    entry, leave, tail = _chain(ends, Repair(p))

    def render(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        repair, number = Repair(p), TaskContext.get().partitionId()
        kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.string(), pa.string(), pa.string(), pa.string()]
        out: list[tuple] = []

        def drain() -> pa.RecordBatch:
            columns = list(zip(*out, strict=True)) if out else [[]] * 8
            out.clear()
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=["conv_id", "turn", "position", "part", "source_role", "role", "action", "rendered"])

        for key, rows in groups(batches):
            at = (number, key)
            start = entry.get(at, NONE)
            going_on = at in tail
            steps = repair.path([repair.code(r[1]) for r in rows], start, leave.get(at))
            opened, position, made = start != NONE, 0, []

            def emit(turn: int | None, source: str | None, role: int, action: str, text: str) -> None:
                nonlocal opened, position
                begin = "\n" if action == "merge" else (p.tail if opened else "") + p.head.format(role=ROLES[role - 1])
                made.append((key, turn, position, number, source, ROLES[role - 1], action, begin + text))
                opened = True
                position += 1

            for (turn, source, text), (role, (action, inserted)) in zip(rows, steps, strict=True):
                for extra in inserted:
                    emit(turn, None, extra, "insert", "")
                emit(turn, source, role, action, text)
            if not going_on:
                final = steps[-1][0]
                for extra in repair.close_with[final]:
                    emit(None, None, extra, "insert", "")
                made[-1] = (*made[-1][:-1], made[-1][-1] + p.tail)
            out.extend(made)
            if len(out) > 5000:
                yield drain()
        yield drain()

    return laid.mapInArrow(render, TURNS)


def _chain(ends: list[tuple], repair: Repair) -> tuple[dict, dict, set]:
    """States between the parts of conversations that span tasks.

    Returns (task, conversation) -> entry state, -> forced last state, and the parts that go on.
    """
    runs: list[list[tuple]] = []
    for part, _, conv, m in ends:
        if runs and runs[-1][-1][1] == conv and runs[-1][-1][0] < part:
            runs[-1].append((part, conv, m))
        else:
            runs.append([(part, conv, m)])
    entry, leave, tail = {}, {}, set()
    for run in (r for r in runs if len(r) > 1):
        cost = [np.where(np.arange(4) == NONE, 0.0, _FAR)]
        for _, _, m in run:
            cost.append((cost[-1][:, None] + m).min(axis=0))
        state = int((cost[-1] + repair.close).argmin())
        for k in range(len(run) - 1, -1, -1):
            part, conv, m = run[k]
            leave[part, conv] = state
            before = int((cost[k] + m[:, state]).argmin())
            entry[part, conv] = before
            if k < len(run) - 1:
                tail.add((part, conv))
            state = before
    return entry, leave, tail
