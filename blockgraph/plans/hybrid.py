"""Hybrid mode: vertex programs unchanged, messages inside a block visible in the same superstep."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np

from blockgraph.functions.kernels import schedule
from blockgraph.model import PGraph, RunResult
from blockgraph.plans.block import BlockProgram, BlockView, ModeNotSupported, run_block

_FOLD = {"min": np.minimum, "max": np.maximum, "sum": np.add}


@dataclass(frozen=True)
class ScalarProgram:
    """compute(superstep, ids, value, mail, has mail) -> (value, message, sends?), over arrays of vertices.

    ``share``: the message is divided among the out-edges; ``along``: the edge weight is added.
    order_tolerant: still right when messages of two supersteps mix.  kind: "double" or "long".
    """

    name: str
    start: Callable[[np.ndarray], np.ndarray]
    compute: Callable[[int, np.ndarray, np.ndarray, np.ndarray, np.ndarray], tuple[np.ndarray, np.ndarray, np.ndarray]]
    combine: str
    share: bool = False
    along: bool = False
    steps: int | None = None
    order_tolerant: bool = True
    kind: str = "double"

    @property
    def dtype(self) -> type:
        return np.int64 if self.kind == "long" else np.float64

    def nothing(self) -> float | int:
        """What folds into a message without changing it."""
        if self.combine == "sum":
            return 0
        if self.kind == "long":
            return np.iinfo(np.int64).max if self.combine == "min" else np.iinfo(np.int64).min
        return np.inf if self.combine == "min" else -np.inf


def _outgoing(v: BlockView, program: ScalarProgram, rows: np.ndarray, message: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Targets and values of what these vertices send along their edges."""
    edge, count = v.edges_of(rows)
    if program.share:
        message = message / np.maximum(count, 1)
    sent = np.repeat(message, count)
    return v.targets[edge], sent + v.weights[edge] if program.along else sent


def run_hybrid(pg: PGraph, program: ScalarProgram, order: str = "id", blocks=None, **options) -> RunResult:
    """One pass over a block's vertices per superstep with two inboxes per vertex.

    External mail is that of the last superstep.  Internal mail is folded into the receiver's
    inbox at once: a vertex still to come uses it now, one already passed keeps it.  Vertices that
    do not touch an unscanned earlier one are worked together as a wave, with the same result.
    """
    if not program.order_tolerant:
        raise ModeNotSupported(f"{program.name} mixes messages of different stages in hybrid mode")
    fold, nothing = _FOLD[program.combine], program.nothing()

    def step(v: BlockView, state: dict[str, np.ndarray]) -> dict[str, np.ndarray]:
        first = v.superstep == 0
        if first:
            position = np.arange(v.n)
            if order != "id":
                position[np.random.default_rng(v.pid).permutation(v.n)] = np.arange(v.n)
            scan, ends = schedule(v.indptr, v.targets, v.n, position)
            state = {"value": program.start(v.owned).astype(program.dtype), "inner": np.full(v.n, nothing, program.dtype), "kept": np.zeros(v.n, bool), "scan": scan, "ends": ends}
        value, scan, ends = state["value"].copy(), state["scan"], state["ends"]
        box, has = np.full(v.size, nothing, program.dtype), np.zeros(v.size, bool)
        box[: v.n], has[: v.n] = state["inner"], state["kept"]
        fold.at(box, v.inbox_index, v.inbox_value)
        has[v.inbox_index] = True
        for a, b in zip(ends[:-1], ends[1:], strict=True):
            i = scan[a:b]
            if not first:
                i = i[has[i]]
            if not len(i):
                continue
            value[i], message, sends = program.compute(v.superstep, v.owned[i], value[i], box[i], has[i])
            box[i], has[i] = nothing, False
            to, sent = _outgoing(v, program, i[sends], message[sends])
            fold.at(box, to, sent)
            has[to] = True
        out = v.n + np.flatnonzero(has[v.n :])
        v.send(out, box[out])
        if not has[: v.n].any():
            v.all_halt()
        after = {"value": value, "inner": box[: v.n], "kept": has[: v.n], "scan": scan, "ends": ends}
        # of sums, what is under way yet bounds what is missing
        return after | ({"pending": np.concatenate([box[: v.n], box[out]])} if program.combine == "sum" else {})

    residual = "pending" if program.combine == "sum" else None
    return run_block(pg, BlockProgram(step, program.combine, "value", program.steps, residual, kind=program.kind), blocks, **options)


def vertex_as_block(program: ScalarProgram) -> BlockProgram:
    """A vertex program run by a block program with unchanged visibility.

    Mail between two vertices of a block waits for the next superstep, as it does in per-vertex mode.
    """
    fold, nothing = _FOLD[program.combine], program.nothing()

    def step(v: BlockView, state: dict[str, np.ndarray]) -> dict[str, np.ndarray]:
        if v.superstep == 0:
            state = {"value": program.start(v.owned).astype(program.dtype), "inner": np.full(v.n, nothing, program.dtype), "kept": np.zeros(v.n, bool)}
        value, mail, has = state["value"].copy(), state["inner"].copy(), state["kept"].copy()
        fold.at(mail, v.inbox_index, v.inbox_value)
        has[v.inbox_index] = True
        i = np.arange(v.n) if v.superstep == 0 else np.flatnonzero(has)
        later, kept = np.full(v.size, nothing, program.dtype), np.zeros(v.size, bool)
        if len(i):
            value[i], message, sends = program.compute(v.superstep, v.owned[i], value[i], mail[i], has[i])
            to, sent = _outgoing(v, program, i[sends], message[sends])
            fold.at(later, to, sent)
            kept[to] = True
        out = v.n + np.flatnonzero(kept[v.n :])
        v.send(out, later[out])
        if not kept[: v.n].any():
            v.all_halt()
        return {"value": value, "inner": later[: v.n], "kept": kept[: v.n]}

    return BlockProgram(step, program.combine, "value", program.steps, kind=program.kind)
