"""The superstep loop: barriers, counters, lineage cuts, checkpoints and recovery."""

from __future__ import annotations

import json
import time
from collections.abc import Callable
from dataclasses import dataclass, field
from typing import Any

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, Observation, SparkSession

from blockgraph.storage import drop_path, materialize, work_path

State = dict[str, DataFrame]
#: (superstep, state) -> (next state, counters, go on?)
Step = Callable[[int, State], tuple[State, dict[str, Any], bool]]


@dataclass
class Checkpointer:
    """Every ``every`` supersteps the whole state goes to ``folder`` with a manifest.

    seconds: elapsed; worker_seconds: elapsed times the tasks that run side by side.
    """

    folder: str
    every: int = 10
    seconds: float = 0.0
    bytes: int = 0
    written: list[int] = field(default_factory=list)
    worker_seconds: float = 0.0

    def save(self, spark: SparkSession, superstep: int, state: State, metrics: list[dict]) -> None:
        began = time.time()
        at = f"{self.folder}/step-{superstep:06d}"
        for name, df in state.items():
            df.write.mode("overwrite").parquet(f"{at}/{name}")
        body = json.dumps({"superstep": superstep, "tables": list(state), "metrics": metrics})
        # the manifest comes last: a checkpoint without one does not count
        spark.createDataFrame([(body,)], "value string").coalesce(1).write.mode("overwrite").text(f"{at}/manifest")
        hadoop = spark._jvm.org.apache.hadoop.fs.Path(at)
        system = hadoop.getFileSystem(spark._jsc.hadoopConfiguration())
        self.bytes += system.getContentSummary(hadoop).getLength()
        spent = time.time() - began
        self.seconds += spent
        self.worker_seconds += spent * spark.sparkContext.defaultParallelism
        self.written.append(superstep)

    def latest(self, spark: SparkSession) -> tuple[int, State, list[dict]] | None:
        """The newest complete checkpoint: next superstep, state, metrics so far."""
        root = spark._jvm.org.apache.hadoop.fs.Path(self.folder)
        system = root.getFileSystem(spark._jsc.hadoopConfiguration())
        if not system.exists(root):
            return None
        names = sorted((s.getPath().getName() for s in system.listStatus(root) if s.getPath().getName().startswith("step-")), reverse=True)
        for name in names:
            done = spark._jvm.org.apache.hadoop.fs.Path(f"{self.folder}/{name}/manifest/_SUCCESS")
            if system.exists(done):
                m = json.loads(spark.read.text(f"{self.folder}/{name}/manifest").first()["value"])
                return m["superstep"], {t: spark.read.parquet(f"{self.folder}/{name}/{t}") for t in m["tables"]}, m["metrics"]
        return None


class InjectedFailure(RuntimeError):
    """Raised by tests in the middle of a run."""


def cut(df: DataFrame, name: str, **counters: Column) -> tuple[DataFrame, dict[str, Any]]:
    """Write a state table to the shared folder, counting on the way, and read it back.

    One job per table: the counters ride on the write.  Plans therefore never grow with the
    number of supersteps, and a lost executor costs a re-read.
    """
    seen = Observation()
    watched = df.observe(seen, *[c.alias(k) for k, c in counters.items()]) if counters else df
    path = work_path(df.sparkSession, f"state-{name}")
    out = materialize(watched, name, path)
    out._state_path = path
    return out, {k: v if v is not None else 0 for k, v in seen.get.items()} if counters else {}


def track(df: DataFrame, paths: set[str]) -> DataFrame:
    """Remember the written tables that a state table is read from."""
    df._state_paths = frozenset(paths)
    return df


def paths_of(df: DataFrame) -> set[str]:
    one = getattr(df, "_state_path", None)
    return set(getattr(df, "_state_paths", ())) | ({one} if one else set())


def state_paths(state: State) -> set[str]:
    return set().union(*(paths_of(df) for df in state.values())) if state else set()


def derived(df: DataFrame, source: DataFrame) -> DataFrame:
    """``df``, a view of the written table ``source``, as a state table."""
    return track(df, paths_of(source))


def run_supersteps(spark: SparkSession, state: State, step: Step, max_supersteps: int = 10_000, ckpt: Checkpointer | None = None, resume: bool = False, fail_at: int | None = None, metrics: list[dict] | None = None, watch: Callable[[int, State], dict[str, Any] | None] | None = None) -> tuple[State, list[dict]]:
    """Drive ``step`` until it halts; steps return tables made by ``cut``.

    metrics: the list that fills up, for steps that look at earlier counters; a resumed run finds
    those of the checkpoint in it.  watch(superstep, state): looks at a state after its superstep,
    outside the superstep's time; what it returns joins the counters.  A state table is removed once its successor is written, so what lies in the
    shared folder does not grow with the number of supersteps.
    """
    metrics = [] if metrics is None else metrics
    superstep = 0
    if resume and ckpt is not None and (found := ckpt.latest(spark)) is not None:
        superstep, state, metrics[:] = found
        ckpt.written.append(superstep)  # it lies there already, and the run now reads it
    while superstep < max_supersteps:
        if ckpt is not None and superstep and superstep % ckpt.every == 0 and superstep not in ckpt.written:
            ckpt.save(spark, superstep, state, metrics)
        if fail_at is not None and superstep == fail_at:
            raise InjectedFailure(f"superstep {superstep}")
        began = time.time()
        fresh, counters, go_on = step(superstep, state)
        for old in state_paths(state) - state_paths(fresh):
            drop_path(spark, old)
        state = fresh
        metrics.append(counters | {"superstep": superstep, "step_s": time.time() - began})
        if watch is not None:
            metrics[-1] |= watch(superstep, state) or {}
        superstep += 1
        if not go_on:
            break
    return state, metrics


def keep(df: DataFrame) -> DataFrame:
    """Persist a table that every superstep reads, with spill; lost parts are re-read from files."""
    return df.persist(StorageLevel.MEMORY_AND_DISK)


def layout(df: DataFrame, *keys: str, most: int | None = None) -> DataFrame:
    """Persist clustered by ``keys``: joins on them move the other side only.

    most: parts that are enough for the table.  Every superstep starts a task per part, and an
    adaptive plan cannot merge the parts of a persisted table.
    """
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return keep(df.repartition(n if most is None else max(1, min(n, most)), *keys))
