"""Training-order materialisation of token sequences.

Every sequence has a dense index: the sequences of the tasks before its own, then its place within
the task.  A keyed Feistel permutation of 0..N-1, with cycle-walking for an N that is no power of
two, turns the index into the sequence's global slot.  Slots are dealt to shards by range: a shard
holds a fixed number of fixed-stride records, so the file and the byte of a slot follow by division,
and reading may stop and resume at any slot.

A first pass counts the sequences of every task (one number a task reaches the driver); the second
pass checks that it met as many.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockgraph.llm import text as T
from blockgraph.llm.bpe import count_column, encode_column
from blockgraph.llm.files import open_input, open_output
from blockgraph.storage import materialize, work_path


class Feistel:
    """A keyed permutation of 0..size-1; ``size`` up to 2^62."""

    rounds = 4

    def __init__(self, size: int, key: int) -> None:
        if not 1 <= size <= 1 << 62:
            raise ValueError("size must be between 1 and 2^62")
        self.size = size
        self.half = max(1, (max(1, (size - 1).bit_length()) + 1) // 2)
        self.mask = np.uint64((1 << self.half) - 1)
        self.keys = T.stream(key, self.rounds)

    def _turn(self, x: np.ndarray, keys: np.ndarray, back: bool) -> np.ndarray:
        shift = np.uint64(self.half)
        left, right = x >> shift, x & self.mask
        for k in keys:
            if back:
                left, right = right ^ (T.mix(left ^ k) & self.mask), left
            else:
                left, right = right, left ^ (T.mix(right ^ k) & self.mask)
        return (left << shift) | right

    def _walk(self, x: np.ndarray, back: bool) -> np.ndarray:
        keys = self.keys[::-1] if back else self.keys
        out = self._turn(np.asarray(x, dtype=np.uint64), keys, back)
        away = np.flatnonzero(out >= np.uint64(self.size))
        while len(away):
            out[away] = self._turn(out[away], keys, back)
            away = away[out[away] >= np.uint64(self.size)]
        return out

    def forward(self, x: np.ndarray) -> np.ndarray:
        return self._walk(x, False)

    def inverse(self, y: np.ndarray) -> np.ndarray:
        return self._walk(y, True)


@dataclass(frozen=True)
class OrderParams:
    """vocabulary: tokenizer file; length: ids per sequence; key: of the order; shard_bytes: size of a shard; wide: 32-bit ids."""

    vocabulary: str
    length: int = 512
    end: int = 1
    key: int = 20
    shard_bytes: int = 32 << 20
    wide: bool = False
    most_tasks: int = 100_000

    @property
    def kind(self) -> str:
        return "<u4" if self.wide else "<u2"

    @property
    def record(self) -> np.dtype:
        return np.dtype([("doc", "<i8"), ("seq", "<i8"), ("length", "<i8"), ("ids", self.kind, (self.length,))])

    @property
    def stride(self) -> int:
        return self.record.itemsize

    @property
    def shard_records(self) -> int:
        return max(1, self.shard_bytes // self.stride)


_NO_ID = -(1 << 63)
SEQUENCES = "task long, slot long, doc_id long, seq_no long, length int, ids binary"


def _bodies(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))


def count_sequences(docs: DataFrame, p: OrderParams) -> np.ndarray:
    """Sequences of every task of the scan."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        n = 0
        for whole in batches:
            for batch in T.pieces(whole, "text", 2 * T.SLICE):
                n += int((count_column(batch.column(1), p.vocabulary) // p.length + 1).sum())  # with the end id
        yield pa.RecordBatch.from_arrays([pa.array([TaskContext.get().partitionId()], pa.int64()), pa.array([n], pa.int64())], names=["part", "n"])

    rows = _bodies(docs).mapInArrow(run, "part long, n long").toArrow()  # a row for each task
    counts = np.zeros(1 + max(rows["part"].to_pylist(), default=-1), dtype=np.int64)
    counts[rows["part"].to_numpy()] = rows["n"].to_numpy()
    return counts


def sequences(docs: DataFrame, p: OrderParams) -> tuple[DataFrame, int, int]:
    """(task, slot, doc_id, seq_no, length, ids) of every text, closed by ``end`` and cut at ``length``.

    Also their number and the number of writing tasks.  ``docs`` must be a table, or another plan
    whose tasks hold the same rows when they run again.
    """
    counts = count_sequences(docs, p)
    total = int(counts.sum())
    order = Feistel(max(1, total), p.key)
    shards = -(-total // p.shard_records)
    tasks = max(1, min(shards, p.most_tasks))
    per_task = -(-max(1, shards) // tasks)
    given = docs.sparkSession.sparkContext.broadcast((np.cumsum(counts) - counts, counts))  # two numbers a task

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        base, expected = (int(x[part]) for x in given.value)
        done = 0
        for whole in batches:
            for batch in T.pieces(whole, "text", 2 * T.SLICE):
                tokens = [np.append(t, np.uint32(p.end)) for t in encode_column(batch.column(1), p.vocabulary)]
                size = np.array([len(t) for t in tokens], dtype=np.int64)
                per = -(-size // p.length)
                flat = np.concatenate(tokens) if tokens else np.zeros(0, np.uint32)
                if not p.wide and len(flat) and int(flat.max()) > 0xFFFF:
                    raise ValueError("the vocabulary needs 32-bit ids: set wide")
                row = np.repeat(np.arange(len(size)), per)
                seq = np.arange(len(row)) - np.repeat(np.cumsum(per) - per, per)
                length = np.minimum(p.length, size[row] - seq * p.length)
                slot = order.forward(np.arange(base + done, base + done + len(row), dtype=np.uint64)).astype(np.int64)
                done += len(row)
                doc = batch.column(0).take(pa.array(row))
                yield pa.RecordBatch.from_arrays(
                    [pa.array(slot // p.shard_records // per_task), pa.array(slot), doc, pa.array(seq), pa.array(length.astype(np.int32)), _binary(flat.astype(p.kind), length)],
                    names=["task", "slot", "doc_id", "seq_no", "length", "ids"],
                )
        if done != expected:
            raise RuntimeError(f"task {part} met {done} sequences after {expected}: write the input first")

    return _bodies(docs).mapInArrow(run, SEQUENCES), total, tasks


def _binary(flat: np.ndarray, length: np.ndarray) -> pa.Array:
    """Runs of ``length`` numbers each as one binary value a row."""
    offsets = np.concatenate([[0], np.cumsum(length)]).astype(np.int64) * flat.itemsize
    if offsets[-1] >= 1 << 31:
        raise ValueError("a batch of ids must stay under 2 GB")
    return pa.Array.from_buffers(pa.binary(), len(length), [None, pa.py_buffer(offsets.astype(np.int32).tobytes()), pa.py_buffer(flat.tobytes())])


def write(docs: DataFrame, p: OrderParams, folder: str | None = None) -> DataFrame:
    """Write all shards; returns the manifest (shard, uri, records, first_slot), one row per shard.

    Shard s holds the slots from s * shard_records on; every shard but the last is full.  A null or
    empty text is one sequence holding the end id; a null doc_id keeps its sequences; repeated rows
    are repeated sequences; a text of any length is written whole; an empty table writes nothing.
    """
    spark = docs.sparkSession
    folder = folder or work_path(spark, "shards")
    placed, total, tasks = sequences(docs, p)
    if not total:
        return spark.createDataFrame([], "shard long, uri string, records long, first_slot long")
    dealt = placed.repartitionById(tasks, F.col("task").cast("int")).sortWithinPartitions("slot").select("slot", "doc_id", "seq_no", "length", "ids")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        done: list[tuple[int, str, int]] = []
        shard, out, uri, count = -1, None, "", 0
        for batch in batches:
            slot = batch.column(0).to_numpy()
            block = np.zeros(len(slot), dtype=p.record)
            block["doc"] = batch.column(1).fill_null(_NO_ID).to_numpy()
            block["seq"], block["length"] = batch.column(2).to_numpy(), batch.column(3).to_numpy()
            data, _ = T.utf8(batch.column(4))
            block["ids"][np.arange(p.length) < block["length"][:, None]] = np.frombuffer(data.tobytes(), dtype=p.kind)
            number = slot // p.shard_records
            edges = np.concatenate([[0], np.flatnonzero(number[1:] != number[:-1]) + 1, [len(number)]])
            for a, b in zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True):
                if a == b:
                    continue
                if number[a] != shard:
                    if out is not None:
                        out.close()
                        done.append((shard, uri, count))
                    shard, count = int(number[a]), 0
                    out, uri = open_output(folder, f"shard-{shard:08d}")
                if slot[a] != shard * p.shard_records + count:
                    raise RuntimeError(f"slot {slot[a]} is out of line in shard {shard}")
                out.write(block[a:b].tobytes())
                count += b - a
        if out is not None:
            out.close()
            done.append((shard, uri, count))
        yield pa.RecordBatch.from_arrays([pa.array([d[0] for d in done], pa.int64()), pa.array([d[1] for d in done], pa.string()), pa.array([d[2] for d in done], pa.int64())], names=["shard", "uri", "records"])

    written = materialize(dealt.mapInArrow(run, "shard long, uri string, records long"), "shard-index")
    return written.withColumn("first_slot", F.col("shard") * F.lit(p.shard_records))


READ = "slot long, shard long, byte_offset long, doc_id long, seq_no long, length int, ids binary"


def read(manifest: DataFrame, p: OrderParams, from_slot: int = 0, block: int = 4096) -> DataFrame:
    """Sequences from ``from_slot`` on, each shard read front to back in blocks of records.

    A null doc_id comes back as null; an empty manifest gives no row.
    """
    spark = manifest.sparkSession
    wanted = manifest.where(F.col("first_slot") + F.col("records") > from_slot)
    spread = wanted.repartition(max(1, min(wanted.count(), 4 * int(spark.conf.get("spark.sql.shuffle.partitions")))), "shard")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for shard, uri, records, first in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                with open_input(uri) as f:
                    at = max(0, from_slot - first)
                    f.seek(at * p.stride)
                    while at < records:
                        n = min(block, records - at)
                        x = np.frombuffer(f.read(n * p.stride), dtype=p.record)
                        doc, length = x["doc"].copy(), x["length"]
                        flat = np.ascontiguousarray(x["ids"])[np.arange(p.length) < length[:, None]]
                        spots = np.arange(at, at + n)
                        yield pa.RecordBatch.from_arrays(
                            [pa.array(first + spots), pa.array(np.full(n, shard)), pa.array(spots * p.stride), pa.array(doc, mask=doc == _NO_ID), pa.array(x["seq"].copy()), pa.array(length.astype(np.int32)), _binary(flat, length)],
                            names=["slot", "shard", "byte_offset", "doc_id", "seq_no", "length", "ids"],
                        )
                        at += n

    return spread.select("shard", "uri", "records", "first_slot").mapInArrow(run, READ)
