"""Sums of fixed-size arrays over all tasks, added up in streams on the executors."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

CHUNKS = 64


def add_up(parts: DataFrame, chunks: int, shape: tuple[int, ...], kind: type) -> np.ndarray:
    """Sum fixed-size arrays that tasks sent as (chunk, data); tasks add them in a stream."""
    spark = parts.sparkSession

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[int, np.ndarray] = {}
        for batch in batches:
            for c, d in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                x = np.frombuffer(d, dtype=kind)
                total[c] = total[c] + x if c in total else x.astype(np.float64)
        yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int32()), pa.array([v.tobytes() for v in total.values()], pa.binary())], names=["chunk", "data"])

    n = min(chunks, int(spark.conf.get("spark.sql.shuffle.partitions")))
    out = np.zeros((chunks, int(np.prod(shape)) // chunks))
    for r in parts.repartition(n, "chunk").mapInArrow(add, "chunk int, data binary").collect():  # ``chunks`` rows
        out[r["chunk"]] = np.frombuffer(r["data"], dtype=np.float64)
    return out.reshape(shape)
