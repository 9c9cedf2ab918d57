"""Substring deduplication by sliding sentence spans.

A sentence ends at white space after ``.``, ``!`` or ``?``, at a line break, or after a full-width
stop, with or without white space.  From every sentence a span runs forwards, and one backwards,
over ``sentences`` consecutive sentences, or over as many more as it takes to hold ``min_words``
words; a run of several very short sentences alone is no passage.  Spans are hashed over their
lower-cased words and joined globally; the first occurrence (smallest doc_id, then position)
stays, and every sentence that a later occurrence covers is removed.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from blockgraph.llm import text as T
from blockgraph.storage import drop_path, materialize, work_path


@dataclass(frozen=True)
class SpanParams:
    """sentences: least number of sentences in a span; min_words: least number of words in it.

    A word of more than ``wide`` bytes counts once per ``wide`` bytes, so that scripts without
    blanks have a length too.
    """

    sentences: int = 2
    min_words: int = 25
    wide: int = 24


_END = np.zeros(256, dtype=bool)
_END[[ord("."), ord("!"), ord("?")]] = True
_LAST = (1 << 63) - 1


def _words(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, ...]:
    """Word hashes, row offsets, byte starts and ends, and the words that begin a sentence."""
    stops = T.wide_stops(data)
    h, rows, starts, ends = T.words(data, offsets, breaks=stops)
    n = len(starts)
    begins = np.zeros(n, dtype=bool)
    if n:
        begins[rows[:-1][rows[:-1] < n]] = True
        lines = np.concatenate([[0], np.cumsum(data == 10)])
        begins[1:] |= _END[data[ends[:-1] - 1]] | (lines[starts[1:]] > lines[ends[:-1]])
        if len(stops):
            begins[1:] |= np.isin(ends[:-1], stops)
    return h, rows, starts, ends, np.flatnonzero(begins)


def _spans(data: np.ndarray, offsets: np.ndarray, p: SpanParams) -> tuple[np.ndarray, ...]:
    """(hash, row, first sentence within its row, number of sentences) of all spans of a slice."""
    h, rows, starts, ends, first = _words(data, offsets)
    at = np.append(first, len(h))
    size = np.concatenate([[0], np.cumsum(np.maximum(1, (ends - starts) // p.wide))])[at]  # words before each sentence
    row_of = np.searchsorted(rows, first, side="right") - 1
    base = np.searchsorted(first, rows)  # first sentence of each row
    i = np.arange(len(first))
    j = np.maximum(np.searchsorted(size, size[:-1] + p.min_words), i + p.sentences)
    ok = j <= base[row_of + 1]
    back = np.minimum(np.searchsorted(size, size[1:] - p.min_words, side="right") - 1, i + 1 - p.sentences)
    ok_back = back >= base[row_of]
    pairs = np.unique(np.concatenate([(i[ok] << 32) | j[ok], (back[ok_back] << 32) | (i[ok_back] + 1)]))
    lo, hi = pairs >> 32, pairs & 0xFFFFFFFF
    up, down = T._Powers.upto(len(h) + 1)
    total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(h * up[: len(h)], dtype=np.uint64)])
    value = T.mix((total[at[hi]] - total[at[lo]]) * down[at[lo]])
    r = row_of[lo]
    return value.view(np.int64), r, (lo - base[r]).astype(np.int32), (hi - lo).astype(np.int32)


def _key() -> list[Column]:
    return [F.coalesce(F.col("doc_id").cast("long"), F.lit(_LAST)).alias("key"), F.xxhash64(F.col("text").cast("string")).alias("body")]


def spans(docs: DataFrame, p: SpanParams) -> DataFrame:
    """(span, key, body, pos, n): every span of every text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, offsets = T.utf8(batch.column(2))
            key, body = (batch.column(c).to_numpy(zero_copy_only=False) for c in (0, 1))
            for i, j in T.slices(offsets):
                lo, hi = int(offsets[i]), int(offsets[j])
                value, r, pos, n = _spans(data[lo:hi], offsets[i : j + 1] - lo, p)
                yield pa.RecordBatch.from_arrays([pa.array(value), pa.array(key[i + r]), pa.array(body[i + r]), pa.array(pos), pa.array(n)], names=["span", "key", "body", "pos", "n"])

    return docs.select(*_key(), F.col("text").cast("string").alias("text")).mapInArrow(run, "span long, key long, body long, pos int, n int")


HOT = 10_000


def repeated_spans(docs: DataFrame, p: SpanParams) -> tuple[DataFrame, list[str]]:
    """(key, body, pos, n): occurrences of a span after its first one; and the folders to drop.

    Spans are written once and read twice.  A span that holds over a ``HOT``th of all rows is hot;
    by counting there are fewer than ``HOT`` of those, so they are joined by broadcast and no task
    holds more than that share of one key.
    """
    path = work_path(docs.sparkSession, "spans")
    found = materialize(spans(docs, p), "spans", path)
    where = F.struct("key", "pos", "body")
    total = found.count()
    per = found.groupBy("span").agg(F.min(where).alias("first"), F.count("*").alias("times")).where("times > 1")
    limit = max(1, total // HOT)
    per_path = work_path(docs.sparkSession, "repeated")
    per = materialize(per, "repeated", per_path)
    hot, cold = (per.where(c).select("span", "first") for c in (F.col("times") > limit, F.col("times") <= limit))
    later = where > F.col("first")
    of_hot = found.join(F.broadcast(hot), "span").where(later).select("key", "body", "pos", "n")
    rest = found.join(F.broadcast(hot.select("span")), "span", "left_anti")
    return of_hot.union(rest.join(cold, "span").where(later).select("key", "body", "pos", "n")), [path, per_path]


def remove_repeated_spans(docs: DataFrame, p: SpanParams = SpanParams()) -> DataFrame:
    """``docs`` with its columns, ``text`` cleaned, plus _sentences and _removed (counts).

    A null text stays null and an emptied one becomes "".  A null doc_id orders after every
    number.  Rows that share doc_id and text are one document: both keep its first occurrences.
    Texts of any length are read whole; an empty table gives an empty result.
    Columns of the caller that clash with working names are set aside and come back unchanged.
    """
    columns = docs.columns
    packed = docs.select(*_key(), F.col("text").cast("string").alias("text"), F.struct(*[F.col(f"`{c}`") for c in columns if c != "text"]).alias("rest"))
    spark = docs.sparkSession
    found, folders = repeated_spans(docs, p)
    hits = materialize(found.groupBy("key", "body").agg(F.collect_set((F.col("pos").cast("long") * (1 << 31) + F.col("n"))).alias("hits")), "span-hits")
    for folder in folders:
        drop_path(spark, folder)
    joined = packed.join(hits, ["key", "body"], "left").select("text", "hits", "rest")
    rest_type = packed.schema["rest"].dataType

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in T.pieces(whole, "text"):
                data, offsets = T.utf8(batch.column(0))
                marks = batch.column(1).to_pylist()
                out = batch.column(0).to_pylist()
                count, gone = np.zeros(len(out), np.int32), np.zeros(len(out), np.int32)
                for i, j in T.slices(offsets):
                    lo, hi = int(offsets[i]), int(offsets[j])
                    own = data[lo:hi]
                    _, rows, starts, _, first = _words(own, offsets[i : j + 1] - lo)
                    base = np.searchsorted(first, rows)
                    count[i:j] = np.diff(base)
                    for r in range(i, j):
                        if not marks[r]:
                            continue
                        n = int(count[r])
                        drop = np.zeros(n + 1, dtype=np.int32)
                        for m in marks[r]:
                            drop[m >> 31] += 1
                            drop[(m >> 31) + (m & 0x7FFFFFFF)] -= 1
                        keep = np.cumsum(drop)[:n] == 0
                        gone[r] = n - int(keep.sum())
                        edge = np.append(starts[first[base[r - i] : base[r - i + 1]]], int(offsets[r + 1]) - lo)
                        head = own[int(offsets[r]) - lo : edge[0]].tobytes()
                        out[r] = (head + b"".join(own[edge[s] : edge[s + 1]].tobytes() for s in np.flatnonzero(keep))).decode()
                yield pa.RecordBatch.from_arrays([pa.array(out, pa.string()), batch.column(2), pa.array(count), pa.array(gone)], names=["text", "rest", "sentences", "removed"])

    from pyspark.sql import types as ty

    schema = ty.StructType([ty.StructField("text", ty.StringType()), ty.StructField("rest", rest_type), ty.StructField("sentences", ty.IntegerType()), ty.StructField("removed", ty.IntegerType())])
    done = joined.mapInArrow(run, schema)
    back = [F.col("text") if c == "text" else F.col("rest").getField(c).alias(c) for c in columns]
    return done.select(*back, F.col("sentences").alias("_sentences"), F.col("removed").alias("_removed"))
