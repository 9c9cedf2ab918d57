"""One-permutation MinHash fingerprints with optimal densification and packed low-order bits.

All shingle hashes of a text are binned once; each bin keeps its least hash; an empty bin
takes the value of the first non-empty bin in its own pseudo-random probe sequence, which is the
same for every text.  Only ``bits`` low-order bits of each bin are stored, and the likeness of
two fingerprints subtracts the agreement that chance gives to so few bits.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockgraph.llm import text as T


@dataclass(frozen=True)
class FingerprintParams:
    """words per shingle, bins (a power of two), low-order bits stored per bin (1, 2, 4 or 8)."""

    shingle: int = 5
    bins: int = 512
    bits: int = 4


_PROBES = 64


class Fingerprinter:
    def __init__(self, p: FingerprintParams = FingerprintParams()) -> None:
        self.p = p
        self.shift = np.uint64(64 - int(np.log2(p.bins)))
        self.bin_seed = T.stream(211, p.bins)

    def bins(self, s: np.ndarray) -> np.ndarray:
        """The least hash of every bin, after densification, for a non-empty set."""
        k = self.p.bins
        h = np.sort(T.mix(s ^ np.uint64(0xC2B2AE3D27D4EB4F)))
        where = (h >> self.shift).astype(np.int64)
        first = np.flatnonzero(np.concatenate([[True], where[1:] != where[:-1]]))
        out = np.zeros(k, dtype=np.uint64)
        full = np.zeros(k, dtype=bool)
        out[where[first]] = h[first]
        full[where[first]] = True
        if len(first) == 1:
            out[:] = h[0]
            return out
        empty = np.flatnonzero(~full)
        attempt = 0
        filled = out.copy()
        while len(empty):
            tries = np.arange(attempt, attempt + _PROBES, dtype=np.uint64)
            probe = (T.mix(self.bin_seed[empty][:, None] + tries * np.uint64(0x9E3779B97F4A7C15)) >> self.shift).astype(np.int64)
            hit = full[probe]
            got = hit.any(axis=1)
            at = hit.argmax(axis=1)
            filled[empty[got]] = out[probe[got, at[got]]]
            empty = empty[~got]
            attempt += _PROBES
        return filled

    def codes(self, s: np.ndarray) -> np.ndarray | None:
        if not len(s):
            return None
        return (T.mix(self.bins(s)) & np.uint64((1 << self.p.bits) - 1)).astype(np.uint8)

    def pack(self, codes: np.ndarray | None) -> str:
        """Hexadecimal text of the packed codes; the empty set has the empty fingerprint."""
        if codes is None:
            return ""
        each = np.unpackbits(codes[:, None], axis=1)[:, 8 - self.p.bits :]
        return np.packbits(each.ravel()).tobytes().hex()

    def likeness(self, a: np.ndarray | None, b: np.ndarray | None) -> float:
        """Similarity estimate in 0..1; two empty sets are alike, one empty set is like nothing else."""
        if a is None or b is None:
            return float(a is None and b is None)
        chance = 2.0**-self.p.bits
        return float(min(1.0, max(0.0, ((a == b).mean() - chance) / (1 - chance))))

    def unpack(self, fingerprint: str) -> np.ndarray | None:
        if not fingerprint:
            return None
        bits = np.unpackbits(np.frombuffer(bytes.fromhex(fingerprint), dtype=np.uint8)).reshape(self.p.bins, self.p.bits)
        return bits @ (1 << np.arange(self.p.bits - 1, -1, -1)).astype(np.uint8)


def fingerprints(docs: DataFrame, p: FingerprintParams = FingerprintParams()) -> DataFrame:
    """doc_id and fingerprint of every row's whole text.

    A null text is an empty one; a null doc_id stays null; repeated rows are repeated; an empty table
    gives no row.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        f = Fingerprinter(p)
        for batch in batches:
            out = [f.pack(f.codes(s)) for s in T.shingle_sets(batch.column(1), p.shingle)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.string())], names=["doc_id", "fingerprint"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, "doc_id long, fingerprint string")


_LOWEST = -(1 << 63)


def with_successor(docs: DataFrame) -> DataFrame:
    """Rows laid out so that each is followed by its successor in descending doc_id.

    Key ranges come from quantiles of doc_id; the first row of every range is also sent to the
    range before it (the first range's to the last), marked ``ghost``.  Within a task, rows are
    sorted by (range, ghost, key descending, text), so a row's successor is the next row.  No
    range is gathered and nothing but one row per range is sent twice.
    """
    spark = docs.sparkSession
    ranges = 4 * int(spark.conf.get("spark.sql.shuffle.partitions"))
    key = F.coalesce(F.col("doc_id").cast("long"), F.lit(_LOWEST))
    keyed = docs.select(key.alias("key"), F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    quantiles = keyed.agg(F.percentile_approx("key", [i / ranges for i in range(1, ranges)], 20 * ranges).alias("q")).first()["q"]
    splits = np.unique(np.array(quantiles or [], dtype=np.int64))

    def range_of(keys: np.ndarray) -> np.ndarray:
        return (len(splits) - np.searchsorted(splits, keys, side="left")).astype(np.int32)

    def tops(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        top: dict[int, int] = {}
        for batch in batches:
            keys = batch.column(0).to_numpy(zero_copy_only=False)
            part = range_of(keys)
            for r in np.unique(part):
                top[int(r)] = max(top.get(int(r), _LOWEST), int(keys[part == r].max()))
        yield pa.RecordBatch.from_arrays([pa.array(list(top), pa.int32()), pa.array(list(top.values()), pa.int64())], names=["part", "top"])

    # one row per range
    heads = sorted((r["part"], r["top"]) for r in keyed.select("key").mapInArrow(tops, "part int, top long").groupBy("part").agg(F.max("top").alias("top")).collect())
    before = {top: heads[i - 1][0] for i, (_, top) in enumerate(heads)}
    head_keys = np.array(sorted(before), dtype=np.int64)
    head_to = np.array([before[k] for k in sorted(before)], dtype=np.int32)

    def lay(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["part", "ghost", "key", "doc_id", "text"]
        for batch in batches:
            keys = batch.column(0).to_numpy(zero_copy_only=False)
            n = len(keys)
            if not n:
                continue
            yield pa.RecordBatch.from_arrays([pa.array(range_of(keys)), pa.array(np.zeros(n, np.int32)), batch.column(0), batch.column(1), batch.column(2)], names=names)
            spot = np.searchsorted(head_keys, keys)
            spot[spot == len(head_keys)] = 0
            twice = np.flatnonzero(head_keys[spot] == keys)
            if len(twice):
                some = batch.take(pa.array(twice))
                yield pa.RecordBatch.from_arrays([pa.array(head_to[spot[twice]]), pa.array(np.ones(len(twice), np.int32)), some.column(0), some.column(1), some.column(2)], names=names)

    laid = keyed.mapInArrow(lay, "part int, ghost int, key long, doc_id long, text string")
    return laid.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "part").sortWithinPartitions("part", "ghost", F.desc("key"), "text")


EDITED = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def edited_likeness(docs: DataFrame, p: FingerprintParams = FingerprintParams()) -> DataFrame:
    """Fingerprints of every text and of its edit by the next document, and their likeness.

    The edit replaces the last floor(n_chars / 2) code points by as many first ones (or all) of
    the next document in descending doc_id; the last one's next is the first.  A null doc_id
    orders below every number; rows that share a doc_id follow each other in text order; a
    single row is its own next.  A null text is empty.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        f = Fingerprinter(p)
        held: tuple | None = None  # (ghost, doc_id, text, codes) of the row before
        for whole in batches:
            for batch in T.pieces(whole, "text"):
                ghost, ids, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist()
                codes = [f.codes(s) for s in T.shingle_sets(batch.column(2), p.shingle)]
                rows = list(zip(ghost, ids, texts, codes, strict=True))
                if held is not None:
                    rows.insert(0, held)
                held = rows[-1]
                pairs = [(rows[i], rows[i + 1]) for i in range(len(rows) - 1) if not rows[i][0]]
                edited = []
                for (_, _, own, _), (_, _, following, _) in pairs:
                    half = len(own) // 2
                    edited.append(own[: len(own) - half] + following[:half])
                made = pa.array(edited, pa.large_string())
                out: list[list] = [[] for _ in range(7)]
                for (a, b), e, s in zip(pairs, edited, T.shingle_sets(made, p.shingle), strict=True):
                    c = f.codes(s)
                    for column, value in zip(out, (a[1], len(a[2]), hashlib.sha256(e.encode()).hexdigest(), f.pack(a[3]), f.pack(c), f.likeness(a[3], c), f.likeness(a[3], b[3])), strict=True):
                        column.append(value)
                kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]
                yield pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(out, kinds, strict=True)], names=["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"])

    return with_successor(docs).select("ghost", "doc_id", "text").mapInArrow(run, EDITED)
