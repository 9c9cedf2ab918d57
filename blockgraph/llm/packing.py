"""Lexical retrieval packing: BM25 neighbours fill each seed document's window.

Documents are dealt to shards by content: a document's key is a sequence of weighted MinHash
samples of its terms, each a term drawn with weight idf^2, so documents that share rare terms meet.
All documents are put in key order and every ``shard_rows`` consecutive ones form a shard; a shard
is one inverted index with corpus-wide document frequencies.  A seed is searched with all its terms,
its unused neighbours fill its window best first, and the one that overflows is cut and becomes the
next seed.  Work and memory per document do not depend on the size of the table, and a large group
of equal documents is split like any other run.

The price of dealing is that a seed meets the neighbours of its shard only; see the README for the
share of the best score that is kept against a search over all documents.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockgraph.llm import text as T
from blockgraph.llm.bpe import encode_column
from blockgraph.llm.gather import CHUNKS, add_up
from blockgraph.storage import materialize


#: text bytes whose words are found at once: their arrays stay in a core's cache
SLICE = 1 << 18


@dataclass(frozen=True)
class PackParams:
    """vocabulary: tokenizer file; end: id closing every document; shard_rows: documents an index holds.

    keys: MinHash samples of a key; task_bytes: text bytes a task is meant to hold.
    """

    vocabulary: str
    window: int = 2048
    end: int = 1
    buckets: int = 1 << 16
    shard_rows: int = 2048
    keys: int = 3
    task_bytes: int = 32 << 20
    k1: float = 1.2
    b: float = 0.75


def _buckets(data: np.ndarray, offsets: np.ndarray, p: PackParams) -> tuple[np.ndarray, np.ndarray]:
    h, rows, _, _ = T.words(data, offsets, punctuation=True)
    return (h % np.uint64(p.buckets)).astype(np.uint16 if p.buckets <= 1 << 16 else np.int64), rows


def _bags(t: np.ndarray, rows: np.ndarray, p: PackParams) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct terms of every row, their counts, and row offsets into both."""
    row = np.repeat(np.arange(len(rows) - 1), np.diff(rows))
    pair, counts = np.unique(row * p.buckets + t, return_counts=True)
    return pair % p.buckets, counts, np.searchsorted(pair, np.arange(len(rows)) * p.buckets)


def _idf(df: np.ndarray, n: int) -> np.ndarray:
    return np.log1p((n - df + 0.5) / (df + 0.5)).astype(np.float32)


def statistics(docs: DataFrame, p: PackParams) -> tuple[np.ndarray, int, np.ndarray]:
    """Document frequencies, number of documents, and (documents, words, bytes) of all texts."""
    return _totals(docs.select(F.coalesce(F.col("text").cast("string"), F.lit(""))).mapInArrow(_counter(p), "chunk int, data binary"), p)


def dealing_weights(df: np.ndarray, n: int, p: PackParams) -> np.ndarray:
    """Per key sample and term, -log(u) / idf^2 with the frequencies of all documents; least wins."""
    u = (T.stream(211, p.keys * p.buckets) >> np.uint64(11)).astype(np.float64).reshape(p.keys, p.buckets) / 2**53
    return (-np.log(u + 1e-18) / np.maximum(_idf(df, n), 1e-6) ** 2).astype(np.float32)


def _counter(p: PackParams):
    """Task that sums document frequencies, documents and words of its texts (column 0)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        df = np.zeros(p.buckets + CHUNKS, dtype=np.int64)
        for batch in batches:
            data, offsets = T.utf8(batch.column(0))
            for i, j in T.slices(offsets, SLICE):
                lo, hi = int(offsets[i]), int(offsets[j])
                t, rows = _buckets(data[lo:hi], offsets[i : j + 1] - lo, p)
                _add(df, _bags(t, rows, p)[0], j - i, len(t), hi - lo, p)
        chunk, data = _chunks(df)
        yield pa.RecordBatch.from_arrays([pa.array(chunk, pa.int32()), pa.array(data, pa.binary())], names=["chunk", "data"])

    return run


def _add(df: np.ndarray, terms: np.ndarray, documents: int, words: int, size: int, p: PackParams) -> None:
    df[: p.buckets] += np.bincount(terms, minlength=p.buckets)
    df[p.buckets : p.buckets + 3] += (documents, words, size)


def _chunks(df: np.ndarray) -> tuple[list[int], list[bytes]]:
    return list(range(CHUNKS)), [c.tobytes() for c in np.split(df, CHUNKS)]


def _totals(parts: DataFrame, p: PackParams) -> tuple[np.ndarray, int, np.ndarray]:
    """Document frequency of every term bucket, number of documents, and (documents, words, bytes)."""
    total = add_up(parts, CHUNKS, (p.buckets + CHUNKS,), np.int64)
    return total[: p.buckets], int(total[p.buckets]), total[p.buckets : p.buckets + 3]


KEYED = "doc_id long, text string, keys array<int>"


def keyed(docs: DataFrame, dealing: np.ndarray, p: PackParams) -> DataFrame:
    """Every document with its dealing key."""
    weights = docs.sparkSession.sparkContext.broadcast(dealing)  # keys x buckets numbers

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w = weights.value
        names = [c.split()[0] for c in KEYED.split(", ")]
        for whole in batches:
            for batch in T.pieces(whole, "text"):
                data, offsets = T.utf8(batch.column(1))
                out = np.full((batch.num_rows, p.keys), -1, dtype=np.int32)
                for i, j in T.slices(offsets, SLICE):
                    lo, hi = int(offsets[i]), int(offsets[j])
                    t, rows = _buckets(data[lo:hi], offsets[i : j + 1] - lo, p)
                    terms, _, at = _bags(t, rows, p)
                    full = np.flatnonzero(np.diff(at))
                    if not len(full):
                        continue
                    for k in range(p.keys):
                        x = w[k][terms]
                        least = np.minimum.reduceat(x, at[:-1][full])
                        hit = np.flatnonzero(x == np.repeat(least, np.diff(at)[full]))
                        out[i + np.searchsorted(at, hit, side="right") - 1, k] = terms[hit]
                n = batch.num_rows
                at = pa.array(np.arange(n + 1, dtype=np.int32) * p.keys)
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.ListArray.from_arrays(at, pa.array(out.ravel()))], names=names)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).mapInArrow(run, KEYED)


class ShardIndex:
    """BM25 over the documents of one shard."""

    def __init__(self, bags: list[tuple[np.ndarray, np.ndarray]], idf: np.ndarray, mean_length: float, p: PackParams) -> None:
        self.n = len(bags)
        sizes = np.array([len(t) for t, _ in bags], dtype=np.int64)
        terms = np.concatenate([t for t, _ in bags]) if bags else np.zeros(0, np.int32)
        tf = np.concatenate([c for _, c in bags]).astype(np.float32) if bags else np.zeros(0, np.float32)
        doc = np.repeat(np.arange(self.n, dtype=np.int32), sizes)
        length = np.array([c.sum() for _, c in bags], dtype=np.float32)
        weight = idf[terms] * tf * (p.k1 + 1) / (tf + p.k1 * (1 - p.b + p.b * length[doc] / mean_length))
        order = np.argsort(terms, kind="stable")
        # in the types that bincount takes as they are
        self.doc, self.weight = doc[order].astype(np.intp), weight[order].astype(np.float64)
        self.alive = np.arange(self.n)  # documents that the postings and the matrix still hold
        counts = np.bincount(terms, minlength=p.buckets)
        self.count, self.bounds = counts, np.concatenate([[0], np.cumsum(counts)])
        # terms that an eighth of the shard holds are rows of a matrix: there are few of them, and adding rows is cheaper
        common = np.flatnonzero(counts * 8 > self.n)
        self.row = np.full(p.buckets, -1)
        self.row[common] = np.arange(len(common))
        self.dense = np.zeros((len(common), self.n), dtype=np.float32)
        held = self.row[terms[order]]
        self.dense[held[held >= 0], self.doc[held >= 0]] = self.weight[held >= 0]
        offsets = np.concatenate([[0], np.cumsum(sizes)])
        shared = self.bounds[terms + 1] - self.bounds[terms] > 1
        self.queries = [terms[a:b][shared[a:b]] for a, b in zip(offsets[:-1], offsets[1:], strict=True)]

    def shrink(self, unused: np.ndarray) -> None:
        """Leave only unused documents in the index once they are under three quarters of those it holds.

        Weights stay, and so does what any unused document scores.
        """
        kept = unused[self.alive]
        left = int(kept.sum())
        if 4 * left > 3 * len(self.alive):
            return
        held = kept[self.doc]
        before = np.concatenate([[0], np.cumsum(held)])[self.bounds]
        place = np.cumsum(kept) - 1
        self.doc, self.weight = place[self.doc[held]], self.weight[held]
        self.bounds, self.count = before, np.diff(before)
        self.dense, self.alive = np.compress(kept, self.dense, axis=1), self.alive[kept]

    def scores(self, d: int) -> np.ndarray:
        """BM25 of every document that is held for all terms of d that another document has."""
        own = self.queries[d]
        at = self.row[own]
        score = self.dense[at[at >= 0]].sum(axis=0)
        rare = own[at < 0]
        if len(rare):
            count = self.count[rare]
            total = np.cumsum(count)
            spot = np.repeat(self.bounds[rare] - total + count, count)
            spot += np.arange(len(spot))
            score += np.bincount(self.doc[spot], weights=self.weight[spot], minlength=len(self.alive))
        return score

    def best_first(self, d: int, unused: np.ndarray, first: int = 32) -> Iterator[int]:
        """Unused documents that share a term with d, best first by all its terms (ties by position).

        The best few are found without sorting the rest, which is sorted only if it is asked for.
        """
        score = self.scores(d)
        score[~unused[self.alive]] = 0
        found = np.flatnonzero(score)
        value, found = score[found], self.alive[found]
        if len(found) > 4 * first:
            least = np.partition(value, len(value) - first)[len(value) - first]
            head = value >= least
            yield from found[head][np.argsort(-value[head], kind="stable")].tolist()
            found, value = found[~head], value[~head]
        yield from found[np.argsort(-value, kind="stable")].tolist()

    def neighbours(self, d: int, unused: np.ndarray) -> np.ndarray:
        return np.array(list(self.best_first(d, unused)), dtype=np.int64)


PIECES = "doc_id long, start long, length long, tokens binary, doc_tokens long, sequence_id long, offset long"


class _Shard:
    """Documents of a task in key order, a shard at a time, and their windows."""

    def __init__(self, number: int, p: PackParams, idf: np.ndarray, mean_length: float) -> None:
        self.p, self.idf, self.mean_length = p, idf, mean_length
        self.next_id = number << 40
        self.out: list[tuple] = []
        self.clear()

    def clear(self) -> None:
        self.ids: list = []
        self.tails: list[np.ndarray] = []
        self.starts: list[int] = []
        self.totals: list[int] = []
        self.bags: list[tuple[np.ndarray, np.ndarray]] = []

    def add(self, doc_id: int | None, ids: np.ndarray, bag: tuple[np.ndarray, np.ndarray]) -> None:
        w, total = self.p.window, len(ids) + 1
        ids = np.append(ids, np.uint32(self.p.end)).astype("<u4")
        whole = total - total % w
        for at in range(0, whole, w):
            self.out.append((doc_id, at, w, ids[at : at + w].tobytes(), total, self.next_id, 0))
            self.next_id += 1
        if whole < total:
            self.ids.append(doc_id), self.tails.append(ids[whole:]), self.starts.append(whole), self.totals.append(total), self.bags.append(bag)
        if len(self.ids) >= self.p.shard_rows:
            self.close()

    def close(self) -> None:
        """Pack what has arrived."""
        n, w = len(self.ids), self.p.window
        if not n:
            return
        index = ShardIndex(self.bags, self.idf, self.mean_length, self.p)
        unused = np.ones(n, dtype=bool)
        used_of = np.zeros(n, dtype=np.int64)  # ids of the tail already laid
        fill = 0

        def lay(d: int) -> bool:
            """Lay as much of d as fits; true if the window is full."""
            nonlocal fill
            take = min(len(self.tails[d]) - int(used_of[d]), w - fill)
            a = int(used_of[d])
            self.out.append((self.ids[d], self.starts[d] + a, take, self.tails[d][a : a + take].tobytes(), self.totals[d], self.next_id, fill))
            used_of[d] += take
            fill += take
            if used_of[d] == len(self.tails[d]):
                unused[d] = False
            if fill == w:
                self.next_id += 1
                fill = 0
                return True
            return False

        seed, cursor = 0, 0
        while True:
            lay(seed)
            cut = seed if unused[seed] else None
            if fill:
                index.shrink(unused)
                for d in index.best_first(seed, unused):
                    if lay(d):
                        cut = d if unused[d] else None
                        break
            if cut is not None:
                seed = cut
                continue
            while cursor < n and not unused[cursor]:
                cursor += 1
            if cursor == n:
                break
            seed = cursor  # an open window goes on with it when no neighbour is left
        if fill:
            self.next_id += 1
        self.clear()

    def drain(self) -> pa.RecordBatch:
        columns = list(zip(*self.out, strict=True)) if self.out else [[]] * 7
        kinds = [pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.int64(), pa.int64(), pa.int64()]
        self.out = []
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=["doc_id", "start", "length", "tokens", "doc_tokens", "sequence_id", "offset"])


def shard_order(docs: DataFrame, p: PackParams) -> tuple[DataFrame, np.ndarray, float]:
    """(doc_id, text) in key order over range partitions of bounded bytes; idf; mean length in words."""
    spark = docs.sparkSession
    df, n, (_, words, size) = statistics(docs, p)
    dealt = materialize(keyed(docs, dealing_weights(df, n, p), p), "dealt")
    parts = max(1, min(int(size) // p.task_bytes + 1, n))
    parts = max(parts, min(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-n // p.shard_rows)))
    keys = [F.col("keys")[k] for k in range(p.keys)]
    order = [*keys, F.col("doc_id"), F.xxhash64("text")]
    rows = dealt.repartitionByRange(parts, *order).sortWithinPartitions(*order).select("doc_id", "text")
    return rows, _idf(df, n), max(1.0, words / max(1, n))


def pack(docs: DataFrame, p: PackParams) -> DataFrame:
    """Pieces of all documents in sequences of at most ``window`` ids.

    Returns doc_id, start, length, tokens (little-endian unsigned 32-bit), doc_tokens,
    sequence_id, offset.  A null or empty text is the end id alone; a null doc_id is packed and
    stays null; repeated rows are packed each; a text of any length is packed whole, its full
    windows first; an empty table gives no piece.
    """
    rows, idf, mean_length = shard_order(docs, p)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        state = _Shard(TaskContext.get().partitionId(), p, idf, mean_length)
        for whole in batches:
            for batch in T.pieces(whole, "text", 2 * T.SLICE):
                ids = batch.column(0).to_pylist()
                tokens = encode_column(batch.column(1), p.vocabulary)
                data, offsets = T.utf8(batch.column(1))
                for i, j in T.slices(offsets, SLICE):
                    lo, hi = int(offsets[i]), int(offsets[j])
                    t, at = _buckets(data[lo:hi], offsets[i : j + 1] - lo, p)
                    terms, counts, at = _bags(t, at, p)
                    terms, counts = terms.astype(np.int32), counts.astype(np.int32)
                    for r in range(j - i):
                        bag = slice(at[r], at[r + 1])
                        state.add(ids[i + r], tokens[i + r], (terms[bag], counts[bag]))
                if len(state.out) > 2000:
                    yield state.drain()
        state.close()
        yield state.drain()

    return rows.mapInArrow(run, PIECES)
