"""Benchmark decontamination by latent semantic retrieval.

1. Document frequencies of hashed terms over all passages (64 words each) of all texts.
2. The index is fitted by a distributed randomised SVD of the TF-IDF passage matrix A of all
   texts: tasks add up ``Z = A' (A W)`` for a seeded Gaussian test matrix W; the driver turns Z and
   ``W' Z``, which are of fixed size, into singular values and right singular vectors.
3. Windows over every text and the benchmark items are projected, centred and whitened; windows
   whose cosine with an item reaches the item's gate are candidates.  Where the passages span fewer
   directions than the sketch asks for (few or uniform texts), a cosine tells nothing and every
   window is a candidate.
4. A candidate counts when the longest common subsequence of the item's words and the words
   around the window covers ``verbatim`` of the item, or ``paraphrase`` of it and the item's
   answer (its last words) as well.

The first ``skip`` singular directions tell languages and common words apart, not passages, and
are left out of the cosine.  Windows start at every ``block`` words; an item is searched in windows just wide enough to hold
it at any offset, so a window's vector is mostly the item's own where it is present.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockgraph.llm import text as T
from blockgraph.llm.gather import CHUNKS, add_up


@dataclass(frozen=True)
class DecontamParams:
    """Feature space, rank, window grid (words) and decision shares.

    cosine: least cosine of a window with an item; for an item of fewer than ``full`` words it falls
    in proportion, since such an item fills less of its window.  block_items: item parts searched in
    one pass over the texts, which bounds what a task holds.
    """

    terms: int = 1 << 14
    rank: int = 64
    skip: int = 8
    oversample: int = 8
    passage: int = 64
    block: int = 8
    cosine: float = 0.35
    full: int = 20
    verbatim: float = 0.75
    paraphrase: float = 0.6
    answer_share: float = 0.75
    part: int = 60
    block_items: int = 1024
    idf_power: float = 2.0
    seed: int = 5

    @property
    def width(self) -> int:
        return self.rank + self.oversample


def _terms(data: np.ndarray, offsets: np.ndarray, p: DecontamParams) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Word hashes, term buckets and row offsets of a slice; punctuation is not part of a word."""
    h, rows, _, _ = T.words(data, offsets, punctuation=True)
    return h, (h % np.uint64(p.terms)).astype(np.uint16 if p.terms <= 1 << 16 else np.int64), rows


def _cut(rows: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Starts of runs of ``size`` words within rows (the last may be shorter) and the row of each."""
    counts = np.diff(rows)
    per = -(-counts // size)
    row = np.repeat(np.arange(len(counts)), per)
    within = np.arange(len(row)) - np.repeat(np.cumsum(per) - per, per)
    return rows[row] + within * size, row


def document_frequencies(docs: DataFrame, p: DecontamParams) -> tuple[np.ndarray, int]:
    """Passages that hold each term, and the number of passages, over all texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        df = np.zeros(p.terms + CHUNKS, dtype=np.int64)
        for batch in batches:
            data, offsets = T.utf8(batch.column(0))
            for i, j in T.slices(offsets):
                lo, hi = int(offsets[i]), int(offsets[j])
                _, t, rows = _terms(data[lo:hi], offsets[i : j + 1] - lo, p)
                starts, _ = _cut(rows, p.passage)
                if not len(starts):
                    continue
                own = np.sort(_grid(t, starts, p.passage, p.terms), axis=1)
                first = np.concatenate([np.ones((len(own), 1), bool), own[:, 1:] != own[:, :-1]], axis=1)
                df[: p.terms] += np.bincount(own[first], minlength=p.terms + 1)[: p.terms]
                df[p.terms] += len(starts)
        yield pa.RecordBatch.from_arrays([pa.array(range(CHUNKS), pa.int32()), pa.array([c.tobytes() for c in np.split(df, CHUNKS)], pa.binary())], names=["chunk", "data"])

    total = add_up(docs.select(F.col("text").cast("string")).mapInArrow(run, "chunk int, data binary"), CHUNKS, (p.terms + CHUNKS,), np.int64)
    return total[: p.terms], int(total[p.terms])


def _grid(t: np.ndarray, starts: np.ndarray, size: int, blank: int) -> np.ndarray:
    """Term buckets of each run as a row of ``size``, short runs filled up with ``blank``."""
    at = starts[:, None] + np.arange(size)
    ends = np.append(starts[1:], len(t))
    padded = np.append(t.astype(np.int32), np.int32(blank))
    return np.where(at < ends[:, None], padded[np.minimum(at, len(t))], np.int32(blank))


def _sums(vectors: np.ndarray, grid: np.ndarray) -> np.ndarray:
    """Sum of the vectors of each row's terms; the last vector belongs to ``blank`` and is 0."""
    out = np.zeros((len(grid), vectors.shape[1]), dtype=np.float32)
    for column in grid.T:
        out += vectors[column]
    return out


def _closed(vectors: np.ndarray) -> np.ndarray:
    return np.concatenate([vectors, np.zeros((1, vectors.shape[1]), vectors.dtype)])


#: occurrences of a term that are added up term by term side by side; more are summed per term
LAYERS = 24
#: passages whose 32-bit sums leave a task together
FLUSH = 1 << 22


def _sums_by_term(t: np.ndarray, y: np.ndarray, of: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct terms and, of each, the sum of the rows ``y[of]`` of its occurrences."""
    order = np.argsort(t, kind="stable")
    in_order = t[order]
    first = np.flatnonzero(np.concatenate([[True], in_order[1:] != in_order[:-1]]))
    count = np.diff(np.append(first, len(t)))
    most = np.argsort(-count, kind="stable")
    first, count, at = first[most], count[most], of[order]
    out = y[at[first]]
    for k in range(1, min(LAYERS, int(count[0]))):
        m = int(np.searchsorted(-count, -k))  # so many terms occur more than k times
        out[:m] += y[at[first[:m] + k]]
    for i in range(int(np.searchsorted(-count, -LAYERS))):
        out[i] += y[at[first[i] + LAYERS : first[i] + count[i]]].sum(axis=0)
    return in_order[first], out


def randomised_svd(docs: DataFrame, idf: np.ndarray, p: DecontamParams) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Singular values, right singular vectors (terms x rank) and the mean passage, in one pass.

    No singular value: the passages span fewer directions than the sketch has columns.
    """
    test = np.random.default_rng(p.seed).standard_normal((p.terms, p.width)).astype(np.float32)
    weighted = _closed(test * idf[:, None].astype(np.float32))
    size = p.terms * (p.width + 1) + CHUNKS

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        z = np.zeros((p.terms, p.width + 1), dtype=np.float32)
        seen = np.zeros(CHUNKS, dtype=np.float32)

        def sums() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(range(CHUNKS), pa.int32()), pa.array([c.tobytes() for c in np.split(np.append(z.ravel(), seen), CHUNKS)], pa.binary())], names=["chunk", "data"])

        for batch in batches:
            data, offsets = T.utf8(batch.column(0))
            for i, j in T.slices(offsets):
                lo, hi = int(offsets[i]), int(offsets[j])
                _, t, rows = _terms(data[lo:hi], offsets[i : j + 1] - lo, p)
                starts, _ = _cut(rows, p.passage)
                if not len(starts):
                    continue
                y = np.ones((len(starts), p.width + 1), dtype=np.float32)
                y[:, : p.width] = _sums(weighted, _grid(t, starts, p.passage, p.terms))
                found, added = _sums_by_term(t, y, np.repeat(np.arange(len(starts)), np.diff(np.append(starts, len(t)))))
                z[found] += added
                seen[0] += len(starts)
                if seen[0] >= FLUSH:  # 32-bit counts stay exact
                    yield sums()
                    z[:], seen[:] = 0, 0
        yield sums()

    z = add_up(docs.select(F.col("text").cast("string")).mapInArrow(run, "chunk int, data binary"), CHUNKS, (size,), np.float32)
    passages = max(1.0, z[-CHUNKS])
    z = z[:-CHUNKS].reshape(p.terms, p.width + 1) * idf[:, None]
    mean = z[:, p.width] / passages
    z = z[:, : p.width]
    # Nystrom form of A'A: Z (W'Z)^-1 Z'
    core = test.T.astype(np.float64) @ z
    core = (core + core.T) / 2
    values, vectors = np.linalg.eigh(core)
    good = values > max(values.max(), 0) * 1e-6  # below that lies the error of 32-bit sums
    if not good.all():
        return np.zeros(0), np.zeros((p.terms, 0)), mean
    half = (z @ vectors[:, good]) / np.sqrt(values[good])
    u, s, _ = np.linalg.svd(half, full_matrices=False)
    return s[p.skip : p.rank], u[:, p.skip : p.rank], mean


@dataclass(frozen=True)
class Item:
    item_id: int
    words: np.ndarray
    answer: int  # how many of the last words are the answer; 0: none in this part


def item_blocks(benchmark: DataFrame, p: DecontamParams) -> Iterator[list[Item]]:
    """The query set in blocks: items as word hashes, long ones in parts of at most ``part`` words.

    Null or empty items and null ids are no queries.  The driver holds one block at a time; an item
    stays in one block.
    """
    rows = benchmark.where("item_id is not null and text is not null").select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text"))
    block: list[Item] = []
    for item_id, body in rows.orderBy("item_id", "text").toLocalIterator():
        raw = np.frombuffer(body.encode(), dtype=np.uint8)
        h, _, _, _ = T.words(raw, np.array([0, len(raw)]), punctuation=True)
        n = -(-len(h) // p.part)
        if block and len(block) + n > p.block_items and block[-1].item_id != item_id:
            yield block
            block = []
        for k, words in enumerate(np.array_split(h, n) if n else []):
            block.append(Item(item_id, words, max(2, len(words) // 5) if k == n - 1 else 0))
    if block:
        yield block


#: look-up slots for the words of a block of items, a power of two
SLOTS = 1 << 17


class Matcher:
    """Candidate windows by cosine, then longest common subsequences, for a block of items."""

    def __init__(self, items: list[Item], projection: np.ndarray, mean: np.ndarray, p: DecontamParams) -> None:
        self.p, self.items, self.projection, self.mean = p, items, projection, mean
        self.vocabulary = np.unique(np.concatenate([i.words for i in items]))
        slot, count = np.unique(self.vocabulary & np.uint64(SLOTS - 1), return_counts=True)
        self.slots = np.zeros(SLOTS, dtype=np.int32)  # place of a vocabulary word by its low bits, -1: of several
        self.slots[self.vocabulary & np.uint64(SLOTS - 1)] = np.arange(len(self.vocabulary))
        self.slots[slot[count > 1]] = -1
        self.masks = np.zeros((len(items), len(self.vocabulary) + 1), dtype=np.uint64)
        for k, i in enumerate(items):
            np.bitwise_or.at(self.masks[k], np.searchsorted(self.vocabulary, i.words), np.uint64(1) << np.arange(len(i.words), dtype=np.uint64))
        self.member = (self.masks != 0).astype(np.uint8)
        self.marks = np.stack([self.mark(i.words, np.zeros(1, np.int64))[0] for i in items])
        self.length = np.array([len(i.words) for i in items])
        self.answer = np.array([i.answer for i in items])
        self.wide = -(-self.length // p.block) + 1  # blocks in an item's window
        self.gated = projection.shape[1] > 0  # without a latent space every window is a candidate
        self.gate = (p.cosine * np.minimum(1.0, self.length / p.full)).astype(np.float32)
        t = [(i.words % np.uint64(p.terms)).astype(np.int64) for i in items]
        # a window is a candidate where its product with such a vector reaches its own length
        self.vectors = self.unit(np.stack([projection[x].sum(axis=0) for x in t]), self.length) / self.gate[:, None]

    def unit(self, sums: np.ndarray, counts: np.ndarray) -> np.ndarray:
        x = sums - self.mean * (counts / self.p.passage)[:, None]
        return (x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-12)).astype(np.float32)

    def known(self, h: np.ndarray) -> np.ndarray:
        """Places in the vocabulary, its length for other words: one look-up but where vocabulary words share a slot."""
        slot = h & np.uint64(len(self.slots) - 1)
        spot = self.slots[slot]
        clash = np.flatnonzero(spot < 0)
        spot[clash] = np.minimum(np.searchsorted(self.vocabulary, h[clash]), len(self.vocabulary) - 1)
        return np.where(self.vocabulary[spot] == h, spot, len(self.vocabulary)).astype(np.int32)

    @staticmethod
    def mark(h: np.ndarray, starts: np.ndarray) -> np.ndarray:
        """256-bit sets of the word hashes of each run."""
        lane, bit = (h >> np.uint64(62)).astype(np.int8), np.uint64(1) << ((h >> np.uint64(56)) & np.uint64(63))
        return np.stack([np.bitwise_or.reduceat(np.where(lane == k, bit, np.uint64(0)), starts) for k in range(4)], axis=1)

    def matches(self, h: np.ndarray, sums: np.ndarray, starts: np.ndarray, row: np.ndarray, rows: np.ndarray) -> Iterator[tuple[np.ndarray, ...]]:
        """(row, item index, cosine, LCS share, answer share) of every confirmed window."""
        p = self.p
        ids = self.known(h)
        ends = np.append(starts[1:], len(h))
        centred = sums - (self.mean / p.passage).astype(np.float32) * (ends - starts).astype(np.float32)[:, None]
        b = np.arange(len(starts))
        row_first, row_last = np.searchsorted(row, row, side="left"), np.searchsorted(row, row, side="right")
        heads = b[b == row_first]
        blocks = row_last[heads] - heads
        marks = self.mark(h, starts)
        window = centred.copy()
        widths = set(self.wide.tolist())
        for wide in range(1, max(widths) + 1):
            if wide > 1:
                # a row with fewer blocks is one window and stays as it is
                short = heads[blocks < wide]
                stay, m = window[short], max(0, len(b) - wide + 1)
                window[:m] += centred[len(b) - m :]
                window[short] = stay
            if wide not in widths:
                continue
            of = np.flatnonzero(self.wide == wide)
            inside = (b + wide <= row_last) | (b == row_first)
            length = np.maximum(np.sqrt(np.einsum("ij,ij->i", window, window)), np.float32(1e-12))
            near = window @ self.vectors[of].T
            wanted = near >= np.where(inside, length, np.float32(np.inf))[:, None] if self.gated else np.repeat(inside[:, None], len(of), axis=1)
            candidates = np.flatnonzero(wanted)
            lack = (1 - p.paraphrase) * self.length[of]
            for cut in range(0, len(candidates), 500_000):
                w, k = np.divmod(candidates[cut : cut + 500_000], len(of))
                # an item word that a window lacks clears one bit at most, so this drops no true match
                own, at = np.unique(w, return_inverse=True)
                around = np.zeros((len(own), 4), dtype=np.uint64)
                for step in range(-1, wide + 1):
                    around |= marks[np.clip(own + step, row_first[own], row_last[own] - 1)]
                missing = np.zeros(len(w), dtype=np.uint8)
                for lane in range(4):
                    missing += np.bitwise_count(self.marks[of[k], lane] & ~around[at, lane])
                left = missing <= lack[k]
                w, k = w[left], k[left]
                yield from self._confirm(ids, row, rows, starts, near[w, k] * self.gate[of[k]] / length[w], w, of[k], wide)

    def _confirm(self, ids, row, rows, starts, cosine, w, k, wide) -> Iterator[tuple[np.ndarray, ...]]:
        """Longest common subsequences of candidate (window w, item k) pairs."""
        p = self.p
        span = (wide + 2) * p.block
        for at in range(0, len(w), 20_000):
            ww, kk, cos = w[at : at + 20_000], k[at : at + 20_000], cosine[at : at + 20_000]
            lo = np.maximum(starts[ww] - p.block, rows[row[ww]])
            hi = np.minimum(starts[ww] + (wide + 1) * p.block, rows[row[ww] + 1])
            grid = lo[:, None] + np.arange(span)
            seen = np.where(grid < hi[:, None], ids[np.minimum(grid, len(ids) - 1)], len(self.vocabulary))
            could = self.member[kk[:, None], seen].sum(axis=1, dtype=np.int32) >= p.paraphrase * self.length[kk]
            ww, kk, seen, cos = ww[could], kk[could], seen[could], cos[could]
            if not len(ww):
                continue
            lcs = self._lcs(kk, seen, self.masks[kk[:, None], seen], self.length[kk]) / self.length[kk]
            good = lcs >= p.paraphrase
            ww, kk, seen, cos, lcs = ww[good], kk[good], seen[good], cos[good], lcs[good]
            if not len(ww):
                continue
            a = self.answer[kk]
            shifted = self.masks[kk[:, None], seen] >> (self.length[kk] - a).astype(np.uint64)[:, None]
            shifted = np.where((a > 0)[:, None], shifted, np.uint64(0))
            answer = np.where(a > 0, self._lcs(kk, seen, shifted, np.maximum(a, 1)) / np.maximum(a, 1), 0.0)
            good = (lcs >= p.verbatim) | (answer >= p.answer_share)
            if good.any():
                yield row[ww[good]], kk[good], cos[good], lcs[good], answer[good]

    @staticmethod
    def _lcs(kk: np.ndarray, seen: np.ndarray, masks: np.ndarray, length: np.ndarray) -> np.ndarray:
        """Longest common subsequence by bit-parallel dynamic programming, all pairs at once."""
        full = (np.uint64(1) << length.astype(np.uint64)) - np.uint64(1)
        v = full.copy()
        for c in range(seen.shape[1]):
            u = v & masks[:, c]
            v = ((v + u) | (v - u)) & full
        return length - np.bitwise_count(v)


FOUND = "doc_id long, item_id long, cosine double, lcs_share double, answer_share double"


def contaminated(docs: DataFrame, benchmark: DataFrame, p: DecontamParams = DecontamParams()) -> DataFrame:
    """(doc_id, item_id, cosine, lcs_share, answer_share): documents that hold a benchmark item.

    One row per document row and item, with the best window's measures (a cosine is 0 where the
    texts have no latent space).  Null or empty texts and
    items match nothing; repeated rows give repeated results; a null doc_id is reported as null;
    an empty table on either side gives an empty result.  Texts are read whole.
    """
    spark = docs.sparkSession
    blocks = item_blocks(benchmark, p)
    first = next(blocks, None)
    nothing = spark.createDataFrame([], FOUND)
    if first is None:
        return nothing
    df, passages = document_frequencies(docs, p)
    if not passages:
        return nothing
    idf = np.log((passages + 1) / (df + 1)) ** p.idf_power
    s, v, mean = randomised_svd(docs, idf, p)
    projection = (v * idf[:, None] / s).astype(np.float32)
    centre = (mean @ v) / s
    out = _search(docs, first, projection, centre, p)
    for block in blocks:
        out = out.union(_search(docs, block, projection, centre, p))
    return out


def _search(docs: DataFrame, items: list[Item], projection: np.ndarray, centre: np.ndarray, p: DecontamParams) -> DataFrame:
    """One pass over the texts for one block of items."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vectors = _closed(projection)
        matchers = [Matcher(items[k : k + 256], projection, centre, p) for k in range(0, len(items), 256)]
        for batch in batches:
            ids = batch.column(0).to_pylist()
            data, offsets = T.utf8(batch.column(1))
            best: dict[tuple[int, int], tuple[float, float, float]] = {}
            for i, j in T.slices(offsets):
                lo, hi = int(offsets[i]), int(offsets[j])
                h, t, rows = _terms(data[lo:hi], offsets[i : j + 1] - lo, p)
                starts, row = _cut(rows, p.block)
                if not len(starts):
                    continue
                sums = _sums(vectors, _grid(t, starts, p.block, p.terms))
                for m in matchers:
                    for r, k, cos, lcs, answer in m.matches(h, sums, starts, row, rows):
                        for x in zip((i + r).tolist(), k.tolist(), lcs.tolist(), answer.tolist(), cos.tolist(), strict=True):
                            key = (x[0], m.items[x[1]].item_id)
                            best[key] = max(best.get(key, (0.0, 0.0, -1.0)), x[2:])
            keys = list(best)
            yield pa.RecordBatch.from_arrays(
                [pa.array([ids[k[0]] for k in keys], pa.int64()), pa.array([k[1] for k in keys], pa.int64())] + [pa.array([best[k][c] for k in keys], pa.float64()) for c in (2, 0, 1)],
                names=["doc_id", "item_id", "cosine", "lcs_share", "answer_share"],
            )

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, FOUND)


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, p: DecontamParams = DecontamParams()) -> DataFrame:
    """``docs`` without the rows that hold a benchmark item, whether or not they have an id.

    A row is known by the hash of its id and text, so of rows that share an id only those go whose
    text holds an item.
    """
    row = F.xxhash64(F.col("doc_id").cast("string"), F.col("text").cast("string"))
    found = contaminated(docs.select(row.alias("doc_id"), "text"), benchmark, p).select(F.col("doc_id").alias("_leaked")).distinct()
    return docs.join(found, row == F.col("_leaked"), "left_anti")
