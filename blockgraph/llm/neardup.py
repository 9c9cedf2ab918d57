"""Near-duplicate documents: MinHash bands propose, odd sketches screen, full sets decide.

1. One pass over the texts makes, per document, the size and a 128-bit digest of its shingle
   set, ``bands`` band keys of ``rows`` MinHash values each, and an odd sketch: the MinHash
   samples folded into a parity bitmap.
2. Documents with equal sets are one class, represented by the smallest id; only
   representatives go on.
3. Representatives that share a band key are tied to the smallest id of that bucket, which is
   linear in the bucket, and the ties are closed into clusters.  Every pair that shares a
   bucket lies in one cluster.
4. A cluster that fits one tile is verified there.  A larger one is verified bucket by bucket:
   first every member against its buckets' smallest ids, which joins a large group of near copies
   in linear work; then, in the buckets that still hold several components, the remaining pairs.
5. Inside a tile the XOR population count of two odd sketches estimates their similarity, pairs
   that could reach the limit are compared on their full sets, and pairs already joined are
   skipped.  Links are closed into components.

A true pair at similarity 0.8 misses every bucket with probability (1 - 0.8^5)^40 = 1.3e-7;
the screen drops it only if its estimate is 4.5 standard deviations too low.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from blockgraph.llm import text as T
from blockgraph.operators.star import star_components
from blockgraph.storage import materialize


@dataclass(frozen=True)
class NearDupParams:
    """words per shingle; similarity as a fraction num/den; MinHash layout; sketch bits; tile size."""

    shingle: int = 5
    num: int = 80
    den: int = 100
    bands: int = 40
    rows: int = 5
    sketch_bits: int = 1024
    tile: int = 3000
    tile_shingles: int = 4_000_000

    @property
    def samples(self) -> int:
        return self.bands * self.rows


class Hasher:
    """MinHash samples, band keys and odd sketch of one shingle set."""

    def __init__(self, p: NearDupParams) -> None:
        self.p = p
        self.flip = T.stream(101, p.samples)
        self.times = T.stream(103, p.samples) | np.uint64(1)
        self.place = T.stream(107, p.samples)
        self.band = T.stream(109, p.bands)
        self.in_band = T.stream(113, p.rows) | np.uint64(1)

    def samples(self, s: np.ndarray) -> np.ndarray:
        low = np.full(self.p.samples, np.iinfo(np.uint64).max, dtype=np.uint64)
        for i in range(0, len(s), 256):
            block = (s[i : i + 256, None] ^ self.flip) * self.times
            np.minimum(low, block.min(axis=0), out=low)
        return low

    def band_keys(self, low: np.ndarray) -> np.ndarray:
        grid = T.mix(low).reshape(self.p.bands, self.p.rows)
        return T.mix((grid * self.in_band).sum(axis=1, dtype=np.uint64) ^ self.band)

    def odd_sketch(self, low: np.ndarray) -> np.ndarray:
        at = (T.mix(low ^ self.place) % np.uint64(self.p.sketch_bits)).astype(np.int64)
        return np.packbits((np.bincount(at, minlength=self.p.sketch_bits) & 1).astype(np.uint8))


def set_digest(s: np.ndarray) -> tuple[int, int]:
    a = T.mix(s + np.uint64(0xA5A5A5A5A5A5A5A5)).sum(dtype=np.uint64)
    b = T.mix(s ^ np.uint64(0x5851F42D4C957F2D)).sum(dtype=np.uint64)
    return int(a.view(np.int64)), int(b.view(np.int64))


def similarity_from_odd_sketches(differing_bits: np.ndarray, bits: int, samples: int) -> np.ndarray:
    """Estimated Jaccard similarity from XOR population counts of odd sketches."""
    z = np.clip(1.0 - 2.0 * differing_bits / bits, 1e-9, 1.0)
    return 1.0 + bits / (4.0 * samples) * np.log(z)


SIGNATURE = "doc_id long, n_shingles long, set_a long, set_b long, bands array<long>, sketch binary"


def signatures(docs: DataFrame, p: NearDupParams) -> DataFrame:
    """One row per document row: set size, set digest, band keys and odd sketch (null when empty)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        h = Hasher(p)
        for batch in batches:
            n, a, b, bands, sketch = [], [], [], [], []
            for s in T.shingle_sets(batch.column(1), p.shingle):
                n.append(len(s))
                if not len(s):
                    a.append(None), b.append(None), bands.append(None), sketch.append(None)
                    continue
                low = h.samples(s)
                da, db = set_digest(s)
                a.append(da), b.append(db)
                bands.append(h.band_keys(low).view(np.int64))
                sketch.append(h.odd_sketch(low).tobytes())
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(n, pa.int64()), pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(bands, pa.list_(pa.int64())), pa.array(sketch, pa.binary())],
                names=["doc_id", "n_shingles", "set_a", "set_b", "bands", "sketch"],
            )

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, SIGNATURE)


def _links_in_tile(ids: np.ndarray, side: np.ndarray, known: np.ndarray, sets: list[np.ndarray], sketches: np.ndarray, p: NearDupParams, floor: float) -> list[tuple[int, int]]:
    """A spanning forest of the links within one tile that join components not yet joined.

    side: 0 or 1 when the tile pairs two blocks (only cross pairs count), else all 0; known: the
    component of each document so far.
    """
    n = len(ids)
    order = np.argsort(ids, kind="stable")
    ids, side, known, sketches = ids[order], side[order], known[order], sketches[order]
    sets = [sets[i] for i in order]
    sizes = np.array([len(s) for s in sets], dtype=np.int64)
    _, first, group = np.unique(known, return_index=True, return_inverse=True)
    parent = first[group]

    def root(x: int) -> int:
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    words = sketches.view(np.uint64)
    most = p.sketch_bits * 0.5 * (1.0 - np.exp((floor - 1.0) * 4.0 * p.samples / p.sketch_bits))
    crossing = len(np.unique(side)) > 1
    links: list[tuple[int, int]] = []
    for x in range(1, n):
        near = np.bitwise_count(words[:x] ^ words[x]).sum(axis=1, dtype=np.int64)
        low, high = np.minimum(sizes[:x], sizes[x]), np.maximum(sizes[:x], sizes[x])
        could = (near <= most) & (p.den * low >= p.num * high)
        if crossing:
            could &= side[:x] != side[x]
        todo = np.flatnonzero(could)
        todo = todo[np.argsort(near[todo], kind="stable")]
        if len(first) < n and len(todo):
            todo = todo[np.array([root(int(y)) for y in todo]) != root(x)]
        step = 1
        while len(todo):
            some, todo = todo[:step], todo[step:]
            step = min(256, step * 4)
            flat = np.concatenate([sets[y] for y in some])
            spot = np.searchsorted(sets[x], flat)
            spot[spot == sizes[x]] = 0
            both = np.add.reduceat((sets[x][spot] == flat).astype(np.int64), np.concatenate([[0], np.cumsum(sizes[some])[:-1]]))
            linked = p.den * both >= p.num * (sizes[some] + sizes[x] - both)
            for y in some[linked]:
                a, b = root(int(y)), root(x)
                if a != b:
                    parent[max(a, b)] = min(a, b)
                    links.append((int(ids[x]), int(ids[y])))
            if linked.any() and len(todo):
                label = np.array([root(int(y)) for y in todo])
                todo = todo[label != root(x)]
    return links


def near_duplicates(docs: DataFrame, p: NearDupParams = NearDupParams()) -> DataFrame:
    """Link documents whose word-shingle sets reach the similarity; close links into components.

    docs: doc_id, text (other columns are ignored, whatever their names).  Returns one row per
    input row: doc_id, n_shingles, component_id (smallest id reachable), kept.

    Defined cases: a null or empty text, or one without words, has an empty set and links with
    nothing; a text with fewer words than a shingle is one shingle; a null doc_id links with
    nothing and gets a null component; repeated rows share one component; an empty table gives
    an empty result.
    """
    sig = materialize(signatures(docs, p), "neardup-signatures")
    usable = sig.where("n_shingles > 0 and doc_id is not null")
    classes = usable.groupBy("set_a", "set_b").agg(F.min("doc_id").alias("rep"))
    reps = usable.join(classes.select(F.col("rep").alias("doc_id"), "set_a", "set_b"), ["doc_id", "set_a", "set_b"], "left_semi").select("doc_id", "bands")
    spread = reps.select(F.col("doc_id").alias("rep"), F.explode("bands").alias("band")).distinct()
    pivots = spread.groupBy("band").agg(F.min("rep").alias("pivot"), F.count("*").alias("n")).where("n > 1").drop("n")
    ties = spread.join(pivots, "band").where("rep <> pivot").select(F.col("rep").alias("src"), F.col("pivot").alias("dst"))
    clusters = materialize(star_components(ties).select(F.col("vid").alias("doc_id"), F.col("component").alias("cluster")), "neardup-clusters")
    links = verified_links(docs, spread, clusters, usable, p)
    solved = star_components(links)
    label = classes.join(solved.withColumnRenamed("vid", "rep"), "rep", "left").select("set_a", "set_b", F.coalesce("component", "rep").alias("component"))
    out = sig.select("doc_id", "n_shingles", F.when(F.col("doc_id").isNotNull(), F.col("set_a")).alias("set_a"), "set_b").join(label, ["set_a", "set_b"], "left")
    component = F.when(F.col("n_shingles") > 0, F.col("component")).otherwise(F.col("doc_id"))
    return out.select("doc_id", "n_shingles", component.alias("component_id"), (component == F.col("doc_id")).alias("kept"))


def _features(docs: DataFrame, p: NearDupParams) -> DataFrame:
    """(doc_id, sketch, shingles) of docs(doc_id, text)."""

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        h = Hasher(p)
        for batch in batches:
            for part in T.pieces(batch, "text"):
                sketch, raw = [], []
                for s in T.shingle_sets(part.column(1), p.shingle):
                    sketch.append(h.odd_sketch(h.samples(s)).tobytes())
                    raw.append(s.tobytes())
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(sketch, pa.binary()), pa.array(raw, pa.binary()), *part.columns[2:]], names=["doc_id", "sketch", "shingles", *part.schema.names[2:]])

    extra = "".join(f", {c} {t}" for c, t in docs.dtypes[2:])
    return docs.mapInArrow(sets, f"doc_id long, sketch binary, shingles binary{extra}")


def _blocks(p: NearDupParams) -> Column:
    """Blocks of a group of ``members`` documents and ``total`` shingles."""
    return F.greatest(F.lit(1), F.ceil(F.col("members") / F.lit(p.tile)), F.ceil(F.col("total") / F.lit(p.tile_shingles))).cast("int")


def _pairs_of_blocks(featured: DataFrame) -> DataFrame:
    """A tile for every unordered pair of a group's blocks; each document goes to those of its block."""
    block = F.pmod(F.xxhash64("doc_id"), F.col("blocks").cast("long")).cast("int")
    spread = featured.withColumn("block", block).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    return spread.select("group", F.least("block", "other").alias("tile_a"), F.greatest("block", "other").alias("tile_b"), "doc_id", (F.col("block") > F.col("other")).cast("int").alias("side"), "known", "sketch", "shingles")


def _verify(tiles: DataFrame, p: NearDupParams) -> DataFrame:
    """(src, dst): links that full sets confirm, tile by tile.

    tiles: group, tile_a, tile_b, doc_id, side, known, sketch, shingles.
    """
    floor = p.num / p.den - 4.5 * float(np.sqrt(p.num / p.den * (1 - p.num / p.den) / p.samples) * 1.15)
    width = p.sketch_bits // 8

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out_a: list[int] = []
        out_b: list[int] = []

        def close(rows: list[tuple]) -> None:
            ids, side, known = (np.array([r[c] for r in rows], dtype=np.int64) for c in range(3))
            # repeated rows of one id stay apart only if their sets differ
            sketches = np.frombuffer(b"".join(r[3] for r in rows), dtype=np.uint8).reshape(len(rows), width)
            sets_ = [np.frombuffer(r[4], dtype=np.uint64) for r in rows]
            for a, b in _links_in_tile(ids, side, known, sets_, sketches, p, floor):
                out_a.append(a), out_b.append(b)

        key, rows = None, []
        for batch in batches:
            for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if row[:3] != key:
                    if len(rows) > 1:
                        close(rows)
                    key, rows = row[:3], []
                rows.append(row[3:])
        if len(rows) > 1:
            close(rows)
        yield pa.RecordBatch.from_arrays([pa.array(out_a, pa.int64()), pa.array(out_b, pa.int64())], names=["src", "dst"])

    n = int(tiles.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    key = ["group", "tile_a", "tile_b"]
    return tiles.repartition(n, *key).sortWithinPartitions(*key, "doc_id").select(*key, "doc_id", "side", "known", "sketch", "shingles").mapInArrow(verify, "src long, dst long")


def verified_links(docs: DataFrame, spread: DataFrame, clusters: DataFrame, sizes: DataFrame, p: NearDupParams) -> DataFrame:
    """(src, dst): links that full sets confirm and that join the true components.

    spread: rep, band; clusters: doc_id, cluster; sizes: doc_id, n_shingles.  A block holds about
    ``tile`` documents and ``tile_shingles`` shingles at most, so what a task holds does not grow
    with a cluster or bucket.
    """
    weight = sizes.groupBy("doc_id").agg(F.max("n_shingles").alias("size"))
    member = clusters.join(weight, "doc_id")
    load = member.groupBy("cluster").agg(F.count("*").alias("members"), F.sum("size").alias("total")).select("cluster", _blocks(p).alias("blocks"))
    placed = materialize(member.join(load, "cluster").select("doc_id", F.col("cluster").alias("group"), "blocks", "size"), "neardup-placed")
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    small = placed.where("blocks = 1").select("doc_id", "group", "blocks", F.col("doc_id").alias("known"))
    links = _verify(_pairs_of_blocks(_features(texts.join(small.hint("merge"), "doc_id").select("doc_id", "text", "group", "blocks", "known"), p)), p)
    large = placed.where("blocks > 1").select("doc_id", "size")
    if large.isEmpty():
        return materialize(links, "neardup-links")
    sets = materialize(_features(texts.join(large.select("doc_id").hint("merge"), "doc_id", "left_semi"), p), "neardup-sets")
    held = spread.join(large.withColumnRenamed("doc_id", "rep"), "rep")
    buckets = held.groupBy("band").agg(F.min("rep").alias("pivot"), F.count("*").alias("members"), F.sum("size").alias("total")).where("members > 1")
    # members against the smallest id of their buckets, which goes along to every chunk of them
    ties = held.join(buckets.select("band", "pivot"), "band").where("rep <> pivot").select("pivot", "rep", "size").distinct()
    chunks = ties.groupBy("pivot").agg(F.count("*").alias("members"), F.sum("size").alias("total")).select("pivot", _blocks(p).alias("chunks"))
    members = ties.join(chunks, "pivot").select(F.col("pivot").alias("group"), F.pmod(F.xxhash64("rep"), F.col("chunks").cast("long")).cast("int").alias("tile_a"), F.col("rep").alias("doc_id"), F.lit(1).alias("side"))
    pivots = chunks.select(F.col("pivot").alias("group"), F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)).alias("tile_a"), F.col("pivot").alias("doc_id"), F.lit(0).alias("side"))
    tiles = members.union(pivots).join(sets, "doc_id").select("group", "tile_a", F.lit(0).alias("tile_b"), "doc_id", "side", F.col("doc_id").alias("known"), "sketch", "shingles")
    links = materialize(links.union(_verify(tiles, p)), "neardup-links")
    # what is left: buckets whose members are in several components still
    solved = star_components(links)
    now = held.join(solved.select(F.col("vid").alias("rep"), "component"), "rep", "left").select("rep", "band", F.coalesce("component", "rep").alias("known"))
    open_ = now.groupBy("band").agg(F.min("known").alias("low"), F.max("known").alias("high")).where("low < high").select("band")
    rest = now.join(open_, "band").join(buckets.select("band", _blocks(p).alias("blocks")), "band").select(F.col("rep").alias("doc_id"), F.col("band").alias("group"), "blocks", "known")
    more = _verify(_pairs_of_blocks(sets.join(rest, "doc_id")), p)
    return links.union(materialize(more, "neardup-links"))


def drop_near_duplicates(docs: DataFrame, p: NearDupParams = NearDupParams()) -> DataFrame:
    """``docs`` with one document of each group, all columns as they were.

    The document with the smallest id stays; of repeated rows (same id and text) one stays; a
    row without an id or without words stays.
    """
    lost = near_duplicates(docs, p).where("not kept").select(F.col("doc_id").alias("_lost")).distinct()
    kept = docs.join(lost, docs["doc_id"].cast("long") == lost["_lost"], "left_anti")
    again = docs.where("doc_id is not null").groupBy(F.col("doc_id").alias("_again")).agg(F.count("*").alias("n")).where("n > 1").select("_again")
    once = kept.join(again, kept["doc_id"] == again["_again"], "left_anti")
    more = kept.join(again, kept["doc_id"] == again["_again"], "left_semi").dropDuplicates(["doc_id", "text"])
    return once.unionByName(more)
