"""Graphs from the relational, event, document and web tables, and edge files."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from blockgraph.functions import make_vid
from blockgraph.model import Graph, graph
from blockgraph.storage import materialize, table

#: directed halves as portable SQL over the tables; builders below give the same edges
EDGE_SQL = {
    "event_chain": "select src, dst from (select event_id as src, lead(event_id) over (partition by user_id order by ts, event_id) as dst from events) q where dst is not null",
    "order_part": "select distinct l_orderkey * 8 + 1 as src, l_partkey * 8 + 2 as dst from lineitem",
    "sparse_trade": "select distinct l_orderkey * 8 + 1 as src, l_partkey * 8 + 2 as dst from lineitem where l_quantity > 44",
    "part_supp": "select distinct l_partkey * 8 + 2 as src, l_suppkey * 8 + 3 as dst from lineitem",
    "conv_chain": "select a.conv_id * 64 + a.turn as src, b.conv_id * 64 + b.turn as dst from conversations a join conversations b on a.conv_id = b.conv_id and b.turn = a.turn + 1",
    "hierarchy": "select c_custkey * 8 as src, c_nationkey * 8 + 4 as dst from customer union select s_suppkey * 8 + 3, s_nationkey * 8 + 4 from supplier union select n_nationkey * 8 + 4, n_regionkey * 8 + 5 from nation",
    "order_tree": "select distinct l_orderkey * 8 + 1 as src, o_custkey * 8 as dst from lineitem join orders on l_orderkey = o_orderkey union select l_orderkey * 8 + 1, (l_orderkey * 16384 + l_linenumber) * 8 + 6 from lineitem",
    "trade_flow": "select o_custkey * 8 as src, l_partkey * 8 + 2 as dst from orders join lineitem on o_orderkey = l_orderkey union select l_partkey * 8 + 2, l_suppkey * 8 + 3 from lineitem union select s_suppkey * 8 + 3, s_nationkey * 8 + 4 from supplier union select c_nationkey * 8 + 4, c_custkey * 8 from customer",
}
DIRECTED = {"trade_flow", "web_links"}


def _event_chain(s, d):
    e = table(s, d, "events").select("event_id", "user_id", "ts")
    following = F.lead("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    return e.select(F.col("event_id").alias("src"), following.alias("dst")).where("dst is not null")


def _order_part(s, d, least: float | None = None):
    l = table(s, d, "lineitem")
    l = l if least is None else l.where(F.col("l_quantity") > least)
    return l.select(make_vid("l_orderkey", 1).alias("src"), make_vid("l_partkey", 2).alias("dst")).distinct()


def _part_supp(s, d):
    return table(s, d, "lineitem").select(make_vid("l_partkey", 2).alias("src"), make_vid("l_suppkey", 3).alias("dst")).groupBy("src", "dst").agg(F.count("*").cast("double").alias("w"))


def _conv_chain(s, d):
    c = table(s, d, "conversations").select("conv_id", "turn")
    return c.alias("a").join(c.alias("b"), F.expr("a.conv_id = b.conv_id and b.turn = a.turn + 1")).select(F.expr("a.conv_id * 64 + a.turn as src"), F.expr("b.conv_id * 64 + b.turn as dst"))


def _hierarchy(s, d):
    c, u, n = table(s, d, "customer"), table(s, d, "supplier"), table(s, d, "nation")
    long = lambda c, tag, name: (F.col(c).cast("long") * 8 + tag).alias(name)
    return (
        c.select(long("c_custkey", 0, "src"), long("c_nationkey", 4, "dst"))
        .union(u.select(long("s_suppkey", 3, "src"), long("s_nationkey", 4, "dst")))
        .union(n.select(long("n_nationkey", 4, "src"), long("n_regionkey", 5, "dst")))
        .distinct()
    )


def _order_tree(s, d):
    l, o = table(s, d, "lineitem").select("l_orderkey", "l_linenumber"), table(s, d, "orders").select("o_orderkey", "o_custkey")
    up = l.select("l_orderkey").distinct().join(o, F.col("l_orderkey") == F.col("o_orderkey")).select(make_vid("l_orderkey", 1).alias("src"), make_vid("o_custkey", 0).alias("dst"))
    down = l.select(make_vid("l_orderkey", 1).alias("src"), ((F.col("l_orderkey") * 16384 + F.col("l_linenumber")) * 8 + 6).alias("dst"))
    return up.union(down).distinct()


def _trade_flow(s, d):
    l, o = table(s, d, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey"), table(s, d, "orders").select("o_orderkey", "o_custkey")
    bought = o.join(l, F.col("o_orderkey") == F.col("l_orderkey")).select(make_vid("o_custkey", 0).alias("src"), make_vid("l_partkey", 2).alias("dst"))
    supplied = l.select(make_vid("l_partkey", 2), make_vid("l_suppkey", 3))
    based = table(s, d, "supplier").select(make_vid("s_suppkey", 3), F.col("s_nationkey").cast("long") * 8 + 4)
    home = table(s, d, "customer").select(F.col("c_nationkey").cast("long") * 8 + 4, make_vid("c_custkey", 0))
    return bought.union(supplied).union(based).union(home).distinct()


def page_links(s: SparkSession, d: str, paths_only: bool = False) -> DataFrame:
    """(src, dst) names: page host (or page) to host and path of every href of its html."""
    p = table(s, d, "pages").select("page_id", "url", "html")
    host = F.regexp_extract("url", r"^[a-z]+://([^/?#]+)", 1)
    page = F.concat(F.lit("page:"), F.col("page_id").cast("string"))
    href = F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))))
    found = p.select(page.alias("src"), host.alias("host"), href.alias("href"))
    return found.select("src", (F.col("href") if paths_only else F.concat("host", "href")).alias("dst")).distinct()


def _ranked(names: DataFrame, s: SparkSession, column: str) -> DataFrame:
    """(column, id): ids of distinct non-null names in string order, from 1.

    Ranks come from range partitions and one count per partition, never from a single-task window.
    """
    n = int(s.conf.get("spark.sql.shuffle.partitions"))
    distinct = names.where(F.col(column).isNotNull()).distinct()
    laid = materialize(distinct.repartitionByRange(n, column).sortWithinPartitions(column).withColumn("part", F.spark_partition_id()), "names")
    base, total = [], 0
    for r in sorted(laid.groupBy("part").count().collect(), key=lambda r: r["part"]):  # one row per partition
        base.append((r["part"], total))
        total += r["count"]
    ranked = laid.withColumn("local", F.row_number().over(Window.partitionBy("part").orderBy(column)))
    return ranked.join(F.broadcast(s.createDataFrame(base or [(0, 0)], "part int, base long")), "part").select(column, (F.col("base") + F.col("local")).alias("id"))


def _dense_ids(named: DataFrame, s: SparkSession) -> DataFrame:
    """Replace the names of (src, dst) by ranks in string order."""
    ids = _ranked(named.select(F.col("src").alias("name")).union(named.select("dst")), s, "name")
    return named.join(ids.select(F.col("name").alias("src"), F.col("id").alias("a")), "src").join(ids.select(F.col("name").alias("dst"), F.col("id").alias("b")), "dst").select(F.col("a").alias("src"), F.col("b").alias("dst"))


def document_lines(s: SparkSession, d: str) -> DataFrame:
    """(doc_id, line) of distinct lines longer than 30 characters."""
    t = table(s, d, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line"))
    return t.where(F.length("line") > 30).distinct()


def nearest(vectors: DataFrame, k: int = 3, cell_rows: int = 1024, probes: int = 8, most_cells: int = 4096, fit_rows: int = 16_384) -> DataFrame:
    """(src, dst): the k most similar vectors by cosine, ties by id, of vectors(vec_id, embedding).

    Vectors are dealt to cells around centres fitted on a bounded sample, and each is compared with
    its ``probes`` nearest cells, block by block, so no task holds more than two blocks; with no
    more cells than probes the answer is exact.  Vectors that are null, or of length 0, have no row.
    """
    e = vectors.where("vec_id is not null and embedding is not null").select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("v"))
    n = e.count()
    if not n:
        return e.select(F.col("vec_id").alias("src"), F.col("vec_id").alias("dst"))
    cells = max(1, min(-(-n // cell_rows), most_cells))
    sample = e.orderBy(F.xxhash64("vec_id"), "vec_id").limit(fit_rows).select("v").toArrow()["v"].to_pylist()  # fit_rows vectors
    x = _unit(np.array(sample))
    centre = x[:cells]
    for _ in range(10 if cells > 1 else 0):
        own = np.argmax(x @ centre.T, axis=1)
        total = np.zeros_like(centre)
        np.add.at(total, own, x)
        centre = np.where(np.bincount(own, minlength=len(centre))[:, None] > 0, _unit(total), centre)
    cells = len(centre)

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            v = np.array(batch.column(1).to_pylist(), dtype=np.float64).reshape(batch.num_rows, -1)
            near = np.argsort(-(_unit(v) @ centre.T), axis=1, kind="stable")[:, :probes].astype(np.int32)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(near.tolist(), pa.list_(pa.int32()))], names=["vec_id", "v", "cells"])

    dealt = materialize(e.mapInArrow(deal, "vec_id long, v array<double>, cells array<int>"), "dealt-vectors")
    blocks = max(1, -(-n // (cells * cell_rows)) * 2)
    block = F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int")
    targets = dealt.select(F.col("cells")[0].alias("cell"), block.alias("block"), F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("q"), "vec_id", "v")
    asking = dealt.select(F.explode("cells").alias("cell"), block.alias("q"), "vec_id", "v").withColumn("block", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))

    def best(asked: pa.Table, held: pa.Table) -> pa.Table:
        if not asked.num_rows or not held.num_rows:
            return pa.table({"src": pa.array([], pa.int64()), "dst": pa.array([], pa.int64()), "c": pa.array([], pa.float64())})
        ids, other = (t.column("vec_id").to_numpy() for t in (asked, held))
        order = np.argsort(other)
        other = other[order]
        asking, holding = _unit(np.array(asked.column("v").to_pylist())), _unit(np.array(held.column("v").to_pylist())[order])
        out = [(np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0))]
        for at in range(0, len(ids), 256):  # bounds the scores that a task holds
            score = np.round(asking[at : at + 256] @ holding.T, 12)
            score[ids[at : at + 256, None] == other] = -np.inf
            out.append(_best_of(score, ids[at : at + 256], other, k))
        return pa.table(dict(zip(("src", "dst", "c"), map(np.concatenate, zip(*out, strict=True)), strict=True)))

    key = ["cell", "block", "q"]
    found = asking.groupBy(*key).cogroup(targets.groupBy(*key)).applyInArrow(best, "src long, dst long, c double")
    rank = F.row_number().over(Window.partitionBy("src").orderBy(F.desc("c"), "dst"))
    return found.withColumn("r", rank).where(F.col("r") <= k).select("src", "dst")


def _best_of(score: np.ndarray, ids: np.ndarray, other: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(src, dst, score) of the k best of every row; of equal ones the first columns."""
    m = score.shape[1]
    least = np.partition(score, m - k, axis=1)[:, m - k] if m > k else np.full(len(score), -np.inf)
    row, column = np.nonzero((score >= least[:, None]) & np.isfinite(score))
    order = np.lexsort((column, -score[row, column], row))
    row, column = row[order], column[order]
    first = np.arange(len(row)) - np.searchsorted(row, row) < k
    row, column = row[first], column[first]
    return ids[row], other[column], score[row, column]


def _unit(x: np.ndarray) -> np.ndarray:
    return x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-300)


#: rows of two blocks of an exact search, which compares every block with every block
EXACT_ROWS = 16_384

_BUILDERS = {
    "event_chain": _event_chain,
    "order_part": _order_part,
    "sparse_trade": lambda s, d: _order_part(s, d, 44),
    "part_supp": _part_supp,
    "conv_chain": _conv_chain,
    "hierarchy": _hierarchy,
    "order_tree": _order_tree,
    "trade_flow": _trade_flow,
    "web_links": lambda s, d: _dense_ids(page_links(s, d), s),
    "web_paths": lambda s, d: _dense_ids(page_links(s, d, True), s),
    "doc_lines": lambda s, d: document_lines(s, d).join(_ranked(document_lines(s, d).select("line"), s, "line"), "line").select((F.col("doc_id") * 8 + 1).alias("src"), (F.col("id") * 8 + 2).alias("dst")),
    "knn": lambda s, d: nearest(table(s, d, "embeddings"), cell_rows=EXACT_ROWS, most_cells=1),
}


def graph_names() -> list[str]:
    return list(_BUILDERS)


def build_graph(spark: SparkSession, sf_dir: str, name: str, directed: bool | None = None, store: bool = False) -> Graph:
    """A named graph over the tables of ``sf_dir``; chains carry every event or turn as a vertex."""
    edges = _BUILDERS[name](spark, sf_dir)
    vertices = None
    if name == "event_chain":
        vertices = table(spark, sf_dir, "events").select(F.col("event_id").alias("vid"))
    if name == "conv_chain":
        vertices = table(spark, sf_dir, "conversations").select((F.col("conv_id") * 64 + F.col("turn")).alias("vid"))
    return graph(edges, vertices, name in DIRECTED if directed is None else directed, name == "part_supp", store)


def read_edges(spark: SparkSession, path: str, fmt: str = "csv", schema: str = "src long, dst long, w double", **options) -> DataFrame:
    """Edge list in any of Spark's formats, with an explicit schema."""
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def read_adjacency(spark: SparkSession, path: str, sep: str = " ") -> DataFrame:
    """Lines ``vertex neighbour neighbour ...`` as (src, dst)."""
    parts = F.split(F.trim("value"), sep)
    named = spark.read.text(path).select(parts[0].alias("src"), F.explode(F.slice(parts, 2, F.greatest(F.size(parts) - 1, F.lit(0)))).alias("dst"))
    return named.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"))


def write_result(df: DataFrame, path: str, fmt: str = "parquet", mode: str = "overwrite", partition_by: list[str] | None = None) -> None:
    w = df.write.format(fmt).mode(mode)
    (w.partitionBy(*partition_by) if partition_by else w).save(path)


def write_bucketed(pg_edges: DataFrame, name: str, buckets: int, path: str | None = None) -> None:
    """Topology as a table bucketed by owner block, which later joins read without a shuffle."""
    writer = pg_edges.write.mode("overwrite").bucketBy(buckets, "src_pid").sortBy("src_pid", "src")
    (writer.option("path", path) if path else writer).saveAsTable(name)
