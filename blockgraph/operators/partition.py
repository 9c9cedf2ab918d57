"""Partitioners and measures of a partitioning."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from blockgraph.functions import block_of, uniform
from blockgraph.model import Graph, PGraph


def hash_partition(vertices: DataFrame, k: int) -> DataFrame:
    return vertices.select("vid", block_of("vid", k).alias("pid"))


def range_partition(vertices: DataFrame, k: int, width: int | None = None) -> DataFrame:
    """Blocks of equal id width (given), or of about equal size from quantiles of the ids."""
    if width:
        return vertices.select("vid", F.greatest(F.lit(0), F.least(F.expr(f"vid div {width}"), F.lit(k - 1))).cast("int").alias("pid"))
    bounds = vertices.agg(F.percentile_approx("vid", [i / k for i in range(1, k)], 10_000).alias("b")).first()["b"] if k > 1 else []
    cuts = sorted(set(bounds or []))
    pid = sum((F.when(F.col("vid") > F.lit(c), 1).otherwise(0) for c in cuts), F.lit(0))
    return vertices.select("vid", pid.cast("int").alias("pid"))


def custom_partition(vertices: DataFrame, by: Column | DataFrame, default: int | None = None) -> DataFrame:
    """Blocks from an expression over vid, or from a table (vid, pid).

    A vertex the table does not name goes to block ``default``; without one its block is null,
    which ``partition_graph`` refuses.
    """
    if isinstance(by, DataFrame):
        given = vertices.join(by.select("vid", "pid"), "vid", "left")
        return given.select("vid", (F.col("pid") if default is None else F.coalesce("pid", F.lit(default))).cast("int").alias("pid"))
    return vertices.select("vid", by.cast("int").alias("pid"))


def perturb(assignment: DataFrame, fraction: float = 0.2, seed: int = 1) -> DataFrame:
    """Swap the blocks of a share of the vertices pairwise, so block sizes stay.

    Chosen vertices are ordered by a seeded hash inside hash buckets of bounded size; neighbours
    in that order exchange blocks.
    """
    chosen = assignment.where(uniform("vid", seed) < fraction)
    n = chosen.count()
    buckets = max(1, n // 50_000)
    w = Window.partitionBy("bucket").orderBy("order", "vid")
    ranked = chosen.withColumn("bucket", F.pmod(F.xxhash64("vid", F.lit(seed + 1)), F.lit(buckets))).withColumn("order", F.xxhash64("vid", F.lit(seed + 2))).withColumn("r", F.row_number().over(w) - 1)
    pair = ranked.withColumn("pair", F.floor(F.col("r") / 2))
    other = pair.select("bucket", "pair", F.col("vid").alias("other"), F.col("pid").alias("new_pid"))
    swapped = pair.join(other, ["bucket", "pair"]).where("vid <> other").select("vid", "new_pid")
    return assignment.join(swapped, "vid", "left").select("vid", F.coalesce("new_pid", "pid").alias("pid"))


def suggest_k(n: int, workers: int, per: int = 125_000) -> int:
    """Blocks of about ``per`` vertices, a multiple of the worker count."""
    return max(1, math.ceil(max(1, math.ceil(n / per)) / workers)) * workers


def ncut(pg: PGraph) -> DataFrame:
    """Average normalised cut: the mean over blocks of a block's share of cut out-edges."""
    per = pg.edges.groupBy("src_pid").agg(F.avg((F.col("src_pid") != F.col("dst_pid")).cast("double")).alias("cut"))
    return per.agg(F.avg("cut").alias("ncut"))


def imbalance(pg: PGraph) -> DataFrame:
    """Largest block's edges times blocks over all edges; empty blocks count."""
    per = pg.edges.groupBy("src_pid").agg(F.count("*").alias("m"))
    return per.agg((F.max("m") * F.lit(pg.k) / F.sum("m")).alias("imbalance"))


def degree_stats(g: Graph) -> DataFrame:
    out = g.edges.groupBy(F.col("src").alias("vid")).agg(F.count("*").alias("out_degree"))
    into = g.edges.groupBy(F.col("dst").alias("vid")).agg(F.count("*").alias("in_degree"))
    d = g.vertices.join(out, "vid", "left").join(into, "vid", "left").fillna(0)
    return d.agg(
        F.count("*").alias("vertices"), F.sum("out_degree").alias("edges"), F.avg("out_degree").alias("avg_degree"), F.max("out_degree").alias("max_out"), F.max("in_degree").alias("max_in"),
        F.sum((F.col("in_degree") == 1).cast("long")).alias("in_degree_one"),
    )


def degree_histogram(g: Graph) -> DataFrame:
    d = g.edges.groupBy("src").agg(F.count("*").alias("degree"))
    return d.groupBy("degree").agg(F.count("*").alias("vertices"))
