"""Connected components by alternating star contraction (a logarithmic-round baseline).

Every round is two min-aggregations and two joins over the edge table; each round is written to
the shared folder, so lineage stays short and a lost executor costs a re-read only.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockgraph.plans.loop import cut
from blockgraph.storage import drop_path, materialize, work_path

#: a vertex with over this share of all edges is hot; by counting there are fewer than that many
HOT = 10_000


def star_components(edges: DataFrame, src: str = "src", dst: str = "dst", max_rounds: int = 64) -> DataFrame:
    """(vid, component) for every vertex that has an edge; component = smallest id reachable.

    Null ends and self-loops are ignored; repeated edges count once.  The rounds end when every
    vertex either has larger neighbours only or a single neighbour, which is smaller: the edges
    are then stars around the smallest ids.  Minima fold on the sending side, and the minima of
    hot vertices are joined by broadcast, so no task holds all edges of one vertex.
    """
    spark = edges.sparkSession
    current = (
        edges.select(F.greatest(src, dst).alias("hi"), F.least(src, dst).alias("lo"))
        .where("hi <> lo and hi is not null and lo is not null")
        .distinct()
    )
    path = work_path(spark, "star")
    current = materialize(current, "star", path)
    for _ in range(max_rounds):
        both = current.select(F.col("hi").alias("u"), F.col("lo").alias("v")).union(current.select("lo", "hi"))
        around = both.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("n"))
        unsettled = (F.col("m") < F.col("u")) & (F.col("n") > 1)
        around, c = cut(around, "around", open=F.sum(unsettled.cast("long")), ends=F.sum("n"))
        if not c["open"]:
            drop_path(spark, around._state_path)
            break
        limit = max(1, c["ends"] // HOT)
        least = around.select("u", F.least("u", "m").alias("m"), "n")
        hot, cold = F.broadcast(least.where(F.col("n") > limit).drop("n")), least.where(F.col("n") <= limit).drop("n").hint("merge")
        up = both.where("v > u")
        joined = up.join(hot, "u").unionByName(up.join(hot.select("u"), "u", "left_anti").join(cold, "u"))
        large = joined.select(F.col("v").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = (
            large.join(low.hint("merge"), "a").where("b <> m").select(F.col("b").alias("hi"), F.col("m").alias("lo"))
            .union(low.select("a", "m"))
            .distinct()
        )
        fresh = work_path(spark, "star")
        current = materialize(small, "star", fresh)
        for old in (path, around._state_path):
            drop_path(spark, old)
        path = fresh
    else:
        raise RuntimeError("star contraction did not settle")
    roots = current.select(F.col("lo").alias("vid")).distinct().select("vid", F.col("vid").alias("component"))
    return current.select(F.col("hi").alias("vid"), F.col("lo").alias("component")).union(roots)
