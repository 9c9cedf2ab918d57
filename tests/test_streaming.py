"""Streaming operators against their batch answers."""

from pyspark.sql import functions as F

from blockgraph.operators.components import cc_star
from blockgraph.model import graph, partition_graph
from blockgraph.operators.partition import hash_partition
from blockgraph.streaming.events import IncrementalComponents


def test_incremental_components_match_batch(spark):
    keeper = IncrementalComponents(spark)
    batches = [[(1, 2), (5, 6)], [(2, 3), (9, 9)], [(6, 3), (7, 8), (None, 4)]]
    for i, rows in enumerate(batches):
        keeper.update(spark.createDataFrame(rows, "src long, dst long"), i)
    got = {r[0]: r[1] for r in keeper.labels().collect()}
    g = graph(spark.createDataFrame([r for b in batches for r in b], "src long, dst long"))
    pg = partition_graph(g, hash_partition(g.vertices, 2), 2)
    want = {r[0]: r[1] for r in cc_star(pg).df.collect()}
    assert {k: v for k, v in got.items() if k != 9} == want and got[9] == 9
    assert keeper.labels().where(F.col("component") > F.col("vid")).count() == 0


def test_incremental_components_restart_and_repeat(spark):
    keeper = IncrementalComponents(spark, compact_every=2)
    batches = [[(1, 2)], [(3, 4)], [(2, 3)], [(8, 9)], [(9, 1)], [(5, 6)], [(6, 0)]]
    for i, rows in enumerate(batches):
        edges = spark.createDataFrame(rows, "src long, dst long")
        keeper.update(edges, i)
        keeper = IncrementalComponents(spark, keeper.folder, compact_every=2)  # the stream starts again
        keeper.update(edges, i)  # and runs the batch a second time
    assert {r[0]: r[1] for r in keeper.labels().collect()} == {**dict.fromkeys((1, 2, 3, 4, 8, 9), 1), **dict.fromkeys((0, 5, 6), 0)}
    assert len(keeper.batches()) <= 4
    moved = spark.read.parquet(keeper._path(6))
    assert moved.count() == 3  # only what the batch set or moved
