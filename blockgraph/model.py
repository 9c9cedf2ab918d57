"""Graphs, partitioned graphs, and what a run returns."""

from __future__ import annotations

from dataclasses import dataclass, field
from typing import Any

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from blockgraph.storage import drop_path, materialize, work_path


@dataclass
class Graph:
    """vertices(vid); edges(src, dst, w).  An undirected graph stores both directions, merged."""

    vertices: DataFrame
    edges: DataFrame
    directed: bool = False
    paths: set[str] = field(default_factory=set)

    def close(self) -> None:
        """Remove written edges; the graph cannot be read afterwards."""
        for path in self.paths:
            drop_path(self.edges.sparkSession, path)
        self.paths = set()


@dataclass
class PGraph:
    """A graph with an owner block per vertex.

    vertices(vid, pid); edges(src, dst, w, src_pid, dst_pid); ghosts(pid, vid, owner_pid): the
    targets of a block's edges that another block owns.
    """

    vertices: DataFrame
    edges: DataFrame
    ghosts: DataFrame
    k: int
    directed: bool = False
    paths: set[str] = field(default_factory=set)

    def close(self) -> None:
        """Remove the written tables; the graph cannot be read afterwards."""
        for path in self.paths:
            drop_path(self.edges.sparkSession, path)
        self.paths = set()

    def owned(self) -> DataFrame:
        return self.vertices.select("pid", "vid")

    def all_vertices(self) -> DataFrame:
        """Owned and ghost vertices of every block."""
        return self.owned().withColumn("ghost", F.lit(False)).union(self.ghosts.select("pid", "vid", F.lit(True)))


@dataclass
class RunResult:
    """df: the answer; metrics: a row of numbers per superstep; info: totals and tables by name.

    held: persisted tables and paths: working files that ``df`` still reads; ``close`` frees both.
    """

    df: DataFrame
    metrics: list[dict[str, Any]] = field(default_factory=list)
    info: dict[str, Any] = field(default_factory=dict)
    held: list[DataFrame] = field(default_factory=list)
    paths: set[str] = field(default_factory=set)

    def close(self) -> None:
        """Give back memory and working files; ``df`` cannot be read afterwards."""
        spark = self.df.sparkSession
        for table in self.held:
            table.unpersist()
        for path in self.paths:
            drop_path(spark, path)
        self.held, self.paths = [], set()

    def renamed(self, *columns: Any) -> "RunResult":
        """The same run with other columns selected."""
        return RunResult(self.df.select(*columns), self.metrics, self.info, self.held, self.paths)

    @property
    def supersteps(self) -> int:
        return len(self.metrics)

    def total(self, name: str) -> float:
        return sum(m.get(name) or 0 for m in self.metrics)

    def metrics_df(self) -> DataFrame:
        schema = "superstep int, active long, msg_raw long, msg_combined long, msg_cross long, msg_network long, residual_l1 double, step_s double"
        rows = [(i, *(m.get(c) for c in ("active", "msg_raw", "msg_combined", "msg_cross", "msg_network", "residual_l1", "step_s"))) for i, m in enumerate(self.metrics)]
        return self.df.sparkSession.createDataFrame(rows, schema)


def undirected(edges: DataFrame) -> DataFrame:
    """Both directions of every edge, no loops, parallel edges merged into one of summed weight."""
    one = edges.where("src <> dst")
    both = one.select("src", "dst", "w").union(one.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))
    return both.groupBy("src", "dst").agg(F.sum("w").alias("w"))


def graph(edges: DataFrame, vertices: DataFrame | None = None, directed: bool = False, weighted: bool = False, store: bool = False) -> Graph:
    """A graph from (src, dst[, w]); null ends are dropped, repeated edges merged.

    Unweighted input gives every edge weight 1 whatever its multiplicity.  store: the merged edges
    are written once, and counting them or reading the vertices off them does not build them again.
    """
    e = edges.where("src is not null and dst is not null").select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"), (F.col("w").cast("double") if weighted else F.lit(1.0)).alias("w"))
    e = e.groupBy("src", "dst").agg(F.sum("w").alias("w")) if directed else undirected(e)
    if not weighted:
        e = e.withColumn("w", F.lit(1.0))
    paths = {work_path(e.sparkSession, "graph-edges")} if store else set()
    for path in paths:
        e = materialize(e, "graph-edges", path)
    ends = e.select(F.col("src").alias("vid")).union(e.select("dst"))
    if vertices is not None:
        ends = ends.union(vertices.select(F.col("vid").cast("long")).where("vid is not null"))
    return Graph(ends.distinct(), e, directed, paths)


def partition_graph(g: Graph, assignment: DataFrame, k: int) -> PGraph:
    """Attach owner blocks (vid, pid) and write the topology once, clustered by owner block.

    Every vertex needs a block in 0..k-1: a vertex without one is an error, never dropped.  Owners
    are merged in, as the driver would have to build a broadcast of them.
    """
    spark = g.edges.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    paths = {name: work_path(spark, name) for name in ("owners", "topology", "ghosts")}
    owner = g.vertices.join(assignment.select("vid", F.col("pid").cast("int").alias("pid")).hint("merge"), "vid", "left")
    seen = Observation()
    astray = F.sum((F.col("pid").isNull() | (F.col("pid") < 0) | (F.col("pid") >= k)).cast("long"))
    owner = materialize(owner.observe(seen, astray.alias("astray")), "owners", paths["owners"])
    if seen.get["astray"]:
        raise ValueError(f"{seen.get['astray']} vertices have no block between 0 and {k - 1}")
    edges = g.edges.join(owner.select(F.col("vid").alias("src"), F.col("pid").alias("src_pid")).hint("merge"), "src").join(owner.select(F.col("vid").alias("dst"), F.col("pid").alias("dst_pid")).hint("merge"), "dst")
    edges = materialize(edges.select("src", "dst", "w", "src_pid", "dst_pid").repartition(n, "src_pid").sortWithinPartitions("src_pid", "src"), "topology", paths["topology"])
    ghosts = edges.where("src_pid <> dst_pid").select(F.col("src_pid").alias("pid"), F.col("dst").alias("vid"), F.col("dst_pid").alias("owner_pid")).distinct()
    return PGraph(owner, edges, materialize(ghosts, "ghosts", paths["ghosts"]), k, g.directed, set(paths.values()))
