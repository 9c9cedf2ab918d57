"""Functions for SQL users: a grouped union of labels, table functions, and a graph's views."""

from __future__ import annotations

import re

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from blockgraph.functions.kernels import local_components
from blockgraph.model import PGraph


@F.pandas_udf(T.ArrayType(T.LongType()))
def label_union_agg(a: pd.Series, b: pd.Series) -> list[int]:
    """Grouped aggregate: pairs of equal labels as [label, least label, label, least label, ...]."""
    both = a.notna() & b.notna()
    x, y = a[both].to_numpy(np.int64), b[both].to_numpy(np.int64)
    ids, at = np.unique(np.concatenate([x, y]), return_inverse=True)
    least = ids[local_components(len(ids), at[: len(x)], at[len(x) :])]
    return np.stack([ids, least], axis=1).ravel().tolist()


@F.udtf(returnType=T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType()), T.StructField("w", T.DoubleType())]))
class UnpackBlock:
    """Rows (src, dst, w) of a packed block: unpack_block(owned, ghosts, indptr, targets, weights)."""

    def eval(self, owned: list, ghosts: list, indptr: list, targets: list, weights: list):
        ids = np.concatenate([np.asarray(owned, np.int64), np.asarray(ghosts or [], np.int64)])
        src = np.repeat(np.asarray(owned, np.int64), np.diff(np.asarray(indptr, np.int64)))
        yield from zip(src.tolist(), ids[np.asarray(targets, np.int64)].tolist(), [float(x) for x in weights], strict=True)


def register_graph(spark: SparkSession, pg: PGraph, name: str) -> None:
    """SQL names of a graph: views name_vertices, name_edges, name_ghosts; table function name_neighbors(vid, depth).

    Also the functions label_union_agg and unpack_block.  Depth is one or two.
    """
    if not re.fullmatch(r"[A-Za-z_][A-Za-z0-9_]*", name):
        raise ValueError("a graph needs a plain identifier as its name")
    pg.vertices.createOrReplaceTempView(f"{name}_vertices")
    pg.edges.createOrReplaceTempView(f"{name}_edges")
    pg.ghosts.createOrReplaceTempView(f"{name}_ghosts")
    spark.udf.register("label_union_agg", label_union_agg)
    spark.udtf.register("unpack_block", UnpackBlock)
    spark.sql(
        f"""create or replace temporary function {name}_neighbors(v bigint, depth int) returns table (vid bigint, hops int) return
        select vid, min(hops) as hops from (
            select dst as vid, 1 as hops from {name}_edges where src = v
            union all select b.dst, 2 from {name}_edges a join {name}_edges b on a.dst = b.src where a.src = v and depth > 1 and b.dst <> v) group by vid"""
    )
