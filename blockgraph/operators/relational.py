"""Relational operators around the methods: joins, aggregations, windows, set operations, sampling."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: rows times estimated bytes under which a side is broadcast; beyond it a shuffle join is planned
BROADCAST_BYTES = 64 << 20


def sized_broadcast(df: DataFrame, limit: int = BROADCAST_BYTES) -> DataFrame:
    """``df`` hinted for broadcast only if the optimizer's size estimate is within ``limit``."""
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return F.broadcast(df) if size <= limit else df


def join_keyed(left: DataFrame, right: DataFrame, keys: list[str], how: str = "inner", strategy: str | None = None) -> DataFrame:
    """Equi-join; strategy: broadcast (size checked), merge, shuffle_hash or None (adaptive)."""
    if strategy == "broadcast":
        right = sized_broadcast(right)
    elif strategy:
        right = right.hint(strategy)
    return left.join(right, keys, how)


def join_salted(left: DataFrame, right: DataFrame, key: str, salts: int = 16) -> DataFrame:
    """Inner join whose hot left keys are spread: the right side is repeated once per salt."""
    a = left.withColumn("_salt", F.pmod(F.xxhash64(*left.columns), F.lit(salts)).cast("int"))
    b = right.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return a.join(b, [key, "_salt"]).drop("_salt")


def join_range(points: DataFrame, ranges: DataFrame, at: str, lo: str, hi: str, width: int) -> DataFrame:
    """points.at between ranges.lo and ranges.hi, through buckets of ``width`` and a residual filter."""
    p = points.withColumn("_b", F.floor(F.col(at) / width))
    r = ranges.withColumn("_b", F.explode(F.sequence(F.floor(F.col(lo) / width), F.floor(F.col(hi) / width))))
    return p.join(r, "_b").where((F.col(at) >= F.col(lo)) & (F.col(at) <= F.col(hi))).drop("_b")


def join_asof(left: DataFrame, right: DataFrame, keys: list[str], at: str, value: str, strict: bool = True) -> DataFrame:
    """left with the value of the latest right row of the key before (or at) its time.

    One union and one window; no pair of rows is formed.
    """
    l = left.withColumn("_side", F.lit(1 if not strict else 0)).withColumn("_v", F.lit(None).cast(right.schema[value].dataType))
    r = right.select(*keys, at, F.col(value).alias("_v")).withColumn("_side", F.lit(0 if not strict else 1))
    both = l.unionByName(r, allowMissingColumns=True)
    mark = F.lit(1 if not strict else 0)
    w = Window.partitionBy(*keys).orderBy(at, "_side").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("asof_value", F.last("_v", ignorenulls=True).over(w)).where(F.col("_side") == mark).drop("_side", "_v")


def join_interval(left: DataFrame, right: DataFrame, key: str, at_left: str, at_right: str, seconds: int) -> DataFrame:
    """Pairs of a key within ``seconds`` after each other, through time buckets."""
    second = lambda c: F.unix_seconds(F.col(c).cast("timestamp"))
    l = left.withColumn("_b", F.floor(second(at_left) / seconds))
    r = right.withColumn("_b", F.explode(F.array(F.floor(second(at_right) / seconds), F.floor(second(at_right) / seconds) - 1)))
    return l.join(r, [key, "_b"]).where((F.col(at_right) > F.col(at_left)) & (second(at_right) - second(at_left) <= seconds)).drop("_b")


def top_per_group(df: DataFrame, by: list[str], order: list[Column], k: int) -> DataFrame:
    return df.withColumn("_r", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("_r") <= k).drop("_r")


def union_all(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


def hash_sample(df: DataFrame, key: str, permille: int) -> DataFrame:
    """A repeatable sample by the portable hash of a key."""
    from blockgraph.functions import block_of

    return df.where(block_of(key, 1000) < permille)
