"""Column functions of the engine, portable between Spark and plain SQL where results depend on them."""

from __future__ import annotations

import math

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

TAG = 8  # vertex ids are key * TAG + tag


def make_vid(key, tag: int) -> Column:
    return F.col(key) * TAG + tag if isinstance(key, str) else key * TAG + tag


def vid_key(vid: str = "vid") -> Column:
    return F.floor(F.col(vid) / TAG).cast("long")


def vid_tag(vid: str = "vid") -> Column:
    return F.pmod(F.col(vid), F.lit(TAG)).cast("int")


def block_of(vid: str, k: int) -> Column:
    """Portable hash block of a vertex: two multiplications read from their high bits, 64-bit safe."""
    return F.expr(block_sql(vid, k, "div")).cast("int")


def block_sql(vid: str, k: int, div: str = "//") -> str:
    """The same as an expression of SQL; ``div`` is the dialect's integer division."""
    v = f"((({vid}) % 2147483648 + 2147483648) % 2147483648)"
    h1 = f"({v} * 2654435761 % 4294967296)"
    h2 = f"((({h1} {div} 32768 + {h1}) % 2147483648) * 2246822519 % 4294967296)"
    return f"(({h2} {div} 65536) % {k})"


def uniform(*parts) -> Column:
    """A number in [0, 1) that depends only on the given columns and numbers."""
    cols = [F.lit(p) if isinstance(p, int) else F.col(p) if isinstance(p, str) else p for p in parts]
    return F.pmod(F.xxhash64(*cols), F.lit(1 << 40)) / float(1 << 40)


def send_prob(degree, base: float = 2.718281828459045) -> Column:
    """Probability that a vertex of this degree sends a match request: 1 / log(1 + degree), at most 1."""
    d = F.col(degree) if isinstance(degree, str) else degree
    return F.least(F.lit(1.0), float(math.log(base)) / F.log1p(F.greatest(d.cast("double"), F.lit(1.0))))


def dot(a: str, b: str) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)


def norm(a: str) -> Column:
    return F.sqrt(dot(a, a))


def cosine(a: str, b: str) -> Column:
    return dot(a, b) / (norm(a) * norm(b))


def register_sql(spark: SparkSession) -> None:
    """SQL names for the id helpers: make_vid, vid_key, vid_tag, block_of."""
    spark.sql(f"create or replace temporary function make_vid(k bigint, tag int) returns bigint return k * {TAG} + tag")
    spark.sql(f"create or replace temporary function vid_key(v bigint) returns bigint return floor(v / {TAG})")
    spark.sql(f"create or replace temporary function vid_tag(v bigint) returns int return cast(pmod(v, {TAG}) as int)")
    spark.sql(f"create or replace temporary function block_of(v bigint, k int) returns int return cast({block_sql('v', 'k', 'div')} as int)")
