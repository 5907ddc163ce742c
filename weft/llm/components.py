"""Connected components of an edge table, by alternating large and small stars over DataFrames.

Every step is a grouped minimum (combined before the shuffle) and a join on the grouped key, so a
component of any size is spread over tasks; nothing is collected but two numbers an iteration.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from weft.llm.common import stored


def _star(edges: DataFrame, large: bool) -> DataFrame:
    """edges(u, v). Large: link every larger neighbour of u to the least of u and its neighbours; small: the others and u."""
    if large:
        both = edges.select("u", "v").unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    else:
        both = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    joined = both.join(least, "u")
    if large:
        out = joined.where(F.col("v") > F.col("u")).select(F.col("v").alias("u"), F.col("m").alias("v"))
    else:
        out = joined.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(least.select("u", F.col("m").alias("v")))
    return out.where(F.col("u") != F.col("v")).distinct()


def connected_components(edges: DataFrame, where: str, name: str = "cc", most: int = 40) -> DataFrame:
    """(u, label) for every vertex of edges(u, v); label is the least vertex of the component."""
    now = stored(edges.where(F.col("u") != F.col("v")).select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), f"{name}-0", where)
    seen = None
    for k in range(1, most):
        now = stored(_star(_star(now, True), False), f"{name}-{k}", where)
        mark = tuple(now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        if mark == seen:
            break
        seen = mark
    else:
        raise RuntimeError("components did not settle")
    roots = now.select(F.col("v").alias("u")).distinct()
    return now.select("u", F.col("v").alias("label")).unionByName(roots.select("u", F.col("u").alias("label")))
