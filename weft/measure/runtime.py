"""Costs of target construction: wall time, exchanges in the plan, duplication, group sizes, equality of results."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def run(df: DataFrame) -> dict[str, float]:
    t = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return {"seconds": time.perf_counter() - t} | plan(df)


def plan(df: DataFrame) -> dict[str, int]:
    text = df._jdf.queryExecution().executedPlan().toString().split("== Initial Plan ==")[0]
    return {k: sum(k in line for line in text.splitlines()) for k in ("Exchange hashpartitioning", "ReusedExchange", "BroadcastExchange", "SortMergeJoin", "BroadcastNestedLoopJoin", "CartesianProduct", "MapInArrow", "BatchEvalPython", "ArrowEvalPython")}


def same_set(a: DataFrame, b: DataFrame) -> bool:
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def duplication(df: DataFrame, child: str) -> DataFrame:
    """parents, distinct_parents, items, of a nested target."""
    return df.agg(F.count("*").alias("parents"), F.countDistinct(F.struct(*df.columns)).alias("distinct_parents"), F.sum(F.size(child)).alias("items"))


def group_sizes(df: DataFrame, keys: list[str]) -> DataFrame:
    """How large the arrays of an assembly would be: groups, largest, 99th percentile (profile before collecting)."""
    return df.groupBy(*keys).agg(F.count("*").alias("n")).agg(F.count("*").alias("groups"), F.max("n").alias("largest"), F.expr("percentile_approx(n, 0.99)").alias("p99"))
