"""Checks of declared constraints against data, and proposals of keys and references."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from weft.schema.types import Schema


def constraint_violations(schema: Schema, tables: dict[str, DataFrame]) -> DataFrame:
    """One row per declared top-level key and reference: kind, what, violations."""
    out = []
    say = lambda p, fs: f"{'/'.join(p)}({','.join('/'.join(f) for f in fs)})"
    for k in schema.keys:
        if len(k.set_path) == 1:
            cols = [".".join(f) for f in k.fields]
            n = tables[k.set_path[0]].groupBy(*cols).count().where("count > 1").agg(F.count("*").alias("violations"))
            out.append(n.select(F.lit("key").alias("kind"), F.lit(say(k.set_path, k.fields)).alias("what"), "violations"))
    for r in schema.refs:
        if len(r.set_path) == 1 and r.context is None:
            left = tables[r.set_path[0]].select(*[F.col(".".join(f)).alias(f"k{i}") for i, f in enumerate(r.fields)]).dropna()
            right = tables[r.to[0]].select(*[F.col(".".join(f)).alias(f"k{i}") for i, f in enumerate(r.to_fields)]).distinct()
            n = left.join(right, [f"k{i}" for i in range(len(r.fields))], "left_anti").agg(F.count("*").alias("violations"))
            out.append(n.select(F.lit("ref").alias("kind"), F.lit(f"{say(r.set_path, r.fields)} -> {say(r.to, r.to_fields)}").alias("what"), "violations"))
    return reduce(DataFrame.unionByName, out)


def with_held_references(schema: Schema, tables: dict[str, DataFrame]) -> Schema:
    """The schema with those references between top sets that no row breaks."""
    only = Schema(schema.name, schema.root, refs=tuple(r for r in schema.refs if len(r.set_path) == 1 and r.context is None))
    if not only.refs:
        return schema
    # as constraint_violations names them: the rows that come to the driver are as many as the declared references
    broken = {r.what for r in constraint_violations(only, tables).where("violations > 0").collect()}
    say = lambda p, fs: f"{'/'.join(p)}({','.join('/'.join(f) for f in fs)})"
    kept = tuple(r for r in schema.refs if r not in only.refs or f"{say(r.set_path, r.fields)} -> {say(r.to, r.to_fields)}" not in broken)
    return Schema(schema.name, schema.root, schema.keys, kept, schema.types)


def key_candidates(tables: dict[str, DataFrame], columns: dict[str, list[str]]) -> DataFrame:
    """table, column, rows, values, is_key for single columns; an approximate count first would only prune, so counts are exact."""
    out = []
    for t, df in tables.items():
        cols = columns[t]
        counts = df.agg(F.count("*").alias("rows"), *[F.countDistinct(c).alias(c) for c in cols])
        out.append(counts.select("rows", F.explode(F.array(*[F.struct(F.lit(t).alias("table"), F.lit(c).alias("column"), F.col(c).alias("values")) for c in cols])).alias("x")).select("x.table", "x.column", "rows", "x.values", (F.col("rows") == F.col("x.values")).alias("is_key")))
    return reduce(DataFrame.unionByName, out)


def ref_candidates(tables: dict[str, DataFrame], pairs: list[tuple[str, str, str, str]]) -> DataFrame:
    """table, column, to_table, to_column, orphans (distinct values without a partner)."""
    out = []
    for t, c, u, d in pairs:
        left, right = tables[t].select(F.col(c).alias("v")).dropna().distinct(), tables[u].select(F.col(d).alias("v")).dropna().distinct()
        n = left.join(right, "v", "left_anti").agg(F.count("*").alias("orphans"))
        out.append(n.select(F.lit(t).alias("table"), F.lit(c).alias("column"), F.lit(u).alias("to_table"), F.lit(d).alias("to_column"), "orphans"))
    return reduce(DataFrame.unionByName, out)


def _plain(df: DataFrame) -> list[str]:
    return [f.name for f in df.schema if isinstance(f.dataType, T.StringType | T.IntegralType | T.DateType | T.TimestampType | T.TimestampNTZType)]


def discover_keys(tables: dict[str, DataFrame], within: float = 0.1) -> DataFrame:
    """table, column of all single columns whose values are all there and all different. An approximate count sorts out
    columns that are far from it (``within`` is more than three times its error); the rest is counted exactly."""
    out = []
    for t, df in tables.items():
        cols = _plain(df)
        if not cols:
            continue
        first = df.agg(F.count("*").alias("n"), *[F.approx_count_distinct(c, 0.03).alias(c) for c in cols]).first()
        likely = [c for c in cols if first[c] >= (1 - within) * first["n"]]
        for c in likely:
            counts = df.agg(F.count("*").alias("n"), F.count_distinct(c).alias("d"))
            out.append(counts.where("n = d and n > 0").select(F.lit(t).alias("table"), F.lit(c).alias("column")))
    return reduce(DataFrame.unionByName, out)


def discover_refs(tables: dict[str, DataFrame], keys: list[tuple[str, str]]) -> DataFrame:
    """table, column, to_table, to_column of all single columns of other tables whose values are all among those of a key, of the
    same type: inclusions that hold in the data; whether they mean a reference is for the user to say. A range of
    values outside the key's sorts out most pairs from two aggregates; the rest is joined."""
    ends = {}
    for t, df in tables.items():
        cols = _plain(df)
        got = df.agg(*[F.min(c).alias(f"lo_{c}") for c in cols], *[F.max(c).alias(f"hi_{c}") for c in cols]).first() if cols else None
        for c in cols:
            ends[t, c] = (df.schema[c].dataType, got[f"lo_{c}"], got[f"hi_{c}"])
    out = []
    for u, d in keys:
        kind, low, high = ends[u, d]
        for (t, c), (other, lo, hi) in ends.items():
            if t != u and other == kind and lo is not None and low is not None and low <= lo and hi <= high:
                left, right = tables[t].select(F.col(c).alias("v")).dropna().distinct(), tables[u].select(F.col(d).alias("v"))
                n = left.join(right, "v", "left_anti").agg(F.count("*").alias("orphans")).where("orphans = 0")
                out.append(n.select(F.lit(t).alias("table"), F.lit(c).alias("column"), F.lit(u).alias("to_table"), F.lit(d).alias("to_column")))
    return reduce(DataFrame.unionByName, out)
