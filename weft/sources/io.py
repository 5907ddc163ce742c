"""Sources and sinks: Parquet, JSON, CSV, ORC, XML and JDBC by options; nested targets as Parquet, XML, JSON or shredded tables."""

from __future__ import annotations

import json
import os
import re
import tempfile
import uuid
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from weft.schema.types import Path

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def tables(spark: SparkSession, sf_dir: str, *names: str) -> dict[str, DataFrame]:
    return {n: spark.read.parquet(f"{sf_dir}/{n}.parquet") for n in names or TABLES}


def shared_folder(spark: SparkSession, name: str) -> str:
    """A new folder that all executors share, below the checkpoint folder that the cluster names; a temporary one only where
    none is named and all runs in one process, as in tests."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not re.fullmatch(r"local(\[[^\]]*\])?", spark.conf.get("spark.master", "")):
            raise RuntimeError("name a folder that all executors share in spark.checkpoint.dir")
        root = "file://" + os.path.join(tempfile.gettempdir(), "weft-checkpoints")
    return f"{root.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def as_of(left: DataFrame, right: DataFrame, keys: list[str], left_time: str, right_time: str, right_columns: list[str]) -> DataFrame:
    """Each left row with the right row of its keys that is the latest not after it (nulls if there is none). Both sides
    are one table that is sorted by time within the keys, so no pairs are made; a right row of the same time counts as
    before. Right rows of one key and time are told apart by their columns, the greatest is the latest."""
    a = left.select(F.lit(1).alias("_side"), F.col(left_time).alias("_time"), F.struct(*left.columns).alias("_left"), *keys, F.lit(None).alias("_right"))
    row = F.struct(*right_columns)
    b = right.select(F.lit(0).alias("_side"), F.col(right_time).alias("_time"), F.lit(None).alias("_left"), *keys, row.alias("_right"))
    both = a.withColumn("_right", F.lit(None).cast(b.schema["_right"].dataType)).unionByName(b.withColumn("_left", F.lit(None).cast(a.schema["_left"].dataType)))
    span = Window.partitionBy(*keys).orderBy("_time", "_side", "_right").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn("_right", F.last("_right", ignorenulls=True).over(span)).where("_side = 1").select("_left.*", *[F.col(f"_right.`{c}`").alias(c) for c in right_columns])


def explode_paths(df: DataFrame, keep: list[str]) -> DataFrame:
    """keep, path, value: one row for each leaf value of a nested table, with the path of names that leads to it."""
    out = []

    def walk(rows: DataFrame, kind: T.DataType, at: str, names: tuple[str, ...]) -> None:
        if isinstance(kind, T.StructType):
            for f in kind.fields:
                if names or f.name not in keep:
                    walk(rows, f.dataType, f"{at}.`{f.name}`" if at else f"`{f.name}`", (*names, f.name))
        elif isinstance(kind, T.ArrayType):
            n = f"e{len(names)}"
            walk(rows.select(*keep, F.explode(at).alias(n)), kind.elementType, n, names)
        else:
            out.append(rows.select(*keep, F.lit("/".join(names)).alias("path"), F.col(at).cast("string").alias("value")))

    walk(df, df.schema, "", ())
    return reduce(DataFrame.unionByName, out)


def read(spark: SparkSession, kind: str, where: str, schema: str | T.StructType | None = None, **options) -> DataFrame:
    """kind: parquet, orc, csv, json, xml, text; jdbc takes the table as ``where``. A schema avoids a pass to infer it."""
    reader = spark.read.format(kind).options(**options)
    if schema is not None:
        reader = reader.schema(schema)
    return reader.option("dbtable", where).load() if kind == "jdbc" else reader.load(where)


def json_leaf(df: DataFrame, column: str, schema: str) -> DataFrame:
    """Parse a JSON text column with a declared type."""
    return df.withColumn(column, F.from_json(column, schema))


def to_xml_text(df: DataFrame, row_tag: str) -> DataFrame:
    """One XML text for each element."""
    return df.select(F.to_xml(F.struct(*df.columns), {"rowTag": row_tag}).alias("xml"))


def from_xml_text(df: DataFrame, schema: T.StructType | str, row_tag: str) -> DataFrame:
    kind = schema if isinstance(schema, str) else schema.json()
    return df.select(F.from_xml("xml", kind, {"rowTag": row_tag}).alias("e")).select("e.*")


def write_target(df: DataFrame, where: str, form: str = "parquet", row_tag: str = "row", root_tag: str = "rows", partition_by: list[str] | None = None) -> None:
    writer = df.write.mode("overwrite")
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    if form == "xml":
        writer.format("xml").option("rowTag", row_tag).option("rootTag", root_tag).save(where)
    else:
        writer.format(form).save(where)


def write_shredded(blocks: dict[Path, DataFrame], where: str, buckets: int = 0) -> None:
    """One table for each set, keyed by set identifiers; with buckets, tables that later joins on identifiers need not shuffle."""
    for p, df in blocks.items():
        if buckets:
            key = "member_of" if "member_of" in df.columns else next(c for c in df.columns if c.startswith("s__"))
            df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).option("path", f"{where}/{'.'.join(p)}").saveAsTable("_".join(p))
        else:
            df.write.mode("overwrite").parquet(f"{where}/{'.'.join(p)}")


def save_state(session, where: str) -> None:
    with open(where, "w") as f:
        json.dump(json.loads(session.to_json()), f, indent=1)
