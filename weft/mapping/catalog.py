"""DataFrame twins of the metadata algorithms, for catalogs too large for one process: order, skeletons, coverage, redundancy.

Tableaux whose sets repeat need a search for an injective map and are left to the driver form; for the
others, one fits into another exactly if its sets and conditions are among the other's.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from weft.mapping.session import Correspondence
from weft.mapping.tableau import Tableau
from weft.schema.types import Schema


def tableau_catalog(spark: SparkSession, tableaux: list[Tableau]) -> DataFrame:
    """tableau, parts (texts of its sets and conditions), sets, size."""
    rows = []
    for k, t in enumerate(tableaux):
        if not t.plain():
            raise ValueError(f"tableau {k} repeats a set")
        sets = ["/".join(v.set_path) for v in t.vars]
        conds = [" = ".join(sorted((f"{sets[c.left]}.{'/'.join(c.left_field)}", f"{sets[c.right]}.{'/'.join(c.right_field)}"))) for c in t.conds]
        rows.append((k, sorted({*sets, *conds}), sets, len({*sets, *conds})))
    return spark.createDataFrame(rows, "tableau int, parts array<string>, sets array<string>, size int")


def order(catalog: DataFrame) -> DataFrame:
    """(low, high): low fits into high. A join on common parts and a count, so pairs without common parts are never made."""
    low = catalog.select(F.col("tableau").alias("low"), F.col("size").alias("n"), F.explode("parts").alias("part"))
    high = catalog.select(F.col("tableau").alias("high"), F.explode("parts").alias("part"))
    return low.join(high, "part").groupBy("low", "high", "n").agg(F.count("*").alias("common")).where("common = n").select("low", "high")


def coverage(source: DataFrame, target: DataFrame, corrs: list[Correspondence], source_schema: Schema, target_schema: Schema) -> DataFrame:
    """(s, t, covered) of the pairs that cover a correspondence."""
    spark = source.sparkSession
    ends = spark.createDataFrame([(c.id, "/".join(source_schema.set_of(c.src)), "/".join(target_schema.set_of(c.tgt))) for c in corrs], "id string, src string, tgt string")
    left = source.select(F.col("tableau").alias("s"), F.explode("sets").alias("src")).distinct()
    right = target.select(F.col("tableau").alias("t"), F.explode("sets").alias("tgt")).distinct()
    return ends.join(left, "src").join(right, "tgt").groupBy("s", "t").agg(F.array_sort(F.collect_set("id")).alias("covered"))


def non_redundant(covered: DataFrame, order_s: DataFrame, order_t: DataFrame) -> DataFrame:
    """Pairs without another pair below them in both orders that covers the same; of mutual ones, the least."""
    other = covered.select(F.col("s").alias("s2"), F.col("t").alias("t2"), "covered")
    pairs = covered.join(other, "covered").where("s != s2 or t != t2")
    under = pairs.join(order_s.select(F.col("low").alias("s2"), F.col("high").alias("s")), ["s2", "s"]).join(order_t.select(F.col("low").alias("t2"), F.col("high").alias("t")), ["t2", "t"])
    back_s, back_t = order_s.select(F.col("low").alias("s"), F.col("high").alias("s2"), F.lit(1).alias("bs")), order_t.select(F.col("low").alias("t"), F.col("high").alias("t2"), F.lit(1).alias("bt"))
    mutual = F.col("bs").isNotNull() & F.col("bt").isNotNull()
    worse = under.join(back_s, ["s", "s2"], "left").join(back_t, ["t", "t2"], "left").where(~mutual | (F.struct("s2", "t2") < F.struct("s", "t")))
    return covered.join(worse.select("s", "t").distinct(), ["s", "t"], "left_anti")
