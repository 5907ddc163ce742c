"""Nested targets that are too large for a row, read level by level."""

import pytest
from pyspark.sql import functions as F

from weft.mapping.logical import build_mapping, interpretations
from weft.operators.exchange import targets_of_readings
from weft.operators.source_join import tableau_df
from weft.operators.target import deep_union
from weft.operators.virtual import flat_elements, sizes
from weft.mapping.tableau import tableau_of
from weft.plans.graph import build_graph
from weft.schema.loaders import load_relational
from weft.schema.types import Atom, Key, Record, Ref, Schema, SetOf, path, record, set_of
from weft.workloads import catalog
from weft.workloads import fixtures as X

P, C, D = path("p"), path("p/c"), path("p/c/d")


def tree(spark):
    """Parents (two of equal values), children with a null and a repeated row, grandchildren; some without any below."""
    t = {
        "p": spark.createDataFrame([(1, "a"), (2, "a"), (3, "b"), (4, None)], "k int, n string"),
        "c": spark.createDataFrame([(10, 1, "x"), (11, 2, "x"), (12, 2, None), (13, 4, "x"), (14, 9, "lost")], "k int, p int, n string"),
        "d": spark.createDataFrame([(10, 0.0), (10, -0.0), (11, 1.5), (12, None), (12, None), (14, 3.0), (None, 4.0)], "c int, v double"),
    }
    one = lambda x: ((x,),)
    source = load_relational("s", t, [Key(P, one("k")), Key(("c",), one("k"))], [Ref(("c",), one("p"), ("p",), one("k")), Ref(("d",), one("c"), ("c",), one("k"))])
    target = Schema("t", record(p=set_of(n="string", c=set_of(n="string", d=set_of(v="double")))))
    return X.session(source, target, [("p/n", "p/n"), ("c/n", "p/c/n"), ("d/v", "p/c/d/v")]), t


def test_levels_agree_with_arrays(spark):
    s, t = tree(spark)
    g, nested = build_graph(s.mappings(), P), deep_union(s.mappings(), P, t)
    lines = F.aggregate("c", F.lit(0), lambda a, x: a + F.size(x.d))
    want = sorted(map(str, nested.select("n", F.size("c"), lines).collect()))
    assert len(want) == 3
    got = sizes(g, P, t, [C, D]).select("p__n", F.col("n__c").cast("int"), F.col("n__d").cast("int")).collect()
    assert sorted(str(tuple(r)) for r in got) == sorted(str(tuple(r)) for r in nested.select("n", F.size("c"), lines).collect()) == ["('a', 2, 3)", "('b', 0, 0)", "(None, 1, 0)"]
    flat = nested.select("n", F.explode("c").alias("c")).select("n", F.col("c.n").alias("c"), F.explode("c.d.v").alias("v"))
    assert sorted(map(str, map(tuple, flat_elements(g, D, t).collect()))) == sorted(map(str, map(tuple, flat.collect()))) == ["('a', 'x', 0.0)", "('a', 'x', 1.5)", "('a', None, None)"]


@pytest.mark.parametrize("name", ["nested_regions_l5", "nested_regions_l2", "nested_nation_parties", "nested_regions_l4"])
def test_region_queries_build_no_arrays(spark, name):
    """Before, all that a region holds became one row."""
    text = catalog.queries()[name](spark, "/root/testdata/sf0.001")._jdf.queryExecution().optimizedPlan().toString()
    assert "collect_set" not in text and "explode" not in text


def test_references_are_joined_from_their_ends(spark):
    """What is referred to is joined before what refers to it: before, the first table's rows were moved once for each join."""
    s, t = tree(spark)
    df = tableau_df(tableau_of(s.source, ("d",)), t, {0: {("v",)}, 1: {("n",)}, 2: {("n",)}})
    assert sorted((r.x0__v, r.x1__n, r.x2__n) for r in df.where("x0__v is not null").collect()) == [(0.0, "x", "a"), (0.0, "x", "a"), (1.5, "x", "a")]
    text = df._jdf.queryExecution().analyzed().toString()
    assert text.count("Join Inner") == 2 and "+- Join Inner" in text and ":- Join Inner" not in text  # the inner join is the right side


SALES_QUERIES = ["skolem_keyref_closed", "mapping_choices_equal", "deep_union_four_mappings", "fused_four_mappings", "shred_orphans"]


@pytest.mark.parametrize("name", SALES_QUERIES)
def test_the_pattern_of_lines_is_joined_once(spark, name):
    """Before, each block, and each reading of a mapping, read the lines anew for three of the pattern's sources."""
    text = catalog.queries()[name](spark, "/root/testdata/sf0.001")._jdf.queryExecution().optimizedPlan().toString()
    assert text.count("Relation [l_orderkey") <= 4


def test_orphans_of_repeated_rows_are_counted_once(spark):
    """Blocks need not be distinct: before, each repeated orphan counted."""
    from weft.operators.target import orphans

    s, _ = tree(spark)
    g = build_graph(s.mappings(), P)
    blocks = {P: spark.createDataFrame([("a", "1"), ("b", "2")], "a__n string, s__c string"), C: spark.createDataFrame([("1", "x", "5"), ("9", "x", "6"), ("9", "x", "6"), ("9", None, "7")], "member_of string, a__n string, s__d string")}
    assert orphans(g, blocks).collect() == [("p/c", 2)]


def test_all_readings_of_a_mapping_are_built(spark, tmp_path):
    """Two orders of one key that differ in status and date. Before, three of the 32 readings were compared, which give the same
    target; the 16 that take status and date from different variables give two elements more."""
    for n in ("part", "supplier"):
        spark.read.parquet(f"/root/testdata/sf0.001/{n}.parquet").write.parquet(f"{tmp_path}/{n}.parquet")
    orders, line = (spark.read.parquet(f"/root/testdata/sf0.001/{n}.parquet") for n in ("orders", "lineitem"))
    few = [r[0] for r in line.select("l_orderkey").distinct().orderBy("l_orderkey").limit(3).collect()]
    again = orders.where(F.col("o_orderkey") == few[0]).withColumn("o_orderstatus", F.lit("new")).withColumn("o_orderdate", F.col("o_orderdate") + F.expr("interval 1 day"))
    orders.where(F.col("o_orderkey").isin(few)).unionByName(again).write.parquet(f"{tmp_path}/orders.parquet")
    line.where(F.col("l_orderkey").isin(few)).write.parquet(f"{tmp_path}/lineitem.parquet")
    assert tuple(catalog.queries()["mapping_choices_equal"](spark, str(tmp_path)).first()) == (4, 16 * 16 * 2)


def test_parts_of_readings_make_up_their_targets(spark, tmp_path):
    """Rows on which readings agree, rows on which they don't (by a null, and by a zero's sign in an invented value, too), and
    rows of the first kind in elements that get rows of the second."""
    t = {
        "o": spark.createDataFrame([(1, "a", 1.0), (2, "b", 2.0), (3, "c", 0.0), (4, "c", -0.0), (5, None, 5.0), (6, "f", None), (7, "g", 7.0)], "k int, n string, w double"),
        "f": spark.createDataFrame([(1, 1, "p"), (1, 2, "q"), (2, 2, "r"), (3, 3, "s"), (3, 4, "t"), (5, 5, "u"), (5, 6, "v"), (6, 6, None), (6, 6, "w"), (1, None, "x"), (7, 7, "y"), (7, 7, "z")], "a int, b int, v string"),
    }
    one = lambda x: ((x,),)
    source = load_relational("s", t, [Key(("o",), one("k"))], [Ref(("f",), one("a"), ("o",), one("k")), Ref(("f",), one("b"), ("o",), one("k"))])
    target = Schema("t", Record((("p", SetOf(Record((("n", Atom()), ("w", Atom("double")), ("c", SetOf(Record((("v", Atom()), ("id", Atom(required=True)))))))))),)))
    s = X.session(source, target, [("o/n", "p/n"), ("o/w", "p/w"), ("f/v", "p/c/v")])
    k = max(s.skeletons(), key=lambda k: len(k.covered))
    readings = [build_mapping(s, k, c) for c in interpretations(s, k)]
    assert len(readings) == 4
    parts = [(n, sorted(map(str, df.collect()))) for df, n in targets_of_readings(readings, P, t, f"file://{tmp_path}")]
    assert [n for n, _ in parts] == [None, 0, 1, 2, 3] and parts[0][1]
    wants = [sorted(map(str, deep_union([m], P, t).collect())) for m in readings]
    assert all(sorted(parts[0][1] + parts[n + 1][1]) == want for n, want in enumerate(wants)) and len(set(map(str, wants))) == 4

    alone = t | {"f": t["f"].where("a = b")}
    (df, n), *rest = targets_of_readings(readings, P, alone, f"file://{tmp_path}/alone")
    assert n is None and not rest and sorted(map(str, df.collect())) == sorted(map(str, deep_union(readings[3:], P, alone).collect()))
