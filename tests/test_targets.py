"""Target construction on hand-made rows: merging, traps with nulls, plans, emitters, streams."""

import pytest
from pyspark.sql import functions as F

from weft.functions.skolem import skolem
from weft.mapping.session import Correspondence, Session
from weft.measure.runtime import plan, same_set
from weft.operators.target import deep_union, deep_union_instances, fused, nested_basic, nested_distinct, orphans, shred
from weft.plans.emit import run_sql, script
from weft.plans.graph import build_graph
from weft.plans.rules import drop_total_references
from weft.schema.loaders import load_relational
from weft.schema.types import Key, Ref, Schema, path, record, set_of
from weft.workloads import catalog
from weft.workloads import fixtures as X

TARGET = Schema("target", record(order=set_of(oid="string", item=set_of(iid="string"))))


def feeds(spark, *rows):
    t = {f"feed{k}": spark.createDataFrame(r, "o string, i string") for k, r in enumerate(rows)}
    s = Session(load_relational("source", t), TARGET)
    s.apply([Correspondence(f"{f}{a}", path(f"{f}/{a}"), path(b)) for f in t for a, b in (("o", "order/oid"), ("i", "order/item/iid"))])
    return s, t


def flat(df):
    return sorted((r.oid or "", sorted(i.iid for i in r["item"])) for r in df.collect())


def test_worked_example(spark):
    s, t = feeds(spark, [("o1", "i1"), ("o1", "i2")], [("o1", "i3")])
    first = next(m for m in s.mappings() if len(m.t.vars) == 2)
    assert flat(nested_basic(first, t)) == [("o1", ["i1", "i2"])] * 2
    assert flat(nested_distinct(first, t)) == [("o1", ["i1", "i2"])]
    want = [("o1", ["i1", "i2", "i3"])]
    assert flat(deep_union(s.mappings(), ("order",), t)) == want == flat(fused(s.mappings(), ("order",), t)) == flat(run_sql(spark, s.mappings(), ("order",), t))


def test_nulls_and_ambiguous_texts_stay_apart(spark):
    rows = [(None, "a"), (None, "b"), ("", "a"), ("x", None), ("ab", "c"), ("a", "bc")]
    s, t = feeds(spark, rows)
    for f in (deep_union, fused):
        got = {(r.oid, tuple(sorted(i.iid or "-" for i in r["item"]))) for r in f(s.mappings(), ("order",), t).collect()}
        assert got == {(None, ("a", "b")), ("", ("a",)), ("x", ("-",)), ("ab", ("c",)), ("a", ("bc",))}


def test_deep_union_laws(spark):
    s, t = feeds(spark, [("o1", "i1"), ("o2", "i1")], [("o1", "i3")])
    a, b = (deep_union([m for m in s.mappings() if m.s.of == (f,)], ("order",), t) for f in t)
    u = lambda *xs: deep_union_instances(TARGET, ("order",), list(xs))
    assert same_set(u(a, a), a) and same_set(u(a, b), u(b, a)) and same_set(u(u(a, b), a), u(a, b))
    assert same_set(u(a, b), deep_union(s.mappings(), ("order",), t))


def test_empty_tables_and_childless_parents(spark):
    s, t = feeds(spark, [], [])
    assert deep_union(s.mappings(), ("order",), t).count() == 0 == fused(s.mappings(), ("order",), t).count()
    tables = {"p": spark.createDataFrame([(1,), (2,)], "k int"), "c": spark.createDataFrame([(1, 5)], "k int, v int")}
    source = load_relational("source", tables, [Key(("p",), (("k",),))], [Ref(("c",), (("k",),), ("p",), (("k",),))])
    target = Schema("t", record(p=set_of(k="int", c=set_of(v="int"))))
    s = Session(source, target)
    s.apply([Correspondence("1", path("p/k"), path("p/k")), Correspondence("2", path("c/v"), path("p/c/v"))])
    for f in (deep_union, fused):
        assert sorted((r.k, [x.v for x in r.c]) for r in f(s.mappings(), ("p",), tables).collect()) == [(1, [5]), (2, [])]
    g = build_graph(s.mappings(), ("p",))
    assert orphans(g, shred(g, tables)).first().orphans == 0


def test_filters_functions_and_total_references(spark):
    tables = {"p": spark.createDataFrame([(1, "a"), (2, "b")], "k int, n string"), "c": spark.createDataFrame([(1, 5), (2, 7)], "k int, v int")}
    source = load_relational("source", tables, [Key(("p",), (("k",),))], [Ref(("c",), (("k",),), ("p",), (("k",),), total=True)])
    target = Schema("t", record(row=set_of(v="int")))
    s = Session(source, target)
    s.apply([Correspondence("1", path("c/v"), path("row/v"), "{0} * 10", when="{x0.v} > 5")])
    (m,) = s.mappings()
    assert len(m.s.vars) == 2 and len(drop_total_references(m).s.vars) == 1
    for eliminate in (False, True):
        assert [r.v for r in deep_union([m], ("row",), tables, eliminate=eliminate).collect()] == [70]


def test_skolem_encodings(spark):
    df = spark.createDataFrame([("ab", "c"), ("a", "bc"), (None, "abc"), ("", "abc")], "x string, y string")
    for encoding, n in (("digest", 4), ("binary", 4), ("term", 4), ("bare", 1)):
        assert df.select(skolem("f", [F.col("x"), F.col("y")], encoding).alias("s")).where("s is not null").distinct().count() == n
    assert df.select(skolem("f", [F.col("y")]) == skolem("g", [F.col("y")])).distinct().first()[0] is False


def test_plans(spark, sf):
    s, t = X.orders_with_items(spark, sf)
    settings = {"spark.sql.adaptive.enabled": "false", "spark.sql.autoBroadcastJoinThreshold": "-1"}
    before = {k: spark.conf.get(k) for k in settings}
    for k, v in settings.items():
        spark.conf.set(k, v)
    try:
        one, two = plan(fused(s.mappings(), ("order",), t)), plan(deep_union(s.mappings(), ("order",), t))
        assert one["Exchange hashpartitioning"] < two["Exchange hashpartitioning"]
        assert not any(p[k] for p in (one, two) for k in ("BroadcastNestedLoopJoin", "CartesianProduct", "BatchEvalPython", "ArrowEvalPython", "MapInArrow"))
        text = catalog.queries()["virtual_filter"](spark, sf)._jdf.queryExecution().executedPlan().toString()
        assert "LessThan(l_orderkey,1000)" in text and "ReadSchema: struct<l_orderkey:bigint,l_partkey:bigint>" in text
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)


def test_scripts(spark):
    from weft.plans.xquery import Script

    s, t = feeds(spark, [("o1", "i1"), ("o1", "i2"), ("o<2", "a&b"), ("o3", None)])
    rows = {n: [r.asDict() for r in df.collect()] for n, df in t.items()}
    first = [m for m in s.mappings() if len(m.t.vars) == 2]
    text = script(first, ("order",), "xquery")
    assert "where deep-equal($x0/o/text(), $x0L1/o/text())" in text
    made = sorted((e.text("oid"), sorted(str(i.text("iid")) for i in e["item"])) for e in Script(text).run(rows))
    assert made == sorted((r.oid, sorted(str(i.iid) for i in r["item"])) for r in nested_basic(first[0], t).collect())
    xml = sorted(r.xml for r in run_sql(spark, s.mappings(), ("order",), t, "sql_xml").collect())
    assert xml == sorted(["<order><oid>o1</oid><item><iid>i1</iid></item><item><iid>i2</iid></item></order>", "<order><oid>o3</oid><item></item></order>", "<order><oid>o&lt;2</oid><item><iid>a&amp;b</iid></item></order>"])
    assert {r.o for r in run_sql(spark, X.session(s.source, Schema("flat", record(p=set_of(o="string"))), [("feed0/o", "p/o")]).mappings(), ("p",), t, "flat_sql").collect()} == {"o1", "o<2", "o3"}


def test_contradicting_rows_of_a_key_are_not_mixed(spark):
    from weft.operators.target import _merged_by_key, key_conflicts

    rows = [(1, "a", None, 5), (1, None, "b", None), (2, "a", "z", 1), (2, "c", "b", None), (3, None, None, None)]
    t = {"r": spark.createDataFrame(rows, "k int, x string, y string, z int")}
    target = Schema("t", record(e=set_of(k="int", x="string", y="string", z="int")), [Key(("e",), (("k",),))])
    s = X.session(load_relational("s", t), target, [(f"r/{c}", f"e/{c}") for c in "kxyz"])
    g = build_graph(s.mappings(), ("e",))
    blocks = shred(g, t, by_key=True)
    got = {r.a__k: (r.a__x, r.a__y, r.a__z) for r in _merged_by_key(g, blocks)[("e",)].collect()}
    assert got == {1: ("a", "b", 5), 2: ("a", "z", 1), 3: (None, None, None)}
    assert key_conflicts(g, blocks).first().conflicts == 1


def test_patterns_without_a_condition_are_refused(spark):
    from weft.mapping.tableau import Cond, custom_tableau
    from weft.operators.source_join import tableau_df

    t = {"a": spark.range(3).selectExpr("id as x"), "b": spark.range(4).selectExpr("id as y")}
    source = load_relational("s", t)
    loose = custom_tableau(source, [("a",), ("b",)], [])
    with pytest.raises(ValueError, match="no condition joins"):
        tableau_df(loose, t, {0: {("x",)}, 1: {("y",)}})
    assert tableau_df(loose, t, {0: {("x",)}, 1: {("y",)}}, cross=True).count() == 12
    assert tableau_df(custom_tableau(source, [("a",), ("b",)], [], "{x0.x} < {x1.y}"), t, {0: {("x",)}}).count() == 6
    left = custom_tableau(source, [("b",), ("a",)], [Cond(0, ("y",), 1, ("x",))])
    assert sorted(str(r.x1__x) for r in tableau_df(left, t, {1: {("x",)}}, how={1: "left"}).collect()) == ["0", "1", "2", "None"]


ORACLES = ["deep_union_zeros", "fused_zeros", "xml_two_mappings", "nested_mappings", "mapping_predicates", "adapted_orders", "migrated_customers", "mapping_edited", "events_as_of_orders", "paths_of_orders", "keyed_conflicts", "key_discovery", "ref_discovery", "meta_properties", "meta_hybrid_counts", "deep_union_orders", "fused_feeds", "deep_union_two_mappings", "fused_four_mappings", "shred_line_block", "nested_regions_l5", "mapping_default_choice", "virtual_unnest", "optional_labels_keyed", "compose_direct", "stream_exchange_final", "xml_roundtrip"]


@pytest.mark.parametrize("name", ORACLES)
def test_oracles(spark, name):
    import duckdb

    d = "/root/testdata/sf0.001"
    c = duckdb.connect()
    for t in X.tables(spark, d):
        c.execute(f"create view {t} as select * from '{d}/{t}.parquet'")
    df = catalog.queries()[name](spark, d)
    cols = sorted(df.columns)
    said = c.execute(catalog.oracle_sql()[name])
    at = [[x[0] for x in said.description].index(k) for k in cols]
    assert sorted(str(tuple(r)) for r in df.select(*cols).collect()) == sorted(str(tuple(r[k] for k in at)) for r in said.fetchall())
