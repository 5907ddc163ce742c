"""User-facing exchange calls, catalog twins, rules."""

from pyspark.sql import functions as F

from tests.test_metadata import corrs, relational
from weft.mapping import catalog as M
from weft.mapping.session import Correspondence, Session
from weft.measure.runtime import same_set
from weft.operators.exchange import choose_strategy, compare_choices, inspect, largest_group, materialize, migrate, preview, reads
from weft.operators.target import deep_union, fused, shred
from weft.plans.graph import build_graph
from weft.schema.types import Schema, path, record, set_of
from weft.sources.io import json_leaf, read
from weft.streaming.exchange import deduplicated, windowed_counts
from weft.workloads import fixtures as X

ORDER = path("order")


def test_materialize_forms(spark, tmp_path):
    s, t = X.orders_with_items(spark, "/root/testdata/sf0.001")
    want = fused(s.mappings(), ORDER, t)
    for form in ("parquet", "json"):
        assert materialize(s.mappings(), ORDER, t, f"{tmp_path}/{form}", form) == form
        back = read(spark, form, f"{tmp_path}/{form}", want.schema)
        assert same_set(back.withColumn("item", F.array_sort("item")), want)
    assert materialize(s.mappings(), ORDER, t, f"{tmp_path}/limited", row_limit=3) == "shredded"
    assert spark.read.parquet(f"{tmp_path}/limited/order.item").count() == 5942
    assert choose_strategy(s.mappings(), ORDER) == "fused"
    g = build_graph(s.mappings(), ORDER)
    assert largest_group(g, shred(g, t)) >= 7
    assert reads(s.mappings())["lineitem"] == {("l_orderkey",), ("l_partkey",)}
    assert "make y0 in order" in inspect(s.mappings(), ORDER) and preview(s.mappings()[0], t, 3).count() == 3


def test_strategies_agree_on_four_mappings(spark):
    s, t = X.sales(spark, "/root/testdata/sf0.001")
    a, b = deep_union(s.mappings(), ORDER, t), fused(s.mappings(), ORDER, t)
    assert same_set(a, b)
    assert choose_strategy(s.mappings(), ORDER) == "fused" or choose_strategy(s.mappings(), ORDER) == "blocks"


def test_implied_blocks_are_left_out(spark):
    s, t = X.sales(spark, "/root/testdata/sf0.001", composite=True)
    g = build_graph(s.mappings(), ORDER)
    assert sum(len(m.t.vars) for m in g.mappings) - len(g.implied()) == 4  # one block a set
    trusted = shred(g, t, trust_keys=True)
    plain = shred(g, t)
    assert all(same_set(trusted[p], plain[p]) for p in plain)


def test_catalog_twin(spark):
    source = relational(True)
    s = Session(source, X.SALES)
    pairs = corrs(X.HEADER + X.PARTS + X.SUPPLIERS + X.LINES)
    s.apply(pairs)
    cats = [M.tableau_catalog(spark, o.tableaux) for o in s.sides]
    orders = [M.order(c) for c in cats]
    for o, df in zip(s.sides, orders, strict=True):
        n = range(len(o.tableaux))
        assert {(r.low, r.high) for r in df.collect()} == {(i, j) for i in n for j in n if o.is_below(i, j)}
    cover = M.coverage(*cats, pairs, s.source, s.target)
    assert {(r.s, r.t): frozenset(r.covered) for r in cover.collect()} == {(k.s, k.t): k.covered for k in s.candidates()}
    assert {(r.s, r.t) for r in M.non_redundant(cover, *orders).collect()} == {(k.s, k.t) for k in s.skeletons()}


def test_choices_and_migration(spark):
    s, t = X.trade(spark, "/root/testdata/sf0.001")
    k = max(s.skeletons(), key=lambda k: len(k.covered))
    got = {s.corrs[r.correspondence].tgt[-1]: r.agree for r in compare_choices(s, k, t).collect()}
    assert got == {"nation": 235, "region": 1129}
    old = Schema("old", record(p=set_of(a="int", b="int")))
    new = Schema("new", record(p=set_of(a="int", c="int")))
    df = spark.createDataFrame([(1, 2), (1, 2), (3, None)], "a int, b int")
    out = migrate(old, new, {"p": df}, ("p",), {path("p/b"): path("p/c")})
    assert sorted((r.a, r.c or 0) for r in out.collect()) == [(1, 2), (3, 0)]


def test_stream_helpers(spark, tmp_path):
    rows = [(1, "2024-01-01 00:00:00", 1, "a", 1.0), (1, "2024-01-01 00:00:00", 1, "a", 1.0), (2, "2024-01-01 10:00:00", 1, "a", 2.0), (3, "2024-01-03 00:00:00", 1, "b", 1.0)]
    df = spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string, value double").withColumn("ts", F.col("ts").cast("timestamp_ntz"))
    df.write.parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema(df.schema).parquet(f"{tmp_path}/in")
    for name, df, mode, want in (("counts", windowed_counts(stream), "append", {("a", 3)}), ("firsts", deduplicated(stream, ["event_id"]), "append", {("a", 2), ("b", 1)})):
        q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
        q.awaitTermination()
        n = F.sum("n") if name == "counts" else F.count("*")
        assert {(r.event_type, r.n) for r in spark.table(name).groupBy("event_type").agg(n.alias("n")).collect()} == want
    one = json_leaf(spark.createDataFrame([('{"k": 3}',)], "props string"), "props", "k int").first()
    assert one.props.k == 3


def test_functions_of_several_leaves(spark):
    from weft.schema.loaders import load_relational

    t = {"r": spark.createDataFrame([("a", "b")], "x string, y string")}
    s = Session(load_relational("s", t), Schema("t", record(o=set_of(z="string"))))
    s.apply([Correspondence("1", path("r/x"), path("o/z"), "concat({0}, '-', {1})", (path("r/y"),))])
    assert deep_union(s.mappings(), ("o",), t).first().z == "a-b"
    again = Session(s.source, s.target)
    again.load_json(s.to_json())
    assert again.skeletons() == s.skeletons()
