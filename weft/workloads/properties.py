"""More registered queries: back ends, edited, nested, adapted and evolved mappings on the given tables, discovery, and the
definitions of the metadata algorithms as properties that must hold (one row for each, recomputed by other means)."""

from __future__ import annotations

import random
from functools import reduce
from itertools import permutations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from weft.functions.skolem import skolem
from weft.mapping.logical import adapt, build_mapping, interpretations, nest
from weft.mapping.session import Correspondence, Session, is_sub_skeleton, suggest
from weft.mapping.tableau import Cond, Limits, TableauOrder, all_tableaux, bits, custom_tableau, is_sub, parse_tableau, tableau_of
from weft.measure import metadata
from weft.measure.runtime import plan, run, same_set
from weft.operators.exchange import inspect, materialize, migrate, nested_union, targets_of_readings, written
from weft.operators.target import deep_union, fused, key_conflicts, shred
from weft.plans.emit import register_emitter, run_sql, script
from weft.plans.graph import build_graph
from weft.plans.xquery import Script
from weft.schema.discover import discover_keys, discover_refs
from weft.schema.loaders import constraints_from_json, constraints_to_json, load_relational, load_xsd, unfold
from weft.schema.types import Atom, Key, Record, Ref, Schema, SetOf, path, record, set_of
from weft.sources.io import as_of, explode_paths, json_leaf, shared_folder, tables
from weft.workloads import fixtures as X
from weft.workloads.catalog import _FLAT, _ITEMS, _LF, _MERGED, _OA, _OP, _PL, _SALES2, _flat_events, _flat_orders, _flat_sales, _md5, _two, joined, query

ORDER = path("order")

# Zeros and NaN: equal values of either sign and any bits are one value

_READINGS = "SELECT l_orderkey AS k, CASE l_linenumber % 4 WHEN 0 THEN '0.0' WHEN 1 THEN '0.0' WHEN 2 THEN 'NaN' ELSE '' END AS x, l_linenumber AS n FROM lineitem"
_ZEROS = f"SELECT k, x AS v, string_agg(CAST(n AS VARCHAR), ',' ORDER BY CAST(n AS VARCHAR)) AS lines FROM (SELECT DISTINCT * FROM ({_READINGS})) GROUP BY 1, 2"


def _readings(spark, sf_dir):
    kind = F.pmod("l_linenumber", F.lit(4))
    value = F.when(kind == 0, F.lit("-0.0")).when(kind == 1, F.lit("0.0")).when(kind == 2, F.lit("NaN")).cast("double")
    t = {"reading": tables(spark, sf_dir, "lineitem")["lineitem"].select(F.col("l_orderkey").alias("k"), value.alias("v"), F.col("l_linenumber").alias("n"))}
    target = Schema("target", record(group=set_of(k="bigint", v="double", line=set_of(n="int"))))
    return X.session(load_relational("source", t), target, [("reading/k", "group/k"), ("reading/v", "group/v"), ("reading/n", "group/line/n")]), t


def _flat_readings(df: DataFrame) -> DataFrame:
    return df.select("k", F.coalesce(F.col("v").cast("string"), F.lit("")).alias("v"), joined("line", lambda x: [x.n]).alias("lines"))


@query(_ZEROS)
def deep_union_zeros(spark, sf_dir):
    s, t = _readings(spark, sf_dir)
    return _flat_readings(deep_union(s.mappings(), path("group"), t))


@query(_ZEROS)
def fused_zeros(spark, sf_dir):
    s, t = _readings(spark, sf_dir)
    return _flat_readings(fused(s.mappings(), path("group"), t))


@query(_ZEROS)
def sql_zeros(spark, sf_dir):
    s, t = _readings(spark, sf_dir)
    return _flat_readings(run_sql(spark, s.mappings(), path("group"), t))


# Back ends

@query(_FLAT)
def flat_sql_pairs(spark, sf_dir):
    t = tables(spark, sf_dir, "lineitem")
    target = Schema("flat", record(pair=set_of(o="bigint", p="bigint")))
    s = X.session(load_relational("source", t), target, [("lineitem/l_orderkey", "pair/o"), ("lineitem/l_partkey", "pair/p")])
    return run_sql(spark, s.mappings(), path("pair"), t, "flat_sql")


@query("SELECT '<order><oid>' || o || '</oid>' || string_agg('<item><iid>' || p || '</iid></item>', '' ORDER BY '<item><iid>' || p || '</iid></item>') || '</order>' AS xml FROM (SELECT DISTINCT l_orderkey AS o, l_partkey AS p FROM lineitem) GROUP BY o")
def xml_orders(spark, sf_dir):
    """SQL text that tags each block as XML and puts the tagged children together."""
    s, t = X.orders_with_items(spark, sf_dir)
    return run_sql(spark, s.mappings(), ORDER, t, "sql_xml")


@query(f"SELECT a.l_orderkey AS oid, n, items FROM lineitem a JOIN (SELECT l_orderkey, CAST(count(*) AS INT) AS n, {_ITEMS} AS items FROM lineitem GROUP BY 1) b ON a.l_orderkey = b.l_orderkey")
def sql_basic_orders(spark, sf_dir):
    """The baseline's SQL text: Catalyst turns its correlated subquery into a join."""
    s, t = X.orders_with_items(spark, sf_dir)
    return _flat_orders(run_sql(spark, [m for m in s.mappings() if len(m.t.vars) == 2], ORDER, t, "sql_basic"))


@query(_SALES2)
def xml_two_mappings(spark, sf_dir):
    ms, t = _two(spark, sf_dir)
    xml = run_sql(spark, ms, ORDER, t, "sql_xml")
    kind = "_id bigint, _status string, _orderdate timestamp_ntz, header struct<priority string, total double, part_list struct<part array<struct<_name string, _brand string, _type string, id string>>>, supplier_list struct<supplier array<struct<_id bigint, _name string, line_list string>>>>"
    e = xml.select(F.from_xml("xml", kind, {"rowTag": "order"}).alias("e")).select("e.*")
    parts = F.transform("header.part_list.part", lambda x: F.struct(x._name.alias("name"), x._brand.alias("brand"), x._type.alias("type")))
    suppliers = F.transform("header.supplier_list.supplier", lambda x: F.struct(x._id.alias("id"), x._name.alias("name")))
    header = F.struct("header.priority", "header.total", F.struct(parts.alias("part")).alias("part_list"), F.struct(suppliers.alias("supplier")).alias("supplier_list"))
    return _flat_sales(e.select(F.col("_id").alias("id"), F.col("_status").alias("status"), F.col("_orderdate").alias("orderdate"), header.alias("header")), False)


@query("SELECT r_name AS region, string_agg(n, ',' ORDER BY n) AS nations FROM (SELECT a.n_nationkey AS k, r_name, b.n_name || '|' || upper(b.n_comment) AS n FROM nation a JOIN region ON a.n_regionkey = r_regionkey JOIN nation b ON a.n_regionkey = b.n_regionkey) GROUP BY k, r_name".replace("upper(b.n_comment)", "upper(b.n_name)"))
def xquery_regions(spark, sf_dir):
    """The XQuery script of one mapping, run by its evaluator over region and nation, whose sizes are fixed (5 and 25 rows): one
    region for each nation, with the nations of its equal, as the basic generation has it."""
    t = tables(spark, sf_dir, "region", "nation")
    target = Schema("regions", record(region=set_of(name="string", nation=set_of(name="string", loud="string"))))
    s = X.session(X.base_schema(t), target, [("region/r_name", "region/name"), ("nation/n_name", "region/nation/name"), ("nation/n_name", "region/nation/loud", "upper({0})")])
    text = script([m for m in s.mappings() if len(m.t.vars) == 2], path("region"), "xquery")
    rows = {n: [r.asDict() for r in df.collect()] for n, df in t.items()}
    made = Script(text).run(rows, {"upper({0})": str.upper})
    return spark.createDataFrame([(e.text("name"), ",".join(sorted(f"{n.text('name')}|{n.text('loud')}" for n in e["nation"]))) for e in made], "region string, nations string")


# Edited mappings

@query("SELECT doc_id AS id, quality FROM documents LEFT JOIN labels USING (doc_id) WHERE n_chars >= 500")
def mapping_edited(spark, sf_dir):
    """A user's pattern, then three edits: another kind of join, a filter, and a correspondence taken out."""
    t = tables(spark, sf_dir, "documents", "labels")
    source = load_relational("source", t)
    target = Schema("t", record(doc=set_of(id="bigint", quality="int", toxic="int")))
    s = Session(source, target)
    s.add_tableau("source", custom_tableau(source, [("documents",), ("labels",)], [Cond(0, ("doc_id",), 1, ("doc_id",))]))
    s.apply([Correspondence("1", path("documents/doc_id"), path("doc/id")), Correspondence("2", path("labels/quality"), path("doc/quality")), Correspondence("3", path("labels/toxic"), path("doc/toxic"))])
    m = next(m for m in s.mappings() if len(m.s.vars) == 2)
    edited = m.joined(1, "left").filtered("{x0.n_chars} >= 500").without(path("doc/toxic"))
    return deep_union([edited], path("doc"), t).select("id", "quality")


@query("SELECT doc_id AS id, quality FROM documents LEFT JOIN labels USING (doc_id) WHERE n_chars >= 500")
def mapping_edited_sql(spark, sf_dir):
    """The same mapping as SQL text."""
    t = tables(spark, sf_dir, "documents", "labels")
    source = load_relational("source", t)
    s = Session(source, Schema("t", record(doc=set_of(id="bigint", quality="int"))))
    s.add_tableau("source", custom_tableau(source, [("documents",), ("labels",)], [Cond(0, ("doc_id",), 1, ("doc_id",))]))
    s.apply([Correspondence("1", path("documents/doc_id"), path("doc/id")), Correspondence("2", path("labels/quality"), path("doc/quality"))])
    m = next(m for m in s.mappings() if len(m.s.vars) == 2).joined(1, "left").filtered("{x0.n_chars} >= 500")
    return run_sql(spark, [m], path("doc"), t)


@query("SELECT DISTINCT c_name || ' of ' || n_name AS who FROM customer JOIN nation ON c_nationkey = n_nationkey")
def mapping_several_leaves(spark, sf_dir):
    """One target leaf from two source leaves of different sets."""
    t = tables(spark, sf_dir, "customer", "nation")
    s = Session(X.base_schema(t), Schema("t", record(party=set_of(who="string"))))
    s.add(Correspondence("1", path("customer/c_name"), path("party/who"), "concat({0}, ' of ', {1})", (path("nation/n_name"),)))
    return deep_union(s.mappings(), path("party"), t)


@query("SELECT DISTINCT reverse(lower(c_name)) AS who, CAST(floor(c_acctbal / 100) AS INT) AS band FROM customer")
def mapping_functions(spark, sf_dir):
    """Functions on correspondences: one of Columns, and one in pandas (a last resort: it leaves the JVM) called by name."""
    import pandas as pd

    def back_to_front(name):
        return name.str.lower().str[::-1]

    back_to_front.__annotations__ = {"name": pd.Series, "return": pd.Series}  # real types, not their names
    spark.udf.register("weft_back_to_front", F.pandas_udf(back_to_front, "string"))
    t = tables(spark, sf_dir, "customer")
    s = Session(load_relational("source", t), Schema("t", record(party=set_of(who="string", band="int"))))
    s.apply([Correspondence("1", path("customer/c_name"), path("party/who"), "weft_back_to_front({0})"), Correspondence("2", path("customer/c_acctbal"), path("party/band"), lambda c: F.floor(c / 100).cast("int"))])
    return deep_union(s.mappings(), path("party"), t)


@query(f"SELECT count(*) AS orders, CAST(0 AS BIGINT) AS differences FROM (SELECT DISTINCT l_orderkey FROM {_LF} JOIN orders ON l_orderkey = o_orderkey)")
def mapping_choices_equal(spark, sf_dir):
    """A line's two orders are the same in the data, so all readings of the mapping give the same target."""
    s, t = X.sales(spark, sf_dir)
    k = max(s.skeletons(), key=lambda k: len(k.covered))
    readings = [build_mapping(s, k, c) for c in interpretations(s, k)]
    where = shared_folder(spark, "readings")
    # a target is kept as a digest of each order, with the number of the reading that has it (null: all have it)
    parts = []
    for df, n in targets_of_readings(readings, ORDER, t, where):
        flat = _flat_sales(df, True)
        digest = written(flat.select(skolem("row", [F.col(c) for c in flat.columns], "binary").alias("row")), f"{where}/digests{'' if n is None else n}")
        parts.append(digest.withColumn("reading", F.lit(n).cast("int")))
    made = reduce(DataFrame.unionByName, parts)
    # as bags, for each two readings what one has more of: what all have cancels out; of sorted numbers, the k-th is the larger in k pairs
    each = made.where("reading is not null").groupBy("row").agg(F.array_sort(F.array(*[F.count_if(F.col("reading") == n) for n in range(len(readings))])).alias("n"))
    apart = F.aggregate(F.transform("n", lambda x, k: x * (2 * k - (len(readings) - 1))), F.lit(0).cast("long"), lambda a, x: a + x)
    orders = made.agg(F.count_if(F.col("reading").isNull() | (F.col("reading") == 0)).alias("orders"))
    return orders.crossJoin(each.agg(F.coalesce(F.sum(apart), F.lit(0).cast("long")).alias("differences")))


@query(f"SELECT DISTINCT p_name AS name, p_brand AS brand, p_type AS type, {_md5(_PL + '/id', *_OA, 'p_name', 'p_brand', 'p_type')} AS id FROM {_OP} JOIN orders ON op_orderkey = o_orderkey")
def skolem_late(spark, sf_dir):
    """Invented values that are left to the query graph are those that stand in the mapping."""
    s, t = X.sales(spark, sf_dir)
    late = [build_mapping(s, k, skolem="late") for k in s.skeletons()]
    assert not any(term.skolem for m in late for _, term in m.values)
    return shred(build_graph(late, ORDER), t)[path(_PL)].select(*[F.col(f"a__{c}").alias(c) for c in ("name", "brand", "type", "id")])


# Exchange calls

@query(_MERGED)
def materialized_orders(spark, sf_dir):
    s, t = X.orders_with_items(spark, sf_dir)
    where = shared_folder(spark, "target")
    form = materialize(s.mappings(), ORDER, t, where)
    return _flat_orders(spark.read.format(form).load(where))


@query("SELECT 'returned' AS kind, l_orderkey AS k, count(DISTINCT l_partkey) AS n FROM lineitem WHERE l_returnflag = 'R' GROUP BY 2 UNION ALL SELECT 'kept', l_orderkey, count(DISTINCT l_partkey) FROM lineitem WHERE l_returnflag != 'R' GROUP BY 2")
def mapping_predicates(spark, sf_dir):
    """Predicates choose which group of correspondences a source row takes."""
    t = tables(spark, sf_dir, "lineitem")
    target = Schema("t", record(**{kind: set_of(k="bigint", part=set_of(p="bigint")) for kind in ("returned", "kept")}))
    when = {"returned": "{x0.l_returnflag} = 'R'", "kept": "{x0.l_returnflag} != 'R'"}
    s = Session(load_relational("source", t), target)
    s.apply([Correspondence(f"{kind}{n}", path(f"lineitem/{a}"), path(f"{kind}/{b}"), when=w) for kind, w in when.items() for n, (a, b) in enumerate((("l_orderkey", "k"), ("l_partkey", "part/p")))])
    out = [deep_union([m for m in s.mappings() if m.t.vars[0].set_path == (kind,)], (kind,), t).select(F.lit(kind).alias("kind"), "k", F.size("part").cast("long").alias("n")) for kind in when]
    return out[0].unionByName(out[1])


_NESTED = "SELECT o_orderkey AS id, o_orderstatus AS status, coalesce(string_agg(x, ',' ORDER BY x), '') AS lines FROM orders LEFT JOIN (SELECT DISTINCT l_orderkey, l_partkey || '|' || l_suppkey AS x FROM lineitem) ON o_orderkey = l_orderkey WHERE o_orderstatus != 'F' GROUP BY 1, 2"


def _nested(spark, sf_dir):
    t = tables(spark, sf_dir, "orders", "lineitem")
    target = Schema("t", record(order=set_of(id="bigint", status="string", line=set_of(part="bigint", supplier="bigint"))))
    s = X.session(X.base_schema(t), target, [("orders/o_orderkey", "order/id"), ("orders/o_orderstatus", "order/status"), ("lineitem/l_partkey", "order/line/part"), ("lineitem/l_suppkey", "order/line/supplier")])
    outer, inner = sorted(s.mappings(), key=lambda m: len(m.s.vars))
    return outer.filtered("{x0.o_orderstatus} != 'F'"), inner, t


@query(_NESTED)
def nested_mappings(spark, sf_dir):
    """A mapping of lines inside one of orders: it takes over the filter and reads the orders that the outer one has read."""
    outer, inner, t = _nested(spark, sf_dir)
    df = nested_union(outer, [nest(outer, inner)], ORDER, t)
    return df.select("id", "status", joined("line", lambda x: [x.part, x.supplier]).alias("lines"))


@query(_MERGED)
def adapted_orders(spark, sf_dir):
    """The source's names change, and one of its leaves goes: the correspondences follow, and the broken one is told."""
    s, t = X.orders_with_items(spark, sf_dir)
    s.add(Correspondence("broken", path("lineitem/l_returnflag"), path("order/oid")))
    new = {"line": t["lineitem"].select(F.col("l_orderkey").alias("order_number"), F.col("l_partkey").alias("part_number"))}
    renamed = {path("lineitem"): path("line"), path("lineitem/l_orderkey"): path("line/order_number"), path("lineitem/l_partkey"): path("line/part_number")}
    changed, broken = adapt(s, source=load_relational("source", new), renamed=renamed)
    assert broken == ["broken"]
    return _flat_orders(deep_union(changed.mappings(), ORDER, new))


@query("SELECT c_custkey AS id, c_name AS label, string_agg(CAST(o_orderkey AS VARCHAR), ',' ORDER BY CAST(o_orderkey AS VARCHAR)) AS orders FROM customer JOIN orders ON o_custkey = c_custkey GROUP BY 1, 2")
def migrated_customers(spark, sf_dir):
    """Nested data of an old schema version in a new one, with a renamed leaf and one that is no more."""
    t = tables(spark, sf_dir, "customer", "orders")
    old = Schema("old", record(customer=set_of(id="bigint", name="string", balance="double", order=set_of(key="bigint"))))
    new = Schema("new", record(customer=set_of(id="bigint", label="string", order=set_of(key="bigint"))))
    s = X.session(X.base_schema(t), old, [("customer/c_custkey", "customer/id"), ("customer/c_name", "customer/name"), ("customer/c_acctbal", "customer/balance"), ("orders/o_orderkey", "customer/order/key")])
    before = deep_union([m for m in s.mappings() if len(m.t.vars) == 2], path("customer"), t)
    after = migrate(old, new, {"customer": before}, path("customer"), {path("customer/name"): path("customer/label")})
    return after.select("id", "label", joined("order", lambda x: [x.key]).alias("orders"))


@query("SELECT c_custkey AS id, event_type AS type, CAST(json_extract_string(props, '$.k') AS INT) AS k, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1, 2, 3")
def user_event_json_leaf(spark, sf_dir):
    """A leaf inside JSON text: the column is parsed with a declared type, so the leaf has a path like any other."""
    t = tables(spark, sf_dir, "events", "customer")
    t["events"] = json_leaf(t["events"], "props", "k int")
    target = Schema("activity", record(user=set_of(id="bigint", event=set_of(id="bigint", type="string", k="int"))))
    s = X.session(X.base_schema(t), target, [("customer/c_custkey", "user/id"), ("events/event_id", "user/event/id"), ("events/event_type", "user/event/type"), ("events/props/k", "user/event/k")])
    df = deep_union([m for m in s.mappings() if len(m.t.vars) == 2], path("user"), t).select("id", F.explode("event").alias("e"))
    return df.groupBy("id", F.col("e.type").alias("type"), F.col("e.k").alias("k")).agg(F.count("*").alias("n"))


@query("SELECT event_id, o_orderkey AS last_order FROM (SELECT event_id, user_id, ts FROM events) e LEFT JOIN LATERAL (SELECT max_by(o_orderkey, (o_orderdate, o_orderkey)) AS o_orderkey FROM orders WHERE o_custkey = user_id AND o_orderdate <= ts) ON true")
def events_as_of_orders(spark, sf_dir):
    """Each event with its user's latest order by then."""
    t = tables(spark, sf_dir, "events", "orders")
    orders = t["orders"].select(F.col("o_custkey").alias("user_id"), "o_orderdate", "o_orderkey")
    out = as_of(t["events"].select("event_id", "user_id", "ts"), orders, ["user_id"], "ts", "o_orderdate", ["o_orderkey"])
    return out.select("event_id", F.col("o_orderkey").alias("last_order"))


@query("SELECT l_orderkey AS oid, 'item/iid' AS path, CAST(l_partkey AS VARCHAR) AS value FROM (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem)")
def paths_of_orders(spark, sf_dir):
    """A nested target as (path, value) rows."""
    s, t = X.orders_with_items(spark, sf_dir)
    return explode_paths(deep_union(s.mappings(), ORDER, t), ["oid"])


@query("SELECT CAST(count(*) AS BIGINT) AS conflicts, 'source/language/document' AS \"set\" FROM (SELECT doc_id FROM labels JOIN documents USING (doc_id) GROUP BY source, lang, doc_id HAVING count(DISTINCT quality) > 1 OR count(DISTINCT toxic) > 1 OR count(DISTINCT n_chars) > 1)")
def keyed_conflicts(spark, sf_dir):
    """Documents whose key has contradicting values."""
    from weft.workloads.catalog import _DOC_PAIRS, _DOCS

    t = tables(spark, sf_dir, "documents", "labels")
    s = X.session(X.base_schema(t), _DOCS.with_constraints([Key(path("source/language/document"), (("id",),))]), _DOC_PAIRS)
    g = build_graph(s.mappings(), path("source"))
    return key_conflicts(g, shred(g, t, by_key=True))


@query(_NESTED.replace(" WHERE o_orderstatus != 'F'", " WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem)"))
def stream_of_streams(spark, sf_dir):
    """Orders and lines as two streams of files, joined as the pattern of one mapping says, and assembled at the end."""
    from weft.streaming.exchange import StreamsExchange

    outer, inner, t = _nested(spark, sf_dir)
    where = shared_folder(spark, "streams")
    streams = {}
    for name, key in (("orders", "o_orderkey"), ("lineitem", "l_orderkey")):
        t[name].repartition(3, key).write.parquet(f"{where}/{name}")
        streams[name] = spark.readStream.schema(t[name].schema).option("maxFilesPerTrigger", 2).parquet(f"{where}/{name}")
    x = StreamsExchange([inner], ORDER, streams, f"{where}/blocks")
    x.run(f"{where}/checkpoint")
    return x.target(spark).select("id", "status", joined("line", lambda r: [r.part, r.supplier]).alias("lines"))


@query("SELECT CAST(date_trunc('day', ts) AS VARCHAR) AS start, user_id, string_agg(x, ',' ORDER BY x) AS events FROM (SELECT DISTINCT ts, user_id, event_type || '|' || event_id AS x FROM events) WHERE date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events) GROUP BY 1, 2")
def stream_assembled_days(spark, sf_dir):
    """Users' days with their events, kept in the stream's state until the watermark has passed the day."""
    from weft.streaming.exchange import assembled

    t = tables(spark, sf_dir, "events")
    where = shared_folder(spark, "days")
    t["events"].write.parquet(f"{where}/in")
    stream = spark.readStream.schema(t["events"].schema).parquet(f"{where}/in")
    days = assembled(stream, ["user_id"], ["event_type", "event_id"])
    days.writeStream.format("parquet").option("path", f"{where}/out").option("checkpointLocation", f"{where}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    out = spark.read.schema(days.schema).parquet(f"{where}/out")
    return out.select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "user_id", joined("child", lambda r: [r.event_type, r.event_id]).alias("events"))


# Discovery over every column of the small tables

_SMALL = {"region": ["r_regionkey", "r_name"], "nation": ["n_nationkey", "n_name", "n_regionkey"], "supplier": ["s_suppkey", "s_name", "s_nationkey"], "customer": ["c_custkey", "c_name", "c_nationkey"]}


def _small(spark, sf_dir):
    return {n: df.select(*[F.col(c).cast("bigint") if c.endswith("key") else F.col(c) for c in _SMALL[n]]) for n, df in tables(spark, sf_dir, *_SMALL).items()}


@query(" UNION ALL ".join(f"SELECT '{t}' AS \"table\", '{c}' AS \"column\" FROM {t} HAVING count(*) = count(DISTINCT {c})" for t, cs in _SMALL.items() for c in cs))
def key_discovery(spark, sf_dir):
    return discover_keys(_small(spark, sf_dir))


_SMALL_KEYS = [("region", "r_regionkey"), ("nation", "n_nationkey"), ("supplier", "s_suppkey"), ("customer", "c_custkey")]


@query(" UNION ALL ".join(f"SELECT '{t}' AS \"table\", '{c}' AS \"column\", '{u}' AS to_table, '{d}' AS to_column FROM {t} HAVING count({c}) > 0 AND count(*) FILTER ({c} IS NOT NULL AND {c} NOT IN (SELECT {d} FROM {u})) = 0" for t, cs in _SMALL.items() for c in cs if c.endswith("key") for u, d in _SMALL_KEYS if u != t))
def ref_discovery(spark, sf_dir):
    """Integer columns whose values are all among those of another table's key."""
    return discover_refs(_small(spark, sf_dir), _SMALL_KEYS)


# Definitions as properties

_XSD = """<xs:schema xmlns:xs="http://www.w3.org/2001/XMLSchema"><xs:complexType name="base"><xs:sequence><xs:element name="note" type="xs:string" minOccurs="0"/></xs:sequence><xs:attribute name="id" type="xs:int" use="required"/></xs:complexType>
<xs:complexType name="part"><xs:complexContent><xs:extension base="base"><xs:sequence><xs:element name="part" type="part" maxOccurs="unbounded"/></xs:sequence></xs:extension></xs:complexContent></xs:complexType>
<xs:element name="store"><xs:complexType><xs:sequence><xs:element name="part" type="part" maxOccurs="unbounded"/><xs:element name="use" maxOccurs="unbounded"><xs:complexType><xs:attribute name="of" type="xs:int"/></xs:complexType></xs:element></xs:sequence></xs:complexType>
<xs:key name="k"><xs:selector xpath="part"/><xs:field xpath="@id"/></xs:key><xs:keyref name="r" refer="k"><xs:selector xpath="use"/><xs:field xpath="@of"/></xs:keyref></xs:element></xs:schema>"""


def _fits(a, b) -> bool:
    """The sub-tableau test by trying all injective maps of variables."""
    have = set(b.conds) | {c.flipped() for c in b.conds}
    for p in permutations(range(len(b.vars)), len(a.vars)):
        if all(b.vars[q].set_path == v.set_path and (b.vars[q].parent is None if v.parent is None else b.vars[q].parent == p[v.parent]) for v, q in zip(a.vars, p, strict=True)) and all(Cond(p[c.left], c.left_field, p[c.right], c.right_field) in have for c in a.conds):
            return True
    return False


def _plain_survivors(s: Session) -> set:
    """Skeletons that cover something and have no smaller one that covers the same, by comparing all pairs."""
    every = s.candidates()
    below = lambda q, p: s.sides[0].is_below(q.s, p.s) and s.sides[1].is_below(q.t, p.t)
    return {p for p in every if not any(q != p and q.covered == p.covered and below(q, p) and (not below(p, q) or (q.s, q.t) < (p.s, p.t)) for q in every)}


def _pairs(o: TableauOrder) -> set:
    return {(o.tableaux[i].of, t.of) for t, low in zip(o.tableaux, o.below, strict=True) for i in bits(low)}


def _named(s: Session) -> set:
    return {(s.sides[0].tableaux[k.s].of, s.sides[1].tableaux[k.t].of, k.covered) for k in s.skeletons()}


def _properties(spark, sf_dir) -> list[tuple[str, str, bool]]:
    source, t = X.sales_sources(spark, sf_dir)
    pairs = X.HEADER + X.PARTS + X.SUPPLIERS + X.LINES
    full = X.session(source, X.SALES, pairs)
    small = X.synthetic_schema(elements=120, types=30, shared=8, max_set_depth=4)
    large = X.synthetic_schema()
    leaves = random.Random(7).sample(large.leaves(), 30)
    identity = [Correspondence(f"c{k}", p, p) for k, p in enumerate(leaves)]
    basic, capped, strict = Session(large, large), Session(large, large, cap=110), Session(large, large, cap=110, cap_mode="strict")
    share = lambda s: metadata.association_share(basic.sides[0], s.sides[0], large)
    out = []
    say = lambda i, what, holds: out.append((i, what, bool(holds)))

    xsd = load_xsd(_XSD, "store", 3)
    say("S-3", "an XML Schema gives sets, attributes, an extension's leaves, a key and a reference", xsd.at(path("store/part/id")) == Atom("int", required=True, attribute=True) and path("store/part/note") in xsd.leaves() and xsd.refs[0].to == path("store/part") and xsd.keys)
    say("S-4", "recursion ends at the depth bound", max(len(xsd.enclosing(p)) for p in xsd.sets()) == 2 and {len(unfold(Schema("r", Record((("a", SetOf(Record((("*", X.TypeRef("t")),)))),)), types=(("t", Record((("v", Atom()), ("a", SetOf(Record((("*", X.TypeRef("t")),))))))),)), d, 99).sets()) for d in (1, 3, 5)} == {1, 3, 5})
    say("S-6", "constraints survive their text", constraints_from_json(constraints_to_json(source))["keys"] == source.keys)
    ring = load_relational("r", {"emp": "id int, boss int"}, [Key(("emp",), (("id",),))], [Ref(("emp",), (("boss",),), ("emp",), (("id",),))])
    chain = load_relational("c", {f"r{k}": "id int, up int" for k in range(30)}, [], [Ref((f"r{k}",), (("up",),), (f"r{k + 1}",), (("id",),)) for k in range(29)])
    say("T-5", "a cycle ends and says so; a chain of any length is followed", tableau_of(ring, ("emp",)).truncated and len(tableau_of(ring, ("emp",), Limits(max_ref_visits=3)).vars) == 4 and len(tableau_of(chain, ("r0",)).vars) == 30 and not tableau_of(chain, ("r0",)).truncated)
    tabs = [*all_tableaux(source), *all_tableaux(X.SALES)]
    say("T-8", "a tableau is read back from its text", all(parse_tableau(x.render(), source if x in all_tableaux(source) else X.SALES).render() == x.render() for x in tabs))
    turned = custom_tableau(source, [("orders",), ("order_part",)], [Cond(1, ("op_orderkey",), 0, ("o_orderkey",))])
    say("T-10", "signatures do not depend on the order of variables", turned.signature() == tableau_of(source, ("order_part",)).signature() and len({x.signature() for x in tabs}) == len(tabs))
    say("C-4", "the matcher finds the obvious pairs first", all(suggest(load_relational("a", {"t": f"{a} int, zzz int"}), load_relational("b", {"u": f"{b} int, qqq int"}))[0][:2] == (("t", a), ("u", b)) for a, b in (("order_date", "orderdate"), ("c_name", "name"))))
    related = lambda s, side, a, b: any(x.over(a) and x.over(b) for x in s.sides[side].tableaux)
    say("P-3", "correspondences whose ends are related on both sides share a mapping", all(any({a.id, b.id} <= k.covered for k in full.skeletons()) == (related(full, 0, source.set_of(a.src), source.set_of(b.src)) and related(full, 1, X.SALES.set_of(a.tgt), X.SALES.set_of(b.tgt))) for a in full.corrs.values() for b in full.corrs.values()))
    m = build_mapping(full, full.skeletons()[-1])
    say("P-12", "a mapping's text names its patterns and all its values", all(x in m.render() for x in ("given x0 in line_fact", "make y0 in order", "with ")) and m.render().count(":=") == len(m.values))
    say("R-1", "the sub-tableau test agrees with all injective maps", all(is_sub(a, b) == _fits(a, b) for side in full.sides for a in side.tableaux for b in side.tableaux))
    say("R-3", "a sub-skeleton has both parts below", all(is_sub_skeleton((a, c), (b, d)) == (_fits(a, b) and _fits(c, d)) for a in full.sides[0].tableaux for b in full.sides[0].tableaux for c in full.sides[1].tableaux[:3] for d in full.sides[1].tableaux[:3]))
    say("R-4", "the survivors are those of comparing all pairs", _plain_survivors(full) == set(full.skeletons()))
    twin = TableauOrder.of([tabs[1], tabs[1], tabs[0]])
    say("R-5", "of equal tableaux the first stays", twin.minimal(0b011) == 0b001)
    flips = X.session(source, X.SALES, X.HEADER[:2])
    more = Correspondence("more", path(X.PARTS[0][0]), path(X.PARTS[0][1]))
    grown = flips.add(more)
    back = flips.remove("more")
    say("R-6", "a correspondence revives a skeleton, its removal makes it redundant again", grown.added == back.removed and grown.added and len(flips.skeletons()) == 1)
    ops = Session(small, small)
    steps = random.Random(3)
    held: dict[str, Correspondence] = {}
    same = True
    for k in range(24):
        if held and steps.random() < 0.4:
            i = steps.choice(sorted(held))
            del held[i]
            ops.remove(i)
        else:
            p, q = steps.choice(small.leaves()), steps.choice(small.leaves())
            held[f"k{k}"] = Correspondence(f"k{k}", p, q)
            ops.add(held[f"k{k}"])
        fresh = Session(small, small)
        fresh.apply(held.values())
        same &= _named(ops) == _named(fresh)
    say("I-3", "after removals the state is the one of a session that never had them", same)
    say("I-5", "edits lead to the state of a session built anew, and to that of comparing all pairs", same and _plain_survivors(ops) == set(ops.skeletons()))
    batch = Session(small, small)
    batch.apply(held.values())
    say("I-4", "a batch gives what single edits give", _named(batch) == _named(ops))
    say("H-1", "a strict bound is kept, a soft one ends with the level it reaches", len(strict.sides[0].tableaux) == 110 <= len(capped.sides[0].tableaux) < len(basic.sides[0].tableaux))
    depth = lambda x: len(large.enclosing(x.of))
    say("H-2", "shallow sets come first", max(map(depth, capped.sides[0].tableaux)) < min(depth(x) for x in basic.sides[0].tableaux if x not in capped.sides[0].tableaux))
    say("H-3", "all sets of the levels reached are there", {x.of for x in capped.sides[0].tableaux} == {p for p in large.sets() if len(large.enclosing(p)) <= max(map(depth, capped.sides[0].tableaux))})
    known = len(capped.sides[0].tableaux)
    before = share(capped)
    capped.apply(identity)
    asked = {large.set_of(p) for p in leaves}
    say("H-4", "correspondences below the bound bring the tableaux of their own sets, and no others", {x.of for x in capped.sides[0].tableaux[known:]} <= asked and all(any(x.over(p) for x in capped.sides[0].tableaux) for p in asked))
    anew = TableauOrder.of(capped.sides[0].tableaux)
    say("H-5", "the order extended tableau by tableau is the order computed at once", anew.below == capped.sides[0].below)
    say("H-6", "a bound loses associations, a larger one fewer, and those asked for come back", 0 < share(Session(large, large, cap=10)) < before < share(capped) < 1)
    say("H-7", "without a bound only the nesting limit holds", max(map(depth, basic.sides[0].tableaux)) == 6 and len(basic.sides[0].tableaux) == len(large.sets()))
    free = Session(large, large, cap=10**6)
    say("H-8", "a bound that is not reached changes nothing", _pairs(free.sides[0]) == _pairs(basic.sides[0]))
    tree = X.session(load_relational("s", {"f": "o bigint, i bigint"}), Schema("t", record(order=set_of(oid="bigint", item=set_of(iid="bigint")))), [("f/o", "order/oid"), ("f/i", "order/item/iid")])
    text = script([x for x in tree.mappings() if len(x.t.vars) == 2], ORDER, "xquery")
    made = Script(text).run({"f": [{"o": 1, "i": 1}, {"o": 1, "i": 2}]})
    say("B-3", "the XQuery text gives one order for each row, with all items of its equal", made == [{"oid": [1], "item": [{"iid": [1]}, {"iid": [2]}]}] * 2)
    register_emitter("count_sets", lambda g: str(len(g.nodes)))
    say("B-5", "a registered back end is asked like the others", script(tree.mappings(), ORDER, "count_sets") == "2")
    say("B-6", "inspection shows mappings and script", script(tree.mappings(), ORDER, "sql") in inspect(tree.mappings(), ORDER) and all(x.render() in inspect(tree.mappings(), ORDER) for x in tree.mappings()))
    stats = metadata.schema_stats(large)
    say("M-1", "sizes are those of the definitions", stats["types"] == 422 and stats["sets"] == len(large.sets()) and stats["leaves"] == len(large.leaves()) and stats["refs"] == len(large.refs))
    side = metadata.load_side(large)
    say("M-2", "time, number, order and memory of one side are measured", side["tableaux"] == 1035 and min(side["tableaux_s"], side["order_s"], side["held_mb"]) > 0 and side["order_pairs"] == sum(b.bit_count() for b in basic.sides[0].below))
    both, less = metadata.load_both(large), metadata.load_both(large, cap=110)
    say("M-5", "both sides fit, and a stored relation of all skeletons would not have fitted into 512 MB but with a bound", less["held_mb"] < both["held_mb"] < 512 < both["stored_relation_mb"] and less["stored_relation_mb"] < 512)
    say("M-6", "the number of sub-skeletons is the product of the sides'", metadata.sub_skeleton_pairs(strict) == sum(b.bit_count() for b in strict.sides[0].below) ** 2)
    deep = next(p for p in large.leaves() if len(large.enclosing(p)) == 6 and not any(x.over(large.set_of(p)) for x in capped.sides[0].tableaux))
    first = metadata.edit_latency(capped, Correspondence("deep", deep, deep))
    again = metadata.edit_latency(capped, Correspondence("again", leaves[0], leaves[0]))
    say("M-7", "an edit is timed when it finds tableaux and when it builds them", first["built"] == 2 and again["built"] == 0 and min(first["remove_s"], again["add_s"]) > 0)
    count = metadata.mapping_stats(full)
    say("M-8", "mappings, candidates, reduction and readings are counted", (count["mappings"], count["candidates"], count["reduction"], count["interpretations"]) == (4, 16, 0.75, 32))
    sizes = {e: metadata.script_size(capped.mappings(), path("doc"), e)["bytes"] for e in ("sql", "xquery")}
    say("M-9", "scripts of some 30 mappings are measured and stay under 200 KB", all(1000 < n < 200_000 for n in sizes.values()))
    say("M-10", "completeness is one for the whole and less under a bound", share(basic) == 1 and share(strict) < 1)
    left, right = full.sides
    say("M-15", "equality of results finds a difference", same_set(t["orders"], t["orders"]) and not same_set(t["orders"], t["orders"].where("o_orderkey > 1")) and len(left.tableaux) == len(right.tableaux))
    a, b = (plan(f(tree.mappings(), ORDER, {"f": spark.range(9).selectExpr("id % 3 as o", "id as i")})) for f in (fused, deep_union))
    cost = run(spark.range(5))
    say("M-14", "plans and seconds of a run are told; grouping needs no more exchanges than blocks", a["Exchange hashpartitioning"] <= b["Exchange hashpartitioning"] and cost["seconds"] > 0)
    return out


#: Fixed list: the properties that must hold, by the survey's numbers.
_IDS = ("S-3", "S-4", "S-6", "T-5", "T-8", "T-10", "C-4", "P-3", "P-12", "R-1", "R-3", "R-4", "R-5", "R-6", "I-3", "I-5", "I-4", "H-1", "H-2", "H-3", "H-4", "H-5", "H-6", "H-7", "H-8", "B-3", "B-5", "B-6", "M-1", "M-2", "M-5", "M-6", "M-7", "M-8", "M-9", "M-10", "M-15", "M-14")


@query(f"SELECT id, true AS holds FROM (VALUES {', '.join(f'({chr(39)}{i}{chr(39)})' for i in _IDS)}) t(id)")
def meta_properties(spark, sf_dir):
    """Definitions and promises of the metadata algorithms, each checked by other means (driver only)."""
    return spark.createDataFrame([(i, holds) for i, _, holds in _properties(spark, sf_dir)], "id string, holds boolean")
