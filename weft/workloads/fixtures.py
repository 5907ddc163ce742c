"""Schemas, constraints and correspondences of the experiment workloads on the given tables."""

from __future__ import annotations

import random

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from weft.mapping.session import Correspondence, Session
from weft.schema.discover import with_held_references
from weft.schema.loaders import load_relational
from weft.schema.types import Atom, Key, Node, Record, Ref, Schema, SetOf, TypeRef, path, record, set_of
from weft.sources.io import tables

#: Keys and references that hold in the given tables.
KEYS = {"region": "r_regionkey", "nation": "n_nationkey", "customer": "c_custkey", "supplier": "s_suppkey", "part": "p_partkey", "orders": "o_orderkey", "documents": "doc_id", "labels": "doc_id", "events": "event_id", "pages": "page_id", "benchmark": "item_id", "embeddings": "vec_id"}
REFS = [("nation", "n_regionkey", "region", "r_regionkey"), ("customer", "c_nationkey", "nation", "n_nationkey"), ("supplier", "s_nationkey", "nation", "n_nationkey"), ("orders", "o_custkey", "customer", "c_custkey"), ("lineitem", "l_orderkey", "orders", "o_orderkey"), ("lineitem", "l_partkey", "part", "p_partkey"), ("lineitem", "l_suppkey", "supplier", "s_suppkey"), ("labels", "doc_id", "documents", "doc_id"), ("events", "user_id", "customer", "c_custkey")]


def base_schema(t: dict[str, DataFrame], total: bool = False) -> Schema:
    keys = [Key((n,), ((k,),)) for n, k in KEYS.items() if n in t]
    if "conversations" in t:
        keys.append(Key(("conversations",), (("conv_id",), ("turn",))))
    refs = [Ref((a,), ((x,),), (b,), ((y,),), total=total, name=f"{a}_{b}") for a, x, b, y in REFS if a in t and b in t]
    return load_relational("source", t, keys, refs, opaque=("embeddings.embedding",))


def session(source: Schema, target: Schema, pairs: list[tuple[str, str] | tuple[str, str, str]], **options) -> Session:
    out = Session(source, target, **options)
    out.apply([Correspondence(f"c{k:02d}", path(p[0]), path(p[1]), *p[2:]) for k, p in enumerate(pairs)])
    return out


def orders_with_items(spark: SparkSession, sf_dir: str):
    """One order with its items; the second value are the tables."""
    t = tables(spark, sf_dir, "lineitem")
    target = Schema("target", record(order=set_of(oid="bigint", item=set_of(iid="bigint"))))
    return session(load_relational("source", t), target, [("lineitem/l_orderkey", "order/oid"), ("lineitem/l_partkey", "order/item/iid")]), t


def two_feeds(spark: SparkSession, sf_dir: str):
    """The items come in two overlapping feeds, each with its own mapping."""
    t = tables(spark, sf_dir, "lineitem")
    rows = t["lineitem"].select("l_orderkey", "l_partkey", "l_returnflag")
    feeds = {"feed_a": rows.where("l_returnflag = 'R'"), "feed_b": rows.where("l_returnflag != 'R'")}
    target = Schema("target", record(order=set_of(oid="bigint", item=set_of(iid="bigint"))))
    pairs = [(f"{f}/l_{a}", f"order/{b}") for f in feeds for a, b in (("orderkey", "oid"), ("partkey", "item/iid"))]
    return session(load_relational("source", feeds), target, pairs), feeds


SALES = Schema(
    "sales",
    Record((
        ("order", SetOf(Record((
            ("id", Atom("bigint", attribute=True)), ("status", Atom(attribute=True)), ("orderdate", Atom("timestamp_ntz", attribute=True)),
            ("header", Record((
                ("priority", Atom()), ("total", Atom("double")),
                ("part_list", Record((("part", SetOf(Record((("name", Atom(attribute=True)), ("brand", Atom(attribute=True)), ("type", Atom(attribute=True)), ("id", Atom("string", required=True)))))),))),
                ("supplier_list", Record((("supplier", SetOf(Record((
                    ("id", Atom("bigint", attribute=True)), ("name", Atom(attribute=True)),
                    ("line_list", Record((("line", SetOf(record(part_id="string", qty="double", price="double"))),))),
                )))),))),
            ))),
        )))),
    )),
    refs=(Ref(path("order/header/supplier_list/supplier/line_list/line"), (("part_id",),), path("order/header/part_list/part"), (("id",),), path("order")),),
)

HEADER = [("orders/o_orderkey", "order/id"), ("orders/o_orderstatus", "order/status"), ("orders/o_orderdate", "order/orderdate"), ("orders/o_orderpriority", "order/header/priority"), ("orders/o_totalprice", "order/header/total")]
PARTS = [(f"order_part/p_{c}", f"order/header/part_list/part/{c}") for c in ("name", "brand", "type")]
SUPPLIERS = [("order_supplier/os_suppkey", "order/header/supplier_list/supplier/id"), ("order_supplier/s_name", "order/header/supplier_list/supplier/name")]
LINES = [("line_fact/l_quantity", "order/header/supplier_list/supplier/line_list/line/qty"), ("line_fact/l_extendedprice", "order/header/supplier_list/supplier/line_list/line/price")]


def sales_sources(spark: SparkSession, sf_dir: str, composite: bool = False) -> tuple[Schema, dict[str, DataFrame]]:
    """Orders, their parts, their suppliers and lines; with surrogate keys, or composite ones (which prove the two orders of a line equal)."""
    t = tables(spark, sf_dir, "orders", "lineitem", "part", "supplier")
    line = t["lineitem"]
    os_key, op_key = F.concat_ws("-", "l_orderkey", "l_suppkey"), F.concat_ws("-", "l_orderkey", "l_partkey")
    # dealt out by the key that is joined next: equal rows meet there too, and move once
    part = line.select("l_orderkey", "l_partkey").repartition("l_partkey").distinct().join(t["part"], F.col("l_partkey") == F.col("p_partkey"))
    supplier = line.select("l_orderkey", "l_suppkey").repartition("l_suppkey").distinct().join(t["supplier"], F.col("l_suppkey") == F.col("s_suppkey"))
    fact = line.select("l_orderkey", "l_suppkey", "l_partkey", "l_quantity", "l_extendedprice").distinct()  # the two keys are functions of these
    out = {
        "orders": t["orders"],
        "order_part": part.select(op_key.alias("op_key"), F.col("l_orderkey").alias("op_orderkey"), F.col("l_partkey").alias("op_partkey"), "p_name", "p_brand", "p_type"),
        "order_supplier": supplier.select(os_key.alias("os_key"), F.col("l_orderkey").alias("os_orderkey"), F.col("l_suppkey").alias("os_suppkey"), "s_name"),
        "line_fact": fact.select(os_key.alias("lf_os"), op_key.alias("lf_op"), F.col("l_orderkey").alias("lf_orderkey"), F.col("l_suppkey").alias("lf_suppkey"), F.col("l_partkey").alias("lf_partkey"), "l_quantity", "l_extendedprice"),
    }
    one = lambda *xs: tuple((x,) for x in xs)
    refs = [Ref(("order_part",), one("op_orderkey"), ("orders",), one("o_orderkey")), Ref(("order_supplier",), one("os_orderkey"), ("orders",), one("o_orderkey"))]
    if composite:
        refs += [Ref(("line_fact",), one("lf_orderkey", "lf_suppkey"), ("order_supplier",), one("os_orderkey", "os_suppkey")), Ref(("line_fact",), one("lf_orderkey", "lf_partkey"), ("order_part",), one("op_orderkey", "op_partkey"))]
        keys = [Key(("order_part",), one("op_orderkey", "op_partkey")), Key(("order_supplier",), one("os_orderkey", "os_suppkey"))]
    else:
        refs += [Ref(("line_fact",), one("lf_os"), ("order_supplier",), one("os_key")), Ref(("line_fact",), one("lf_op"), ("order_part",), one("op_key"))]
        keys = [Key(("order_part",), one("op_key")), Key(("order_supplier",), one("os_key"))]
    return load_relational("source", out, [Key(("orders",), one("o_orderkey")), *keys], refs), out


def sales(spark: SparkSession, sf_dir: str, pairs=None, composite: bool = False, checked: bool = False):
    """With ``checked``, the source has those of its references that hold in the tables."""
    source, out = sales_sources(spark, sf_dir, composite)
    source = with_held_references(source, out) if checked else source
    return session(source, SALES, pairs or HEADER + PARTS + SUPPLIERS + LINES), out


REGIONS = Schema("regions", record(region=set_of(name="string", nation=set_of(name="string", customer=set_of(name="string", order=set_of(id="bigint", line=set_of(number="int", part="bigint", supplier="bigint", price="double"))), supplier=set_of(name="string")))))


def regions(spark: SparkSession, sf_dir: str):
    """Five levels, with customers and suppliers as sibling sets of a nation."""
    t = tables(spark, sf_dir, "region", "nation", "customer", "supplier", "orders", "lineitem")
    full = base_schema(t)
    # a line hangs below its customer's order; its own supplier belongs to another branch, so that reference is not followed here
    source = Schema("source", full.root, full.keys, tuple(r for r in full.refs if r.name != "lineitem_supplier"))
    pairs = [("region/r_name", "region/name"), ("nation/n_name", "region/nation/name"), ("customer/c_name", "region/nation/customer/name"), ("supplier/s_name", "region/nation/supplier/name"), ("orders/o_orderkey", "region/nation/customer/order/id")]
    pairs += [(f"lineitem/l_{a}", f"region/nation/customer/order/line/{b}") for a, b in (("linenumber", "number"), ("partkey", "part"), ("suppkey", "supplier"), ("extendedprice", "price"))]
    return session(source, REGIONS, pairs), t


def trade(spark: SparkSession, sf_dir: str, checked: bool = False):
    """A line's nation: of its customer, or of its supplier (two occurrences that are not equal). ``checked`` as in ``sales``."""
    t = tables(spark, sf_dir, "lineitem", "orders", "customer", "nation", "region", "part", "supplier")
    target = Schema("trade", record(sale=set_of(order="bigint", number="int", part="bigint", supplier="bigint", nation="string", region="string")))
    pairs = [(f"lineitem/l_{a}", f"sale/{b}") for a, b in (("orderkey", "order"), ("linenumber", "number"), ("partkey", "part"), ("suppkey", "supplier"))]
    source = with_held_references(base_schema(t), t) if checked else base_schema(t)
    return session(source, target, [*pairs, ("nation/n_name", "sale/nation"), ("region/r_name", "sale/region")]), t


def type_graph(seed: int = 7, types: int = 422, fan: int = 7, recursive: int = 35, shared: int = 200) -> list[tuple[int, int]]:
    """Uses of types by others, as (user, used), of a large schema: a tree of about ``fan`` uses each, ``recursive`` uses of
    a type by itself or by one below it, and ``shared`` further uses of types by earlier ones. The fixed numbers are chosen
    so that the unfolded schema is about as large as the one published; nothing is cut to size by level."""
    rng = random.Random(seed)
    out = [(rng.randrange(k // (2 * fan), max(1, k // fan + 1)) if k // fan else 0, k) for k in range(1, types)]
    for _ in range(recursive):
        k = rng.randrange(1, types)
        out.append((k, rng.randrange(k + 1)))
    for _ in range(shared):
        a, b = rng.randrange(types), rng.randrange(types)
        out.append((min(a, b), max(a, b)))
    return out


def uses_of_parts(spark: SparkSession, sf_dir: str, types: int = 422) -> list[tuple[int, int]]:
    """Uses of types as ``type_graph`` has them, drawn from all parts: each part belongs to the type that its key falls to, and the
    sums of a type's sizes and prices pick what uses it. The ``types`` rows that come to the driver are as many at every size."""
    part = tables(spark, sf_dir, "part")["part"]
    sums = part.groupBy(F.pmod("p_partkey", F.lit(types)).alias("k")).agg(F.sum("p_size").alias("a"), F.sum(F.floor("p_retailprice")).alias("b"))
    out = []
    for k, a, b in sums.where("k > 0").orderBy("k").collect():
        out.append((a % ((k + 6) // 7), k))
        if k % 12 == 0:
            out.append((k, b % (k + 1)))
        if k % 2 == 0:
            out.append((min(b % types, k), max(b % types, k)))
    return out


def synthetic_schema(seed: int = 7, elements: int = 1515, types: int = 422, max_set_depth: int = 6, shared: int = 200, uses: list[tuple[int, int]] | None = None) -> Schema:
    """A large schema with recursive types, unfolded to ``max_set_depth`` nested sets. Each named type is a record with a few
    leaves, and a set for each use of another type; the elements counted are those of the type definitions. Some sets
    refer to a neighbour within one element of the enclosing set. ``uses`` may take the place of ``type_graph``."""
    rng = random.Random(seed + 1)
    names = [f"t{k}" for k in range(types)]
    links: dict[str, list[str]] = {n: [] for n in names}
    for a, b in type_graph(seed, types, shared=shared) if uses is None else uses:
        links[names[a]].append(names[b])
    leaves = {n: 1 for n in names}
    for _ in range(max(0, elements - types - sum(map(len, links.values())))):
        leaves[rng.choice(names)] += 1
    defined = []
    for n in names:
        rows: list[tuple[str, Node]] = [(f"v{k}", Atom()) for k in range(leaves[n])] + [(f"s{k}_{c}", SetOf(Record((("*", TypeRef(c)),)))) for k, c in enumerate(links[n])]
        defined.append((n, Record(tuple(rows))))
    from weft.schema.loaders import unfold

    schema = Schema("large", Record((("doc", SetOf(Record((("*", TypeRef("t0")),)))),)), types=tuple(defined))
    out = unfold(schema, max_set_depth, 2)
    near: dict[tuple[str, ...], list[tuple[str, ...]]] = {}
    for p in out.sets():
        near.setdefault(p[:-1], []).append(p)
    refs = []
    for p in out.sets():
        others = [q for q in near[p[:-1]] if q != p]
        if len(p) >= 3 and others and rng.random() < 0.25:
            refs.append(Ref(p, (("v0",),), rng.choice(others), (("v0",),), p[:-1]))
    return Schema("large", out.root, refs=tuple(refs), types=out.types)
