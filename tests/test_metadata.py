"""Tableaux, order, sessions: definitions as properties, and the running example."""

from hypothesis import given, settings
from hypothesis import strategies as st

from weft.mapping.logical import adapt, build_mapping, compose, count_interpretations, interpretations
from weft.mapping.session import Correspondence, Session, is_sub_skeleton, suggest
from weft.mapping.tableau import Cond, Limits, Tableau, TableauOrder, Var, all_tableaux, chase, custom_tableau, embeddings, is_sub, parse_tableau, primary_path, tableau_of, unify
from weft.measure import metadata
from weft.schema.loaders import constraints_from_json, constraints_to_json, from_spark, load_relational, load_xsd
from weft.schema.types import Atom, Choice, Key, Record, Ref, Schema, SetOf, path, record, set_of, to_spark
from weft.workloads.fixtures import HEADER, LINES, PARTS, SALES, SUPPLIERS, synthetic_schema

ONE = lambda *xs: tuple((x,) for x in xs)


def relational(composite=False, merge_keys=True):
    tables = {
        "orders": "o_orderkey bigint, o_orderstatus string, o_orderdate timestamp_ntz, o_orderpriority string, o_totalprice double",
        "order_part": "op_key string, op_orderkey bigint, op_partkey bigint, p_name string, p_brand string, p_type string",
        "order_supplier": "os_key string, os_orderkey bigint, os_suppkey bigint, s_name string",
        "line_fact": "lf_os string, lf_op string, lf_orderkey bigint, lf_suppkey bigint, lf_partkey bigint, l_quantity double, l_extendedprice double",
    }
    refs = [Ref(("order_part",), ONE("op_orderkey"), ("orders",), ONE("o_orderkey")), Ref(("order_supplier",), ONE("os_orderkey"), ("orders",), ONE("o_orderkey"))]
    if composite:
        refs += [Ref(("line_fact",), ONE("lf_orderkey", "lf_suppkey"), ("order_supplier",), ONE("os_orderkey", "os_suppkey")), Ref(("line_fact",), ONE("lf_orderkey", "lf_partkey"), ("order_part",), ONE("op_orderkey", "op_partkey"))]
    else:
        refs += [Ref(("line_fact",), ONE("lf_os"), ("order_supplier",), ONE("os_key")), Ref(("line_fact",), ONE("lf_op"), ("order_part",), ONE("op_key"))]
    return load_relational("source", tables, [Key(("orders",), ONE("o_orderkey"))] if merge_keys else [], refs)


def corrs(pairs):
    return [Correspondence(f"c{k:02d}", path(a), path(b)) for k, (a, b) in enumerate(pairs)]


def test_chase_finds_two_occurrences_and_keys_prove_them_equal():
    assert [len(t.vars) for t in all_tableaux(relational())] == [1, 2, 2, 5]
    t = tableau_of(relational(), ("line_fact",))
    assert len(t.over(("orders",))) == 2
    assert len(tableau_of(relational(True), ("line_fact",)).vars) == 4
    assert len(chase(relational(True), primary_path(relational(True), ("line_fact",)), merge=False).vars) == 5


def test_reference_in_context_shares_the_scope():
    t = tableau_of(SALES, path("order/header/supplier_list/supplier/line_list/line"))
    assert len(t.vars) == 4 and len(t.over(("order",))) == 1 and len(t.conds) == 1


def test_cyclic_references_end():
    s = load_relational("s", {"emp": "id int, boss int"}, [Key(("emp",), ONE("id"))], [Ref(("emp",), ONE("boss"), ("emp",), ONE("id"))])
    t = tableau_of(s, ("emp",))
    assert len(t.vars) == 2 and t.truncated
    assert len(tableau_of(s, ("emp",), Limits(max_ref_visits=3)).vars) == 4


def test_render_and_parse_agree():
    for s in (relational(), SALES):
        for t in all_tableaux(s):
            assert parse_tableau(t.render(), s).render() == t.render()


def test_example_mappings_and_redundancy():
    s = Session(relational(), SALES)
    s.apply(corrs(HEADER + PARTS + SUPPLIERS + LINES))
    assert s.pairs() == 16 and len(s.candidates()) == 16
    assert [(k.s, k.t) for k in s.skeletons()] == [(0, 0), (1, 1), (2, 2), (3, 3)]
    small = Session(relational(), SALES)
    small.apply(corrs(HEADER[:2]))
    assert [(k.s, k.t) for k in small.skeletons()] == [(0, 0)]
    for k in s.candidates():
        assert any(w.covered == k.covered and s.sides[0].is_below(w.s, k.s) and s.sides[1].is_below(w.t, k.t) for w in s.skeletons())


def test_ambiguity_and_required_leaf():
    s = Session(relational(), SALES)
    s.apply(corrs(HEADER + PARTS + SUPPLIERS + LINES))
    k = s.skeletons()[-1]
    assert count_interpretations(s, k) == 2 ** len(HEADER) == len(list(interpretations(s, k)))
    m = build_mapping(s, k)
    line = next(v for v, x in enumerate(m.t.vars) if x.set_path[-1] == "line")
    part = next(v for v, x in enumerate(m.t.vars) if x.set_path[-1] == "part")
    assert m.value(line, ("part_id",)) == m.value(part, ("id",)) and m.value(part, ("id",)).skolem.endswith("part/id")
    assert "make y0 in order" in m.render()
    unified = Session(relational(True), SALES)
    unified.apply(corrs(HEADER + PARTS + SUPPLIERS + LINES))
    assert count_interpretations(unified, unified.skeletons()[-1]) == 1


LEAVES_S, LEAVES_T = relational().leaves(), SALES.leaves()
edits = st.lists(st.tuples(st.integers(0, len(LEAVES_S) - 1), st.integers(0, len(LEAVES_T) - 1), st.booleans()), max_size=12)


@settings(max_examples=40, deadline=None)
@given(edits)
def test_incremental_state_equals_rebuilt(ops):
    s = Session(relational(), SALES)
    kept = {}
    for n, (a, b, drop) in enumerate(ops):
        c = Correspondence(f"k{n}", LEAVES_S[a], LEAVES_T[b])
        before = set(s.skeletons())
        delta = s.add(c)
        assert set(s.skeletons()) == (before | delta.added) - delta.removed
        kept[c.id] = c
        if drop:
            s.remove(c.id)
            assert set(s.skeletons()) == before
            del kept[c.id]
    again = Session(relational(), SALES)
    again.apply(kept.values())
    assert {(k.s, k.t, k.covered) for k in s.skeletons()} == {(k.s, k.t, k.covered) for k in again.skeletons()}


def brute(a, b):
    from itertools import permutations

    have = set(b.conds) | {Cond(c.right, c.right_field, c.left, c.left_field) for c in b.conds}
    for p in permutations(range(len(b.vars)), len(a.vars)):
        if all(b.vars[q].set_path == v.set_path and (v.parent is None) == (b.vars[q].parent is None) and (v.parent is None or b.vars[q].parent == p[v.parent]) for v, q in zip(a.vars, p, strict=True)) and all(Cond(p[c.left], c.left_field, p[c.right], c.right_field) in have for c in a.conds):
            return True
    return False


def small_tableaux():
    var = st.sampled_from([("r",), ("s",)])
    return st.lists(var, min_size=1, max_size=4).flatmap(lambda vs: st.lists(st.tuples(st.integers(0, len(vs) - 1), st.sampled_from("ab"), st.integers(0, len(vs) - 1), st.sampled_from("ab")), max_size=3).map(lambda cs: Tableau(vs[-1], tuple(Var(v) for v in vs), tuple(Cond(i, (f,), j, (g,)) for i, f, j, g in cs))))


@settings(max_examples=80, deadline=None)
@given(small_tableaux(), small_tableaux())
def test_sub_tableau_by_definition(a, b):
    assert is_sub(a, a)
    assert is_sub(a, b) == brute(a, b)
    wider = Tableau(b.of, (*b.vars, Var(("t",))), b.conds)
    assert is_sub(b, wider) and (not is_sub(a, b) or is_sub(a, wider))
    assert is_sub_skeleton((a, b), (a, wider))
    order = TableauOrder.of([a, b, wider])
    assert order.is_below(0, 1) == is_sub(a, b) and order.is_below(1, 2) and next(embeddings(b, wider), None) is not None


def test_hybrid_is_basic_without_a_bound_and_covers_every_correspondence():
    schema = synthetic_schema(elements=120, types=30, shared=8, max_set_depth=4)
    leaves = schema.leaves()[::9]
    pairs = [Correspondence(f"c{k}", p, p) for k, p in enumerate(leaves)]
    basic, free, capped = Session(schema, schema), Session(schema, schema, cap=10**6), Session(schema, schema, cap=4)
    for s in (basic, free, capped):
        s.apply(pairs)
    named = lambda s: {(s.sides[0].tableaux[k.s].of, s.sides[1].tableaux[k.t].of) for k in s.skeletons()}
    assert named(basic) == named(free)
    assert {i for k in capped.skeletons() for i in k.covered} == {c.id for c in pairs}
    assert metadata.completeness(basic, capped) <= 1 and metadata.completeness(basic, free) == 1
    strict = Session(schema, schema, cap=4, cap_mode="strict")
    assert len(strict.sides[0].tableaux) == 4


def test_large_schema_counts_and_loss_of_a_bound():
    schema = synthetic_schema()
    assert max(len(schema.enclosing(p)) for p in schema.sets()) == 6
    basic, capped, strict = Session(schema, schema), Session(schema, schema, cap=110), Session(schema, schema, cap=110, cap_mode="strict")
    assert [len(x.sides[0].tableaux) for x in (basic, capped, strict)] == [1035, 118, 110]
    few = Session(schema, schema, cap=10)
    shares = [metadata.association_share(basic.sides[0], x.sides[0], schema) for x in (few, strict, capped, basic)]
    assert 0 < shares[0] < shares[1] < shares[2] < 0.5 and shares[3] == 1
    before = metadata.association_share(basic.sides[0], capped.sides[0], schema)
    deep = next(p for p in schema.leaves() if len(schema.enclosing(p)) == 6)
    delta = capped.add(Correspondence("deep", deep, deep))
    assert len(delta.added) == 1 and len(capped.sides[0].tableaux) == 119
    assert metadata.association_share(basic.sides[0], capped.sides[0], schema) > before
    assert not basic.truncated() or all(schema.refs for _ in basic.truncated())


def test_bounds_that_cut_are_told():
    """A chain of 30 references is followed to its end; with a bound, the tableau says that it was cut."""
    names = [f"r{k}" for k in range(30)]
    s = load_relational("s", {n: "id int, up int" for n in names}, [], [Ref((a,), ONE("up"), (b,), ONE("id")) for a, b in zip(names, names[1:])])
    assert len(tableau_of(s, ("r0",)).vars) == 30 and not tableau_of(s, ("r0",)).truncated
    cut = Session(s, s, limits=Limits(max_vars=24))
    assert len(cut.sides[0].tableaux[0].vars) == 24 and ("source", ("r0",)) in cut.truncated() and ("source", ("r20",)) not in cut.truncated()


def test_composition_and_custom_tableau():
    a = load_relational("a", {"r": "x int, y int"})
    b = Schema("b", record(m=set_of(u="int", v="int")))
    c = Schema("c", record(t=set_of(w="int")))
    first, second = Session(a, b), Session(b, c)
    first.apply([Correspondence("1", path("r/x"), path("m/u")), Correspondence("2", path("r/y"), path("m/v"), "{0} + 1")])
    second.apply([Correspondence("3", path("m/v"), path("t/w"), "{0} * 2")])
    (m,) = compose(first.mappings(), second.mappings())
    assert m.value(0, ("w",)).sql == "({0} + 1) * 2" and m.value(0, ("w",)).args == ((0, ("y",)),)
    t = custom_tableau(a, [("r",), ("r",)], [Cond(0, ("x",), 1, ("y",), "<")])
    n = first.add_tableau("source", t)
    assert first.sides[0].is_below(0, n)


def test_adaptation_and_suggestions():
    s = Session(relational(), SALES)
    s.apply(corrs(HEADER[:2]))
    changed = load_relational("source", {"orders": "key bigint, o_orderstatus string"})
    out, broken = adapt(s, source=changed, renamed={path("orders/o_orderkey"): path("orders/key")})
    assert not broken and len(out.corrs) == 2
    _, broken = adapt(s, source=load_relational("source", {"orders": "o_orderkey bigint"}))
    assert broken == ["c01"]
    assert any(a == path("orders/o_orderstatus") for a, b, _ in suggest(relational(), SALES))


XSD = """<xs:schema xmlns:xs="http://www.w3.org/2001/XMLSchema"><xs:complexType name="base"><xs:sequence><xs:element name="note" type="xs:string" minOccurs="0"/></xs:sequence><xs:attribute name="id" type="xs:int" use="required"/></xs:complexType>
<xs:complexType name="node"><xs:complexContent><xs:extension base="base"><xs:sequence><xs:element name="node" type="node" maxOccurs="unbounded"/><xs:choice><xs:element name="a" type="xs:int"/><xs:element name="b" type="xs:double"/></xs:choice></xs:sequence></xs:extension></xs:complexContent></xs:complexType>
<xs:element name="root"><xs:complexType><xs:sequence><xs:element name="node" type="node" maxOccurs="unbounded"/><xs:element name="use" maxOccurs="unbounded"><xs:complexType><xs:attribute name="of" type="xs:int"/></xs:complexType></xs:element></xs:sequence></xs:complexType>
<xs:key name="k"><xs:selector xpath="node"/><xs:field xpath="@id"/></xs:key><xs:keyref name="r" refer="k"><xs:selector xpath="use"/><xs:field xpath="@of"/></xs:keyref></xs:element></xs:schema>"""


def test_xml_schema_subset():
    s = load_xsd(XSD, "root", 3)
    assert path("root/node/node") in s.sets() and s.at(path("root/node/id")) == Atom("int", required=True, attribute=True)
    assert isinstance(s.at(path("root/node/choice")), Choice) and s.refs[0].to == path("root/node")
    assert s.at(path("root/node/note")) == Atom("string")


def test_spark_types_round_trip_and_constraints(spark):
    kind = to_spark(SALES.root)
    assert to_spark(from_spark(kind)) == kind
    s = relational()
    got = constraints_from_json(constraints_to_json(s))
    assert got["keys"] == s.keys and [r.to for r in got["refs"]] == [r.to for r in s.refs]
    assert isinstance(from_spark(to_spark(SetOf(Record((("x", Atom("int")),))))), SetOf)


def test_unify_is_idempotent():
    s = relational(True)
    for t in all_tableaux(s):
        assert unify(s, t) == t
