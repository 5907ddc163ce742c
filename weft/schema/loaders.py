"""Schemas from Spark types, relational catalogs, DDL and a subset of XML Schema; unfolding of recursive types."""

from __future__ import annotations

import json
import xml.etree.ElementTree as ET
from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import types as T

from weft.schema.types import Atom, Choice, EqualityRule, Key, Node, Record, Ref, Schema, SetOf, TypeRef, path


def from_spark(kind: T.DataType, name: str = "") -> Node:
    """Structs are records, arrays sets; an array of atoms is a set of records with ``_VALUE``, a map a set of (key, value)."""
    if isinstance(kind, T.StructType):
        rows = tuple((f.name, _field(f)) for f in kind.fields)
        if rows and rows[0][0] == "_branch":
            return Choice(rows[1:])
        return Record(rows)
    if isinstance(kind, T.ArrayType):
        inner = from_spark(kind.elementType)
        return SetOf(inner if isinstance(inner, Record) else Record((("_VALUE", inner),)))
    if isinstance(kind, T.MapType):
        return SetOf(Record((("key", from_spark(kind.keyType)), ("value", from_spark(kind.valueType)))))
    return Atom(kind.simpleString())


def _field(f: T.StructField) -> Node:
    node = from_spark(f.dataType)
    return replace(node, required=not f.nullable, attribute=f.name.startswith("_") and f.name != "_VALUE") if isinstance(node, Atom) else node


def load_relational(name: str, tables: dict[str, DataFrame | T.StructType | str], keys=(), refs=(), opaque: tuple[str, ...] = ()) -> Schema:
    """Every table is a top set. ``opaque`` columns (table.column) count as atoms whatever their type."""
    fields = []
    for t, d in tables.items():
        if isinstance(d, str) and not set("<(:") & set(d):  # a flat list of "name type" needs no session
            fields.append((t, SetOf(Record(tuple((n, Atom(k)) for n, k in (x.split() for x in d.split(",")))))))
            continue
        kind = T._parse_datatype_string(d) if isinstance(d, str) else getattr(d, "schema", d)
        of = Record(tuple((f.name, Atom(f.dataType.simpleString()) if f"{t}.{f.name}" in opaque else _field(f)) for f in kind.fields))
        fields.append((t, SetOf(of)))
    return Schema(name, Record(tuple(fields)), tuple(keys), tuple(refs))


def load_nested(name: str, top: dict[str, T.DataType | DataFrame | str], keys=(), refs=()) -> Schema:
    return load_relational(name, top, keys, refs)


# Constraints as a sidecar document

def constraints_from_json(text: str) -> dict:
    """{"keys": [[set, [fields]]], "refs": [[set, [fields], to, [fields], context or null]], "equalities": [[set, [fields]]]}"""
    raw = json.loads(text)
    some = lambda xs: tuple(path(x) for x in xs)
    return {
        "keys": tuple(Key(path(s), some(f)) for s, f in raw.get("keys", [])),
        "refs": tuple(Ref(path(r[0]), some(r[1]), path(r[2]), some(r[3]), path(r[4]) if len(r) > 4 and r[4] else None) for r in raw.get("refs", [])),
        "equalities": tuple(EqualityRule(path(s), some(f)) for s, f in raw.get("equalities", [])),
    }


def constraints_to_json(schema: Schema) -> str:
    say, some = "/".join, lambda xs: ["/".join(x) for x in xs]
    return json.dumps({
        "keys": [[say(k.set_path), some(k.fields)] for k in schema.keys],
        "refs": [[say(r.set_path), some(r.fields), say(r.to), some(r.to_fields), say(r.context) if r.context else None] for r in schema.refs],
        "equalities": [[say(e.set_path), some(e.fields)] for e in schema.equalities],
    })


# XML Schema

_XS = "{http://www.w3.org/2001/XMLSchema}"
#: Simple types of XML Schema as Spark types.
_SIMPLE = {"string": "string", "int": "int", "integer": "bigint", "long": "bigint", "decimal": "decimal(38,18)", "double": "double", "float": "float", "boolean": "boolean", "date": "date", "dateTime": "timestamp"}


def load_xsd(text: str, root: str, max_set_depth: int = 6) -> Schema:
    """A subset: complex types by name or in place, sequence, all, choice, attributes, occurrence bounds, nillable,
    extension and restriction of complex types, mixed content, key and keyref below the root element, recursion
    (unfolded to max_set_depth nested sets)."""
    doc = ET.fromstring(text)
    named = {t.get("name"): t for t in doc.findall(f"{_XS}complexType")}
    simple = {t.get("name"): (t.find(f"{_XS}restriction").get("base") if t.find(f"{_XS}restriction") is not None else "string") for t in doc.findall(f"{_XS}simpleType")}
    elements = {e.get("name"): e for e in doc.findall(f"{_XS}element")}

    def local(q: str | None) -> str:
        return (q or "string").rpartition(":")[2]

    def atom(q: str | None, **flags) -> Atom:
        kind = local(q)
        while kind in simple:
            kind = local(simple[kind])
        return Atom(_SIMPLE.get(kind, "string"), **flags)

    def parts(group: ET.Element) -> list[tuple[str, Node]]:
        out: list[tuple[str, Node]] = []
        for x in group:
            tag = x.tag.removeprefix(_XS)
            if tag == "element":
                out.append(element(x))
            elif tag in ("sequence", "all"):
                out += parts(x)
            elif tag == "choice":
                many = x.get("maxOccurs", "1") != "1"
                node: Node = Choice(tuple(parts(x)))
                before = sum(n.startswith("choice") for n, _ in out)
                out.append((f"choice{before + 1}" if before else "choice", SetOf(Record((("choice", node),))) if many else node))
        return out

    def body(x: ET.Element) -> list[tuple[str, Node]]:
        out: list[tuple[str, Node]] = []
        for inner in x.iter():
            if inner.tag in (f"{_XS}extension", f"{_XS}restriction") and local(inner.get("base")) in named:
                if inner.tag == f"{_XS}extension":
                    out += body(named[local(inner.get("base"))])
                x = inner
                break
        for a in x.findall(f"{_XS}attribute"):
            out.append((a.get("name"), atom(a.get("type"), attribute=True, required=a.get("use") == "required")))
        if x.get("mixed") == "true":
            out.append(("_content", SetOf(Record((("_kind", Atom()), ("_VALUE", Atom()))))))
        return out + parts(x)

    def content(x: ET.Element, required: bool) -> Node:
        kind = x.get("type")
        if kind and local(kind) in named:
            return TypeRef(local(kind))
        inline = x.find(f"{_XS}complexType")
        return Record(tuple(body(inline))) if inline is not None else atom(kind, required=required, nillable=x.get("nillable") == "true")

    def element(x: ET.Element) -> tuple[str, Node]:
        name = x.get("name") or local(x.get("ref"))
        node = content(elements[name] if x.get("ref") else x, x.get("minOccurs", "1") != "0")
        if x.get("maxOccurs", "1") != "1":
            node = SetOf(node if isinstance(node, Record) else Record((("_VALUE", node),))) if not isinstance(node, TypeRef) else SetOf(Record((("*", node),)))
        return name, node

    top = elements[root]
    schema = Schema(root, Record((element(top),)), types=tuple((n, Record(tuple(body(t)))) for n, t in named.items()))
    schema = unfold(schema, max_set_depth)
    by_last = {}
    for p in schema.sets():
        by_last.setdefault(p[-1], p)
    keys, refs, known = [], [], {}
    for x in top.iter():
        if x.tag in (f"{_XS}key", f"{_XS}unique"):
            at = by_last.get(x.find(f"{_XS}selector").get("xpath").rpartition("/")[2])
            fields = tuple((f.get("xpath").lstrip("@"),) for f in x.findall(f"{_XS}field"))
            known[x.get("name")] = (at, fields)
            if at:
                keys.append(Key(at, fields))
    for x in top.iter(f"{_XS}keyref"):
        at = by_last.get(x.find(f"{_XS}selector").get("xpath").rpartition("/")[2])
        to = known.get(local(x.get("refer")))
        if at and to and to[0]:
            shared = [p for p in schema.enclosing(at) if p in schema.enclosing(to[0]) and p != to[0]]
            refs.append(Ref(at, tuple((f.get("xpath").lstrip("@"),) for f in x.findall(f"{_XS}field")), to[0], to[1], shared[-1] if shared else None))
    return schema.with_constraints(keys, refs)


def unfold(schema: Schema, max_set_depth: int = 6, max_type_visits: int = 2) -> Schema:
    """Replace named types by their content, until a branch has max_set_depth nested sets or has used a type max_type_visits times."""
    types = dict(schema.types)

    def inner(node: Node, depth: int, used: tuple[str, ...]) -> Node | None:
        if isinstance(node, TypeRef):
            if used.count(node.name) >= max_type_visits:
                return None
            return inner(types[node.name], depth, (*used, node.name))
        if isinstance(node, SetOf):
            if depth >= max_set_depth:
                return None
            fields = node.of.fields
            got = inner(fields[0][1], depth + 1, used) if len(fields) == 1 and fields[0][0] == "*" else inner(node.of, depth + 1, used)
            return SetOf(got) if isinstance(got, Record) else None
        if isinstance(node, Record | Choice):
            rows = node.fields if isinstance(node, Record) else node.branches
            kept = tuple((n, g) for n, t in rows if (g := inner(t, depth, used)) is not None)
            return replace(node, fields=kept) if isinstance(node, Record) else replace(node, branches=kept)
        return node

    return replace(schema, root=inner(schema.root, 0, ()))
