"""The nested relational model: atoms, records, sets and choices, with keys and references beside them.

A relational table and a repeatable element are both sets. The model is immutable and lives on the
driver; it describes schemas, never data.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field, replace

from pyspark.sql import types as T

Path = tuple[str, ...]


@dataclass(frozen=True)
class Atom:
    type: str = "string"
    required: bool = False
    nillable: bool = False
    attribute: bool = False


@dataclass(frozen=True)
class Record:
    fields: tuple[tuple[str, Node], ...] = ()

    def get(self, name: str) -> Node:
        for n, t in self.fields:
            if n == name:
                return t
        raise KeyError(name)


@dataclass(frozen=True)
class SetOf:
    of: Record


@dataclass(frozen=True)
class Choice:
    """Alternatives; as data, a struct with a ``_branch`` tag and one nullable field for each branch."""

    branches: tuple[tuple[str, Node], ...] = ()


@dataclass(frozen=True)
class TypeRef:
    """Use of a named, perhaps recursive type."""

    name: str


Node = Atom | Record | SetOf | Choice | TypeRef


@dataclass(frozen=True)
class Key:
    set_path: Path
    fields: tuple[Path, ...]


@dataclass(frozen=True)
class Ref:
    """fields of a set's element refer to to_fields of another set's; within one element of context, if given."""

    set_path: Path
    fields: tuple[Path, ...]
    to: Path
    to_fields: tuple[Path, ...]
    context: Path | None = None
    total: bool = False
    name: str = ""


@dataclass(frozen=True)
class EqualityRule:
    """Elements of a set that agree on these fields are one element, though no key says so."""

    set_path: Path
    fields: tuple[Path, ...]


@dataclass(frozen=True)
class Schema:
    name: str
    root: Record
    keys: tuple[Key, ...] = ()
    refs: tuple[Ref, ...] = ()
    equalities: tuple[EqualityRule, ...] = ()
    types: tuple[tuple[str, Node], ...] = ()
    order: dict = field(default_factory=dict, compare=False, hash=False)

    def at(self, path: Path) -> Node:
        """The node at a path; sets and choices are stepped into."""
        here: Node = self.root
        for step in path:
            if isinstance(here, SetOf):
                here = here.of
            here = dict(here.branches)[step] if isinstance(here, Choice) else here.get(step)
        return here

    def sets(self) -> list[Path]:
        """Paths of all sets, in document order."""
        return [p for p, n in self.walk() if isinstance(n, SetOf)]

    def walk(self) -> Iterator[tuple[Path, Node]]:
        def inner(path: Path, node: Node):
            yield path, node
            if isinstance(node, SetOf):
                node = node.of
            for n, t in node.fields if isinstance(node, Record) else node.branches if isinstance(node, Choice) else ():
                yield from inner((*path, n), t)

        for n, t in self.root.fields:
            yield from inner((n,), t)

    def leaves(self) -> list[Path]:
        return [p for p, n in self.walk() if isinstance(n, Atom)]

    def set_of(self, path: Path) -> Path:
        """The innermost set that encloses a leaf or set (itself not counted); () for the root."""
        for k in range(len(path) - 1, 0, -1):
            if isinstance(self.at(path[:k]), SetOf):
                return path[:k]
        return ()

    def enclosing(self, path: Path) -> list[Path]:
        """Sets from the outermost down to the given one."""
        return [path[:k] for k in range(1, len(path) + 1) if isinstance(self.at(path[:k]), SetOf)]

    def atoms_of(self, set_path: Path) -> list[Path]:
        """Leaf paths, relative to an element, that are reached without entering another set."""
        out: list[Path] = []

        def inner(path: Path, node: Node):
            if isinstance(node, Atom):
                out.append(path)
            elif not isinstance(node, SetOf):
                for n, t in node.fields if isinstance(node, Record) else node.branches if isinstance(node, Choice) else ():
                    inner((*path, n), t)

        for n, t in (self.at(set_path).of if set_path else self.root).fields:
            inner((n,), t)
        return out

    def child_sets(self, set_path: Path) -> list[Path]:
        return [p for p in self.sets() if len(p) > len(set_path) and self.set_of(p) == set_path and p[: len(set_path)] == set_path]

    def with_constraints(self, keys=(), refs=(), equalities=()) -> Schema:
        return replace(self, keys=(*self.keys, *keys), refs=(*self.refs, *refs), equalities=(*self.equalities, *equalities))


def path(text: str) -> Path:
    return tuple(text.split("/")) if text else ()


def record(**fields: Node | str) -> Record:
    return Record(tuple((k, Atom(v) if isinstance(v, str) else v) for k, v in fields.items()))


def set_of(**fields: Node | str) -> SetOf:
    return SetOf(record(**fields))


def to_spark(node: Node, name_of=lambda n, a: n) -> T.DataType:
    """Spark type of a node; attributes get the XML source's prefix when name_of says so."""
    if isinstance(node, Atom):
        return T._parse_datatype_string(node.type)
    if isinstance(node, SetOf):
        return T.ArrayType(to_spark(node.of, name_of))
    if isinstance(node, TypeRef):
        raise ValueError(f"unfold the type {node.name} first")
    rows = node.fields if isinstance(node, Record) else (("_branch", Atom()), *node.branches)
    return T.StructType([T.StructField(name_of(n, isinstance(t, Atom) and t.attribute), to_spark(t, name_of), not (isinstance(t, Atom) and t.required)) for n, t in rows])


def xml_name(name: str, attribute: bool) -> str:
    return f"_{name}" if attribute else name
