"""The query graph: for each set of the target, which mappings fill it, with which values, under which identifier."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from weft.functions.skolem import normal, skolem
from weft.mapping.logical import Mapping, Term, complete
from weft.operators.source_join import column_name, tableau_df
from weft.plans.rules import drop_total_references, implied_elsewhere, used_leaves
from weft.schema.types import Path, Schema


def atom_name(leaf: Path) -> str:
    return "a__" + "__".join(leaf)


def child_name(set_path: Path, child: Path) -> str:
    return "s__" + "__".join(child[len(set_path) :])


@dataclass(frozen=True)
class SetNode:
    path: Path
    atoms: tuple[Path, ...]
    children: tuple[Path, ...]
    key: tuple[Path, ...] | None


@dataclass
class QueryGraph:
    target: Schema
    top: Path
    mappings: list[Mapping]
    nodes: dict[Path, SetNode] = field(default_factory=dict)

    def under(self, p: Path) -> list[Path]:
        """p and all sets below it, parents first."""
        out = [p]
        for c in self.nodes[p].children:
            out += self.under(c)
        return out

    def implied(self) -> set[tuple[int, int]]:
        """(mapping, variable) whose rows come from another mapping anyway."""
        return implied_elsewhere(self.mappings, {p: n.atoms for p, n in self.nodes.items()})

    def deps(self, p: Path, leaf: Path) -> list[tuple[str, Term]]:
        """What a target leaf's value depends on, for each mapping that fills its set."""
        return [(m.name, t) for m in self.mappings for (v, q), t in m.values if m.t.vars[v].set_path == p and q == leaf]


def build_graph(mappings: list[Mapping], top: Path, eliminate: bool = False) -> QueryGraph:
    """Graph for one top set. ``eliminate`` drops joins along references declared total."""
    target = mappings[0].target
    mine = [complete(m) for m in mappings if m.t.vars[0].set_path == top]
    graph = QueryGraph(target, top, [drop_total_references(m) for m in mine] if eliminate else mine)

    def add(p: Path):
        kids = tuple(target.child_sets(p))
        key = next((k.fields for k in target.keys if k.set_path == p), None)
        graph.nodes[p] = SetNode(p, tuple(target.atoms_of(p)), kids, key)
        for c in kids:
            add(c)

    add(top)
    return graph


def source_rows(m: Mapping, sources: dict[str, DataFrame]) -> DataFrame:
    return tableau_df(m.s, sources, used_leaves(m), m.where, dict(m.how))


def value_column(t: Term, encoding: str = "digest") -> Column:
    if t.skolem:
        return skolem(t.skolem, [value_column(a) for a in t.of], encoding)
    if callable(t.sql):
        return t.sql(*[F.col(f"`{column_name(v, p)}`") for v, p in t.args])
    return F.expr(t.sql.format(*[f"`{column_name(v, p)}`" for v, p in t.args]))


def element_columns(graph: QueryGraph, m: Mapping, v: int) -> dict[str, Column]:
    """Atoms of a target variable's element, by column name; nulls where the mapping gives none."""
    node = graph.nodes[m.t.vars[v].set_path]
    out = {}
    for leaf in node.atoms:
        t = m.value(v, leaf)
        kind = graph.target.at((*node.path, *leaf)).type
        value = (value_column(t) if t else F.lit(None)).cast(kind)
        out[atom_name(leaf)] = normal(value, T._parse_datatype_string(kind)) if t and ("double" in kind or "float" in kind) else value
    return out


def lineage(m: Mapping, v: int) -> list[int]:
    """Target variables from the top one down to v."""
    out = [v]
    while m.t.vars[out[0]].parent is not None:
        out.insert(0, m.t.vars[out[0]].parent)
    return out
