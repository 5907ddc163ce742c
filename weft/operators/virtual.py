"""Target queries without a target: a virtual view, and unfolding of nested reads onto shredded blocks."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from weft.mapping.logical import Mapping
from weft.operators.target import fused, shred
from weft.plans.graph import QueryGraph, atom_name, build_graph, child_name, element_columns, lineage, source_rows
from weft.schema.types import Path


def virtual_view(mappings: list[Mapping], top: Path, sources: dict[str, DataFrame], name: str, row_limit: int | None = None) -> DataFrame:
    """A temporary view over the plan; filters on the top element's atoms reach the scans of the sources. With a row_limit,
    a target with more children of one parent is refused (``unnest`` reads such a target without arrays)."""
    if row_limit is not None:
        from weft.operators.exchange import fits_rows

        if not fits_rows(build_graph(mappings, top), sources, row_limit):
            raise ValueError(f"a parent has more than {row_limit} children: read the target with unnest")
    df = fused(mappings, top, sources)
    df.createOrReplaceTempView(name)
    return df


def unnest(mappings: list[Mapping], chain: list[Path], sources: dict[str, DataFrame]) -> DataFrame:
    """Elements along a chain of sets, outermost first, as rows ``<set>__<leaf>``: reads their blocks and joins them on
    set identifiers, so no array is built to be exploded again, and other sets are not touched."""
    graph = build_graph(mappings, chain[0])
    keep = set(chain)
    for p in list(graph.nodes):
        graph.nodes[p] = type(graph.nodes[p])(p, graph.nodes[p].atoms, tuple(c for c in graph.nodes[p].children if c in keep), graph.nodes[p].key)
    blocks = shred(graph, sources)
    out = None
    for k, p in enumerate(chain):
        df = blocks[p].select(*[F.col(atom_name(a)).alias(f"{p[-1]}__{'__'.join(a)}") for a in graph.nodes[p].atoms], *(["member_of"] if k else []), *[child_name(p, c) for c in graph.nodes[p].children])
        if k:
            link = child_name(chain[k - 1], p)
            out = out.join(df.withColumnRenamed("member_of", link), link).drop(link)
        else:
            out = df
    return out


def flat_name(p: Path, leaf: Path) -> str:
    return f"{p[-1]}__{'__'.join(leaf)}"


def flat_elements(graph: QueryGraph, p: Path, sources: dict[str, DataFrame]) -> DataFrame:
    """The elements of a set with the atoms of all sets around them, as rows ``<set>__<leaf>``: those of every mapping that
    fills the set, made distinct. There are neither arrays nor identifiers, and rows that a join has dealt out by one of the
    atoms are made distinct where they are."""
    implied, parts = graph.implied(), []
    for k, m in enumerate(graph.mappings):
        for v, var in enumerate(m.t.vars):
            if var.set_path == p and (k, v) not in implied:
                cols = [c.alias(flat_name(m.t.vars[u].set_path, a)) for u in lineage(m, v) for a, c in zip(graph.nodes[m.t.vars[u].set_path].atoms, element_columns(graph, m, u).values(), strict=True)]
                parts.append(source_rows(m, sources).select(*cols))
    return reduce(DataFrame.unionByName, parts).distinct()


def sizes(graph: QueryGraph, p: Path, sources: dict[str, DataFrame], below: list[Path]) -> DataFrame:
    """The elements of p as in ``flat_elements``, with the number of elements of each set of ``below`` inside each (``n__<set>``,
    long): what the sizes of nested arrays would tell, by grouping level by level. A mapping that fills a set fills those around
    it, so a set's rows name all elements that hold some."""
    own = [flat_name(q, a) for q in graph.target.enclosing(p) for a in graph.nodes[q].atoms]
    parts = [flat_elements(graph, p, sources)]
    for c in graph.nodes[p].children:
        inner = [q for q in below if q[: len(c)] == c]
        if inner:
            deeper = [q for q in inner if q != c]
            df = sizes(graph, c, sources, deeper)
            parts.append(df.groupBy(*own).agg(*[(F.count("*") if q == c else F.sum(f"n__{q[-1]}")).alias(f"n__{q[-1]}") for q in inner]))
    if len(parts) == 1:
        return parts[0]
    every = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), parts)
    return every.groupBy(*own).agg(*[F.coalesce(F.sum(f"n__{q[-1]}"), F.lit(0).cast("long")).alias(f"n__{q[-1]}") for q in below])
