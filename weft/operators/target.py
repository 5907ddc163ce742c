"""Ways to build a nested target from mappings.

* ``shred`` and ``assemble``: flat duplicate-free blocks with set identifiers, then joins from the
  deepest set up. Fragments of one element made by several mappings merge (deep union).
* ``fused``: the same target by grouping only. Each level is one tagged union and one grouping; there
  are no identifiers and no joins but those of the source patterns.
* ``nested_basic``, ``nested_distinct``, ``concatenated``: baselines without merging.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from weft.functions.skolem import skolem
from weft.mapping.logical import Mapping
from weft.plans.graph import QueryGraph, atom_name, build_graph, child_name, element_columns, lineage, source_rows
from weft.plans.rules import distinct_is_needless, key_only_arguments
from weft.schema.types import Choice, Path, Record, SetOf, to_spark


def element(graph: QueryGraph, p: Path) -> list[Column]:
    """Fields of a set's element from its atom and child columns, nested as in the target schema."""

    def of(node, leaf: Path) -> Column:
        if isinstance(node, SetOf):
            return F.col(child_name(p, (*p, *leaf)))
        if isinstance(node, Record | Choice):
            rows = node.fields if isinstance(node, Record) else node.branches
            inner = [of(t, (*leaf, n)).alias(n) for n, t in rows]
            if isinstance(node, Choice):
                tag = F.coalesce(*[F.when(of(t, (*leaf, n)).isNotNull(), F.lit(n)) for n, t in rows])
                inner.insert(0, tag.alias("_branch"))
            return F.struct(*inner)
        return F.col(atom_name(leaf))

    return [of(t, (n,)).alias(n) for n, t in graph.target.at(p).of.fields]


def shred(graph: QueryGraph, sources: dict[str, DataFrame], encoding: str = "digest", by_key: bool = False, rows=None, trust_keys: bool = False, distinct: bool = True, leaves: bool = True) -> dict[Path, DataFrame]:
    """A block for each set under the top one: ``member_of`` (below the top), atoms, and an identifier for each child set.

    Every identifier is a function of the target path, the enclosing set's identifier and the element's atoms (its
    declared key only, with by_key), whatever the mapping, so children meet parents from other mappings.
    ``rows`` may hold joined source rows by mapping name (a shared prefix that was written once). With ``trust_keys``,
    a block of one mapping is not made distinct where its atoms hold a key of every source variable (declared keys must hold);
    without ``distinct``, none is, and without ``leaves``, none of a set that holds no other (``assemble`` takes its rows as a set).
    """
    parts: dict[Path, list[DataFrame]] = {}
    unique: dict[Path, list[bool]] = {}
    implied = graph.implied()
    for k, m in enumerate(graph.mappings):
        if all((k, v) in implied for v in range(len(m.t.vars))):
            continue
        df = rows[m.name] if rows and m.name in rows else source_rows(m, sources)
        for v in range(len(m.t.vars)):
            if (k, v) in implied:
                continue
            inside: Column | None = None
            cols: dict[str, Column] = {}
            for u in lineage(m, v):
                node = graph.nodes[m.t.vars[u].set_path]
                cols = element_columns(graph, m, u)
                own = key_only_arguments(node.key if by_key else None, list(node.atoms))
                args = [cols[atom_name(a)] for a in own]
                if u == v:
                    head = [inside.alias("member_of")] if inside is not None else []
                    plain = {t.args[0] for u2 in lineage(m, v) for a in graph.nodes[m.t.vars[u2].set_path].atoms if (t := m.value(u2, a)) and t.sql == "{0}"}
                    unique.setdefault(node.path, []).append(trust_keys and distinct_is_needless(m, plain))
                    parts.setdefault(node.path, []).append(df.select(*head, *[c.alias(k) for k, c in cols.items()]))
                else:
                    nxt = m.t.vars[lineage(m, v)[lineage(m, v).index(u) + 1]].set_path
                    inside = skolem("/".join(nxt), args, encoding, inside)
    out = {}
    for p, dfs in parts.items():
        df, node = reduce(DataFrame.unionByName, dfs), graph.nodes[p]
        df = df if unique[p] == [True] or not distinct or not (leaves or node.children or p == graph.top) else df.distinct()
        # identifiers of child sets are functions of what is distinct already
        args = [F.col(atom_name(a)) for a in key_only_arguments(node.key if by_key else None, list(node.atoms))]
        inside = F.col("member_of") if "member_of" in df.columns else None
        out[p] = df.select("*", *[skolem("/".join(c), args, encoding, inside).alias(child_name(p, c)) for c in node.children])
    return out


def assemble(graph: QueryGraph, blocks: dict[Path, DataFrame]) -> DataFrame:
    """Nested target: children of one identifier become the sorted array of the parent that has it; none, an empty array."""

    def build(p: Path) -> DataFrame:
        df = blocks[p]
        for c in graph.nodes[p].children:
            name = child_name(p, c)
            if c in blocks:
                kids = build(c)
                kids = kids.groupBy("member_of").agg(F.array_sort(F.collect_set(F.struct(*element(graph, c)))).alias("kids")).withColumnRenamed("member_of", name)
                df = df.join(kids, name, "left").withColumn(name, F.coalesce("kids", F.array().cast(to_spark(graph.target.at(c))))).drop("kids")
            else:
                df = df.withColumn(name, F.array().cast(to_spark(graph.target.at(c))))
        return df

    return build(graph.top).select(*element(graph, graph.top))


def deep_union(mappings: list[Mapping], top: Path, sources: dict[str, DataFrame], encoding: str = "binary", by_key: bool = False, eliminate: bool = False, rows=None) -> DataFrame:
    """Blocks put together. Identifiers are not in the result, so they have 16 bytes instead of 32 digits; ``rows`` as in ``shred``."""
    graph = build_graph(mappings, top, eliminate)
    if by_key:
        return assemble(graph, _merged_by_key(graph, shred(graph, sources, encoding, True, rows)))
    return assemble(graph, shred(graph, sources, encoding, rows=rows, leaves=False))


def _merged_by_key(graph: QueryGraph, blocks: dict[Path, DataFrame]) -> dict[Path, DataFrame]:
    """Rows of a keyed set that differ only where one has nulls become one. Rows that contradict each other are not mixed:
    the one with the most values stays (then the greatest); ``key_conflicts`` lists them."""
    out = {}
    for p, df in blocks.items():
        node = graph.nodes[p]
        if node.key:
            names = _key_names(node, df)
            rest = [c for c in df.columns if c not in names]
            filled = reduce(lambda a, b: a + b, [F.col(c).isNotNull().cast("int") for c in rest], F.lit(0))
            best = df.groupBy(*names).agg(F.max(F.struct(filled.alias("filled"), *rest)).alias("best"), _contradiction(rest).alias("differ"), *[F.max(c).alias(f"max_{c}") for c in rest])
            df = best.select(*names, *[F.when(F.col("differ"), F.col(f"best.`{c}`")).otherwise(F.col(f"max_{c}")).alias(c) for c in rest])
        out[p] = df
    return out


def _key_names(node, df: DataFrame) -> list[str]:
    return [c for c in df.columns if c == "member_of"] + [atom_name(k) for k in node.key]


def _contradiction(columns: list[str]) -> Column:
    """Whether some column has two values in a group."""
    return reduce(lambda a, b: a | b, [F.coalesce(F.min(c) != F.max(c), F.lit(False)) for c in columns], F.lit(False))


def key_conflicts(graph: QueryGraph, blocks: dict[Path, DataFrame]) -> DataFrame:
    """set, conflicts: keys of a keyed set whose rows have different values in some column."""
    out = []
    for p, df in blocks.items():
        if graph.nodes[p].key:
            names = _key_names(graph.nodes[p], df)
            n = df.groupBy(*names).agg(_contradiction([c for c in df.columns if c not in names]).alias("differ")).agg(F.count_if("differ").alias("conflicts"))
            out.append(n.select(F.lit("/".join(p)).alias("set"), "conflicts"))
    return reduce(DataFrame.unionByName, out)


def fused(mappings: list[Mapping], top: Path, sources: dict[str, DataFrame], eliminate: bool = False, rows=None) -> DataFrame:
    """Deep union by grouping. A mapping adds rows only at the deepest sets it fills: they imply their parents. ``rows`` as in
    ``shred``."""
    graph = build_graph(mappings, top, eliminate)
    implied = graph.implied()

    def keys(p: Path) -> list[tuple[Path, Path]]:
        chain = [q for q in graph.target.enclosing(p)]
        return [(q, a) for q in chain for a in graph.nodes[q].atoms]

    flat = lambda q, a: "k__" + "__".join(q) + "__" + "__".join(a)

    def build(p: Path) -> DataFrame | None:
        """Columns k__* for the atoms of p and the sets around it, and s__* arrays of its children; one row per element, but
        for sets without children, whose rows may repeat (the parent's grouping takes them as a set)."""
        node = graph.nodes[p]
        kids = {c: d for c in node.children if (d := build(c)) is not None}
        names = [flat(q, a) for q, a in keys(p)]
        parts = []
        for k, m in enumerate(graph.mappings):
            for v, var in enumerate(m.t.vars):
                if var.set_path == p and (k, v) not in implied and not any(w.parent == v for w in m.t.vars):
                    cols = [c.alias(flat(m.t.vars[u].set_path, a)) for u in lineage(m, v) for a, c in zip(graph.nodes[m.t.vars[u].set_path].atoms, element_columns(graph, m, u).values(), strict=True)]
                    parts.append((rows[m.name] if rows and m.name in rows else source_rows(m, sources)).select(*cols))
        # children come as rows beside the parents', each in a column of its own: one grouping takes them all
        for c, d in kids.items():
            own = [F.col(flat(c, a)).alias(atom_name(a)) for a in graph.nodes[c].atoms]
            deeper = [F.col(child_name(c, x)) if child_name(c, x) in d.columns else F.array().cast(to_spark(graph.target.at(x))).alias(child_name(c, x)) for x in graph.nodes[c].children]
            parts.append(d.select(*names, *own, *deeper).select(*names, F.struct(*element(graph, c)).alias(child_name(p, c))))
        if not parts:
            return None
        every = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), parts)
        if not kids:
            return every
        return every.groupBy(*names).agg(*[F.array_sort(F.collect_set(child_name(p, c))).alias(child_name(p, c)) for c in kids])

    df = build(top)
    node = graph.nodes[top]
    if not any(child_name(top, c) in df.columns for c in node.children):
        df = df.distinct()
    own = [F.col(flat(top, a)).alias(atom_name(a)) for a in node.atoms]
    deeper = [F.col(child_name(top, c)) if child_name(top, c) in df.columns else F.array().cast(to_spark(graph.target.at(c))).alias(child_name(top, c)) for c in node.children]
    return df.select(*own, *deeper).select(*element(graph, top))


def nested_basic(m: Mapping, sources: dict[str, DataFrame]) -> DataFrame:
    """One element per source row; each child set is found by joining the rows again on equal outer values. Nothing is merged.

    Equal source rows are one row with a count while they are joined (named by a digest of its values, so that the plan
    gives the same names whenever it runs), and as many elements as they were at last.
    """
    graph = build_graph([m], m.t.vars[0].set_path)
    m = graph.mappings[0]
    cols = {(v, k): c for v in range(len(m.t.vars)) for k, c in element_columns(graph, m, v).items()}
    name = lambda v, k: f"y{v}__{k}"
    rows = source_rows(m, sources).select(*[c.alias(name(v, k)) for (v, k), c in cols.items()])
    rows = rows.groupBy(*rows.columns).agg(F.count("*").cast("int").alias("times"))
    rows = rows.withColumn("row", skolem("row", [F.col(name(v, k)) for v, k in cols]))

    def level(v: int, outer: DataFrame, ids: list[str]) -> DataFrame:
        """outer: ids and the columns of one source row each; returns ids and the element's columns."""
        p = m.t.vars[v].set_path
        out = outer.select(*ids, *[F.col(name(v, atom_name(a))).alias(atom_name(a)) for a in graph.nodes[p].atoms])
        for c in graph.nodes[p].children:
            w = next((k for k, x in enumerate(m.t.vars) if x.set_path == c and x.parent == v), None)
            empty = F.array().cast(to_spark(graph.target.at(c)))
            if w is None:
                out = out.withColumn(child_name(p, c), empty)
                continue
            same = [name(u, k) for u in lineage(m, v) for (x, k) in cols if x == u]
            again = rows.select(*[F.col(x).alias(f"r_{x}") for x in rows.columns])
            on = reduce(lambda a, b: a & b, [F.col(x).eqNullSafe(F.col(f"r_{x}")) for x in same])
            pairs = outer.select(*ids, *same).join(again, on).drop(*same).select(*ids, *[F.col(f"r_{x}").alias(f"{x}{w}" if x in ("row", "times") else x) for x in rows.columns])
            kids = level(w, pairs, [*ids, f"row{w}", f"times{w}"])
            kids = kids.groupBy(*ids).agg(F.flatten(F.collect_list(F.array_repeat(F.struct(*element(graph, c)), F.col(f"times{w}")))).alias(child_name(p, c)))
            out = out.join(kids, ids, "left").withColumn(child_name(p, c), F.coalesce(child_name(p, c), empty))
        return out

    top = level(0, rows, ["row", "times"]).select("*", F.explode(F.sequence(F.lit(1), F.col("times"))).alias("n"))
    return top.select(*element(graph, graph.top))


def nested_distinct(m: Mapping, sources: dict[str, DataFrame]) -> DataFrame:
    """The basic target with duplicates removed within the fragment, at every level."""
    df = nested_basic(m, sources)
    return df.select(*[_as_set(F.col(f.name), f.dataType).alias(f.name) for f in df.schema]).distinct()


def _as_set(c: Column, kind) -> Column:
    from pyspark.sql import types as T

    if isinstance(kind, T.ArrayType) and isinstance(kind.elementType, T.StructType):
        return F.array_sort(F.array_distinct(F.transform(c, lambda x: _as_set(x, kind.elementType))))
    if isinstance(kind, T.StructType):
        return F.struct(*[_as_set(c[f.name], f.dataType).alias(f.name) for f in kind.fields])
    return c


def concatenated(fragments: list[DataFrame]) -> DataFrame:
    """All fragments one after another, as a bag."""
    return reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), fragments)


def deep_union_instances(schema, top: Path, instances: list[DataFrame]) -> DataFrame:
    """Merge nested instances of one set: equal atoms make one element, child sets merge likewise."""
    from weft.mapping.session import Correspondence, Session

    session = Session(schema, schema)
    session.apply([Correspondence("/".join(p), p, p) for p in schema.leaves() if p[: len(top)] == top])
    graph = build_graph(session.mappings(), top)
    shredded = [shred(graph, {top[0]: df}) for df in instances]
    return assemble(graph, {p: reduce(DataFrame.unionByName, [s[p] for s in shredded]).distinct() for p in shredded[0]})


def orphans(graph: QueryGraph, blocks: dict[Path, DataFrame]) -> DataFrame:
    """set, orphans: different children without a parent; all zero, as every mapping fills all sets around those it fills.

    The blocks need not be distinct: of a child only its set's identifier and a digest of its values are moved, and equal ones
    are found among the orphans only."""
    out = []
    for p in blocks:
        for c in graph.nodes[p].children:
            if c in blocks:
                kids = blocks[c].select("member_of", skolem("row", [F.col(x) for x in blocks[c].columns if x != "member_of"], "binary").alias("row"))
                left = kids.join(blocks[p].select(F.col(child_name(p, c)).alias("member_of")), "member_of", "left_anti").distinct()
                out.append(left.agg(F.count("*").alias("orphans")).select(F.lit("/".join(c)).alias("set"), "orphans"))
    return reduce(DataFrame.unionByName, out)
