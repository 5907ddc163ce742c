"""What a user calls: materialise, preview, migrate, inspect; and choices that depend on the data's shape."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from weft.functions.skolem import canonical
from weft.mapping.logical import Mapping, interpretations
from weft.mapping.session import Correspondence, Session
from weft.operators.source_join import column_name, tableau_df
from weft.operators.target import assemble, deep_union, fused, shred
from weft.plans.emit import script
from weft.plans.graph import QueryGraph, atom_name, build_graph, element_columns, source_rows, value_column
from weft.plans.rules import used_leaves
from weft.schema.types import Path, Schema
from weft.sources.io import write_shredded, write_target


def shared_rows(graph: QueryGraph, sources: dict[str, DataFrame], where: str, several: bool = False) -> dict[str, DataFrame]:
    """Write each mapping's joined source rows once, so that the blocks of its sets read them instead of joining again; with
    ``several``, only those of mappings that fill more than one block which no other mapping implies."""
    out = {}
    implied = graph.implied()
    for k, m in enumerate(graph.mappings):
        if len(m.t.vars) > 1 and (not several or sum((k, v) not in implied for v in range(len(m.t.vars))) > 1):
            out[m.name] = written(source_rows(m, sources), f"{where}/{m.name}")
    return out


def written(df: DataFrame, where: str) -> DataFrame:
    """Write rows and read them again. What the job shuffled is deleted as soon as it is over, not when the driver next
    collects its garbage."""
    spark, clean = df.sparkSession, "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(clean)
    spark.conf.set(clean, "true")
    try:
        df.write.mode("overwrite").parquet(where)
    finally:
        spark.conf.set(clean, before)
    return spark.read.schema(df.schema).parquet(where)


def nested_rows(outer: Mapping, inners: list[Mapping], sources: dict[str, DataFrame], where: str = "") -> dict[str, DataFrame]:
    """Source rows by mapping name for ``shred``: the outer pattern is joined (and, with a folder, written) once, with all
    fields that the mappings nested in it read, and each of those joins only what it has besides."""
    n = len(outer.s.vars)
    needed = {v: set(p) for v, p in used_leaves(outer).items()}
    for m in inners:
        if m.s.vars[:n] != outer.s.vars:
            raise ValueError(f"{m.name} is not nested in {outer.name}")
        for v, p in used_leaves(m).items():
            if v < n:
                needed.setdefault(v, set()).update(p)
        for c in m.s.conds:
            for v, f in ((c.left, c.left_field), (c.right, c.right_field)):
                if 0 <= v < n:
                    needed.setdefault(v, set()).add(f)
        for v in m.s.vars[n:]:
            if v.parent is not None and v.parent < n:
                needed.setdefault(v.parent, set()).add(v.set_path[len(m.s.vars[v.parent].set_path) :])
    rows = tableau_df(outer.s, sources, needed, outer.where)
    if where:
        rows.write.mode("overwrite").parquet(f"{where}/{outer.name}")
        rows = rows.sparkSession.read.parquet(f"{where}/{outer.name}")
    return {outer.name: rows} | {m.name: tableau_df(m.s, sources, used_leaves(m), m.where, start=(rows, n)) for m in inners}


def nested_union(outer: Mapping, inners: list[Mapping], top: Path, sources: dict[str, DataFrame], where: str = "") -> DataFrame:
    """Target of a mapping and those nested in it, from one shared join."""
    graph = build_graph([outer, *inners], top)
    return assemble(graph, shred(graph, sources, rows=nested_rows(outer, inners, sources, where)))


def largest_group(graph: QueryGraph, blocks: dict[Path, DataFrame]) -> int:
    """Most children of one parent in any set: what an assembled array would hold."""
    most = 0
    for p, df in blocks.items():
        if "member_of" in df.columns:
            most = max(most, df.groupBy("member_of").count().agg(F.max("count")).first()[0] or 0)
    return most


def fits_rows(graph: QueryGraph, sources: dict[str, DataFrame], row_limit: int) -> bool:
    """Whether no parent has more children than a row may hold. Children are counted with their duplicates first, which needs
    no distinct blocks; only where that is too many, without."""
    if largest_group(graph, shred(graph, sources, distinct=False)) <= row_limit:
        return True
    return largest_group(graph, shred(graph, sources)) <= row_limit


def choose_strategy(mappings: list[Mapping], top: Path) -> str:
    """``fused`` when no set below the second level is fed by several mappings, else ``blocks`` (see the README for figures)."""
    graph = build_graph(mappings, top)
    deep = {v.set_path for m in graph.mappings for v in m.t.vars if len(graph.target.enclosing(v.set_path)) > 2}
    return "blocks" if any(sum(any(v.set_path == p for v in m.t.vars) for m in graph.mappings) > 1 for p in deep) else "fused"


def materialize(mappings: list[Mapping], top: Path, sources: dict[str, DataFrame], where: str, form: str = "parquet", strategy: str = "auto", row_limit: int = 1_000_000, eliminate: bool = False) -> str:
    """Write the target: as parquet, json, xml, orc, or ``shredded`` tables. A target with a parent of more than row_limit
    children is written shredded whatever was asked for, as one row could not hold it; returns the form written."""
    graph = build_graph(mappings, top, eliminate)
    if form == "shredded" or not fits_rows(graph, sources, row_limit):
        write_shredded(shred(graph, sources), where)
        return "shredded"
    if (choose_strategy(mappings, top) if strategy == "auto" else strategy) == "blocks":
        write_target(assemble(graph, shred(graph, sources)), where, form, top[-1])
    else:
        write_target(fused(mappings, top, sources, eliminate), where, form, top[-1])
    return form


def preview(m: Mapping, sources: dict[str, DataFrame], k: int = 20) -> DataFrame:
    """The first k rows of source and target values of one mapping."""
    graph = build_graph([m], m.t.vars[0].set_path)
    cols = [c.alias(f"y{v}__{n}") for v in range(len(m.t.vars)) for n, c in element_columns(graph, graph.mappings[0], v).items()]
    return source_rows(graph.mappings[0], sources).select("*", *cols).limit(k)


def compare_choices(session: Session, skeleton, sources: dict[str, DataFrame]) -> DataFrame:
    """For each correspondence with several readings: rows, and rows on which its readings agree."""
    s = session.sides[0].tableaux[skeleton.s]
    options: dict[str, set] = {}
    for choice in interpretations(session, skeleton):
        for i, (vs, _) in choice.items():
            options.setdefault(i, set()).add(vs[0])
    doubled = {i: sorted(v) for i, v in options.items() if len(v) > 1}
    leaf = {i: session.corrs[i].src[len(session.source.set_of(session.corrs[i].src)) :] for i in doubled}
    needed: dict[int, set[Path]] = {}
    for i, vs in doubled.items():
        for v in vs:
            needed.setdefault(v, set()).add(leaf[i])
    df = tableau_df(s, sources, needed)
    same = [F.count_if(F.col(column_name(vs[0], leaf[i])).eqNullSafe(F.col(column_name(vs[1], leaf[i])))).alias(i) for i, vs in doubled.items()]
    wide = df.agg(F.count("*").alias("rows"), *same)
    return wide.select("rows", F.explode(F.array(*[F.struct(F.lit(i).alias("correspondence"), F.col(i).alias("agree")) for i in doubled])).alias("x")).select("x.correspondence", "rows", "x.agree")


def targets_of_readings(readings: list[Mapping], top: Path, sources: dict[str, DataFrame], where: str) -> list[tuple[DataFrame, int | None]]:
    """The targets of all readings of one skeleton, in parts: elements of ``top``, and the number of the reading that has them
    (None: all have them).

    The pattern is joined and written once. An element holds what the rows with its atoms give it, so one that no reading makes
    of a row on which readings differ is the same in all of them, and is built once. Any other is built for each reading, by
    its own mapping.
    """
    needed: dict[int, set[Path]] = {}
    for m in readings:
        for v, leaves in used_leaves(m).items():
            needed.setdefault(v, set()).update(leaves)
    graphs = [build_graph([m], top) for m in readings]
    names = [g.mappings[0].name for g in graphs]
    rows = written(tableau_df(readings[0].s, sources, needed, readings[0].where, dict(readings[0].how)).withColumn("differ", _differ(graphs)), f"{where}/rows")
    heads = [element_columns(g, g.mappings[0], 0) for g in graphs]
    every = F.array(*[F.struct(*[c.alias(f"e__{n}") for n, c in h.items()]) for h in heads])
    touched = written(rows.where("differ").select(F.explode(every).alias("e")).select("e.*").distinct(), f"{where}/touched")
    alike, here = rows.where(~F.col("differ")), reduce(lambda a, b: a & b, [c.eqNullSafe(F.col(f"e__{n}")) for n, c in heads[0].items()])
    out: list[tuple[DataFrame, int | None]] = [(deep_union(readings[:1], top, sources, rows={names[0]: alike.join(touched, here, "left_anti")}), None)]
    if not touched.isEmpty():  # else there are no other elements
        own = written(rows.where("differ").unionByName(alike.join(touched, here, "left_semi")), f"{where}/own")
        out += [(deep_union([m], top, sources, rows={names[k]: own}), k) for k, m in enumerate(readings)]
    return out


def _differ(graphs: list[QueryGraph]) -> Column:
    """Whether two readings (of one graph each) give a row different values of some target leaf. Invented values are functions of
    their arguments' texts, so those are compared."""
    same: dict[tuple, Column] = {}
    first = graphs[0].mappings[0]
    for g in graphs[1:]:
        m = g.mappings[0]
        for v, var in enumerate(m.t.vars):
            for leaf in g.nodes[var.set_path].atoms:
                a, b = first.value(v, leaf), m.value(v, leaf)
                if a and b and a.skolem and a.skolem == b.skolem and len(a.of) == len(b.of):
                    same |= {(x, y): canonical(value_column(x)).eqNullSafe(canonical(value_column(y))) for x, y in zip(a.of, b.of, strict=True) if x != y}
                elif a != b:
                    columns = (element_columns(h, h.mappings[0], v)[atom_name(leaf)] for h in (graphs[0], g))
                    same[(v, leaf, a, b)] = next(columns).eqNullSafe(next(columns))
    return reduce(lambda a, b: a | b, [~c for c in same.values()], F.lit(False))


def migrate(old: Schema, new: Schema, sources: dict[str, DataFrame], top: Path, renamed: dict[Path, Path] | None = None) -> DataFrame:
    """Data of an old schema in a new one: leaves of equal paths (after renaming) correspond."""
    session = Session(old, new)
    have = set(new.leaves())
    moved = {p: (renamed or {}).get(p, p) for p in old.leaves()}
    session.apply([Correspondence("/".join(p), p, q) for p, q in moved.items() if q in have])
    return deep_union(session.mappings(), top, sources)


def inspect(mappings: list[Mapping], top: Path, emitter: str = "sql") -> str:
    return "\n\n".join(m.render() for m in mappings) + "\n\n" + script(mappings, top, emitter)


def reads(mappings: list[Mapping]) -> dict[str, set[Path]]:
    """Source fields that the mappings read, by table: what a scan will be cut down to."""
    out: dict[str, set[Path]] = {}
    for m in mappings:
        for v, leaves in used_leaves(m).items():
            out.setdefault(m.s.vars[v].set_path[0], set()).update(leaves)
    return out
