"""Back ends: scripts from a mapping set. A plug-in has a name and a function from a query graph to text (or a DataFrame)."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from weft.functions.skolem import sql_digest, sql_encoded, sql_normal, sql_skolem
from weft.mapping.logical import Mapping, Term
from weft.operators.source_join import column_name, predicate_leaves, predicate_sql
from weft.plans.graph import QueryGraph, atom_name, build_graph, child_name, lineage
from weft.plans.rules import used_leaves
from weft.schema.types import Atom, Choice, Path, Record, SetOf

Emitter = Callable[[QueryGraph], str]
_emitters: dict[str, Emitter] = {}


def register_emitter(name: str, emitter: Emitter) -> None:
    _emitters[name] = emitter


def script(mappings: list[Mapping], top: Path, emitter: str) -> str:
    return _emitters[emitter](build_graph(mappings, top))


def _sql_value(t: Term) -> str:
    if t.skolem:
        return sql_skolem(t.skolem, [_sql_value(a) for a in t.of])
    if callable(t.sql):
        raise ValueError("a function of Columns has no script text")
    return t.sql.format(*[f"`{column_name(v, p)}`" for v, p in t.args])


def _source_sql(m: Mapping) -> str:
    """SELECT over the source pattern, columns named as in the DataFrame form."""
    read = {v: set(p) for v, p in used_leaves(m).items()}
    for c in m.s.conds:
        for v, p in ((c.left, c.left_field), (c.right, c.right_field)):
            if v >= 0:
                read.setdefault(v, set()).add(p)
    for w in m.where:
        for v, p in predicate_leaves(w):
            read.setdefault(v, set()).add(p)
    tables, laterals = [], []
    for k, v in enumerate(m.s.vars):
        if v.parent is None:
            tables.append(f"`{v.set_path[0]}` AS x{k}")
        else:
            steps = ".".join(f"`{s}`" for s in v.set_path[len(m.s.vars[v.parent].set_path) :])
            laterals.append(f"LATERAL VIEW explode(x{v.parent}.{steps}) e{k} AS x{k}")
    cols = ", ".join(f"x{v}.{'.'.join(f'`{s}`' for s in p)} AS `{column_name(v, p)}`" for v in sorted(read) for p in sorted(read[v]))
    tests = [f"`{column_name(c.left, c.left_field)}` {c.op} " + (f"`{column_name(c.right, c.right_field)}`" if c.right >= 0 else c.right_field[0]) for c in m.s.conds]
    tests += [f"({predicate_sql(w)})" for w in (*m.where, m.s.predicate) if w]
    joined = []
    for c in m.s.conds:
        side = [f"x{v}.{'.'.join(f'`{s}`' for s in p)}" if v >= 0 else p[0] for v, p in ((c.left, c.left_field), (c.right, c.right_field))]
        joined.append(f"{side[0]} {c.op} {side[1]}")
    inner = f"SELECT {cols} FROM {', '.join(tables)} {' '.join(laterals)}" + (f" WHERE {' AND '.join(joined)}" if joined else "")
    if m.how:
        if laterals:
            raise ValueError("an outer join beside nested source sets has no SQL text")
        placed, text, open_ = {0}, tables[0], list(zip(m.s.conds, joined, strict=True))
        while len(placed) < len(m.s.vars):
            k = next(k for k in range(len(m.s.vars)) if k not in placed and any(k in (c.left, c.right) and {c.left, c.right} - {k, -1} <= placed for c in m.s.conds))
            placed.add(k)
            ready = [x for x in open_ if {x[0].left, x[0].right} - {-1} <= placed]
            open_ = [x for x in open_ if x not in ready]
            text += f" {dict(m.how).get(k, 'inner').upper()} JOIN {tables[k]} ON {' AND '.join(j for _, j in ready)}"
        inner = f"SELECT {cols} FROM {text}"
    extra = [t for t in tests[len(m.s.conds) :]]
    return f"SELECT * FROM ({inner})" + (f" WHERE {' AND '.join(extra)}" if extra else "")


def _element_sql(graph: QueryGraph, p: Path) -> list[tuple[str, str]]:
    def of(node, leaf: Path) -> str:
        if isinstance(node, SetOf):
            return f"`{child_name(p, (*p, *leaf))}`"
        if isinstance(node, Record | Choice):
            rows = node.fields if isinstance(node, Record) else node.branches
            return "named_struct(" + ", ".join(f"'{n}', {of(t, (*leaf, n))}" for n, t in rows) + ")"
        return f"`{atom_name(leaf)}`"

    return [(n, of(t, (n,))) for n, t in graph.target.at(p).of.fields]


def _blocks_sql(graph: QueryGraph) -> tuple[list[str], dict[Path, str]]:
    """Common table expressions, and the name of each set's block. Values, their encodings and identifiers (of sets that
    some mapping fills) are computed once for each mapping, as columns that later ones refer to: y<variable>_<atom>, e<variable>_<atom>, s<variable>_<child set>."""
    ctes, parts, implied = [], {}, graph.implied()
    filled = {v.set_path for m in graph.mappings for v in m.t.vars}
    for k, m in enumerate(graph.mappings):
        if all((k, v) in implied for v in range(len(m.t.vars))):
            continue
        cols, inside = [], {}
        for v, var in enumerate(m.t.vars):
            node = graph.nodes[var.set_path]
            for i, a in enumerate(node.atoms):
                kind = graph.target.at((*node.path, *a)).type
                t = m.value(v, a)
                cols.append(f"{sql_normal(f'CAST({_sql_value(t)} AS {kind})', kind) if t else f'CAST(NULL AS {kind})'} AS y{v}_{i}")
                if any(c in filled for c in node.children):
                    cols.append(f"{sql_encoded(f'y{v}_{i}')} AS e{v}_{i}")
            inside[v] = f"s{var.parent}_{graph.nodes[m.t.vars[var.parent].set_path].children.index(var.set_path)}" if var.parent is not None else ""
            kids = [(j, c) for j, c in enumerate(node.children) if c in filled]
            for j, c in kids:
                cols.append(f"{sql_digest('/'.join(c), [f'e{v}_{i}' for i in range(len(node.atoms))], inside[v])} AS s{v}_{j}")
            if (k, v) not in implied:
                own = ([f"{inside[v]} AS member_of"] if inside[v] else []) + [f"y{v}_{i} AS `{atom_name(a)}`" for i, a in enumerate(node.atoms)] + [f"s{v}_{j} AS `{child_name(node.path, c)}`" for j, c in kids]
                parts.setdefault(var.set_path, []).append(f"SELECT {', '.join(own)} FROM src{k}")
        ctes.append(f"src{k} AS (SELECT {', '.join(cols)} FROM ({_source_sql(m)}))")
    names = {}
    for n, (p, selects) in enumerate(parts.items()):
        names[p] = f"block{n}"
        ctes.append(f"block{n} AS (SELECT DISTINCT * FROM ({' UNION ALL '.join(selects)}))")
    return ctes, names


def emit_sql(graph: QueryGraph) -> str:
    """Spark SQL: shredded blocks as common table expressions, then assembly from the deepest set up."""
    ctes, names = _blocks_sql(graph)

    def build(p: Path) -> str:
        cols, joins = [], []
        for c in graph.nodes[p].children:
            mark = child_name(p, c)
            if c in names:
                fields = ", ".join(f"'{n}', {e}" for n, e in _element_sql(graph, c))
                joins.append(f"LEFT JOIN (SELECT member_of AS `id_{mark}`, array_sort(collect_set(named_struct({fields}))) AS `kids_{mark}` FROM ({build(c)}) GROUP BY member_of) ON `{mark}` = `id_{mark}`")
                cols.append(f"coalesce(`kids_{mark}`, array()) AS `{mark}`")
            else:
                cols.append(f"array() AS `{mark}`")
        node = graph.nodes[p]
        own = [f"`{atom_name(a)}`" for a in node.atoms] + (["member_of"] if len(graph.target.enclosing(p)) > 1 else [])
        return f"SELECT {', '.join(own + cols)} FROM {names[p]} {' '.join(joins)}"

    fields = ", ".join(f"{e} AS `{n}`" for n, e in _element_sql(graph, graph.top))
    return f"WITH {', '.join(ctes)} SELECT {fields} FROM ({build(graph.top)})"


def emit_sql_xml(graph: QueryGraph) -> str:
    """One XML text for each top element. Every block is tagged by itself: attributes and elements of its atoms (none for
    nulls), and the tagged children that have its set identifiers, put together in order of their texts."""
    ctes, names = _blocks_sql(graph)
    markup = lambda x: f"replace(replace(replace(replace(CAST({x} AS STRING), '&', '&amp;'), '<', '&lt;'), '>', '&gt;'), '\"', '&quot;')"

    def content(p: Path, node, leaf: Path) -> list[str]:
        """SQL texts of an element's attributes, then of its content, as (attributes, content)."""
        if isinstance(node, SetOf):
            return [f"coalesce(`kids_{child_name(p, (*p, *leaf))}`, '')"] if (*p, *leaf) in names else []
        if isinstance(node, Record | Choice):
            return [tagged(p, node.fields if isinstance(node, Record) else node.branches, leaf, leaf[-1])]
        value = f"`{atom_name(leaf)}`"
        return [f"CASE WHEN {value} IS NULL THEN '' ELSE concat('<{leaf[-1]}>', {markup(value)}, '</{leaf[-1]}>') END"]

    def tagged(p: Path, rows, leaf: Path, tag: str) -> str:
        heads, parts = [], []
        for n, t in rows:
            if isinstance(t, Atom) and t.attribute:
                value = f"`{atom_name((*leaf, n))}`"
                heads.append(f"CASE WHEN {value} IS NULL THEN '' ELSE concat(' {n}=\"', {markup(value)}, '\"') END")
            else:
                parts += content(p, t, (*leaf, n))
        return "concat(" + ", ".join([f"'<{tag}'", *heads, "'>'", *parts, f"'</{tag}>'"]) + ")"

    def tag(p: Path) -> str:
        """Adds the expressions for a set and those below it; returns the name of its tagged block."""
        joins = []
        for c in graph.nodes[p].children:
            if c in names:
                mark = child_name(p, c)
                joins.append(f"LEFT JOIN (SELECT member_of AS `id_{mark}`, array_join(array_sort(collect_list(xml)), '') AS `kids_{mark}` FROM {tag(c)} GROUP BY member_of) ON `{mark}` = `id_{mark}`")
        head = "member_of, " if len(graph.target.enclosing(p)) > 1 else ""
        name = names[p].replace("block", "tagged")
        ctes.append(f"{name} AS (SELECT {head}{tagged(p, graph.target.at(p).of.fields, (), p[-1])} AS xml FROM {names[p]} {' '.join(joins)})")
        return name

    top = tag(graph.top)
    return f"WITH {', '.join(ctes)} SELECT xml FROM {top}"


def emit_flat_sql(graph: QueryGraph) -> str:
    """For targets without nested sets: one SELECT DISTINCT over the union of the mappings."""
    ctes, names = _blocks_sql(graph)
    fields = ", ".join(f"{e} AS `{n}`" for n, e in _element_sql(graph, graph.top))
    return f"WITH {', '.join(ctes)} SELECT {fields} FROM {names[graph.top]}"


def emit_sql_basic(graph: QueryGraph) -> str:
    """The baseline as SQL: one element for every source row, and for each child set a subquery over the rows again whose outer
    values are the same. All mappings' elements stand one after another."""
    ctes, selects = [], []
    for k, m in enumerate(graph.mappings):
        cols = []
        for v, var in enumerate(m.t.vars):
            for i, a in enumerate(graph.nodes[var.set_path].atoms):
                kind, t = graph.target.at((*var.set_path, *a)).type, m.value(v, a)
                cols.append(f"{sql_normal(f'CAST({_sql_value(t)} AS {kind})', kind) if t else f'CAST(NULL AS {kind})'} AS y{v}_{i}")
        ctes.append(f"src{k} AS (SELECT {', '.join(cols)} FROM ({_source_sql(m)}))")

        def fields(v: int, row: str, k=k, m=m) -> list[tuple[str, str]]:
            p = m.t.vars[v].set_path
            atoms = {a: f"{row}.y{v}_{i}" for i, a in enumerate(graph.nodes[p].atoms)}

            def of(node, leaf: Path) -> str:
                if isinstance(node, SetOf):
                    w = next((j for j, x in enumerate(m.t.vars) if x.parent == v and x.set_path == (*p, *leaf)), None)
                    if w is None:
                        return "array()"
                    inner = f"{row}_{w}"
                    same = [f"{inner}.y{u}_{i} <=> {row}.y{u}_{i}" for u in lineage(m, v) for i in range(len(graph.nodes[m.t.vars[u].set_path].atoms))]
                    struct = ", ".join(f"'{n}', {x}" for n, x in fields(w, inner))
                    return f"coalesce((SELECT collect_list(named_struct({struct})) FROM src{k} {inner} WHERE {' AND '.join(same)}), array())"
                if isinstance(node, Record | Choice):
                    return "named_struct(" + ", ".join(f"'{n}', {of(t, (*leaf, n))}" for n, t in (node.fields if isinstance(node, Record) else node.branches)) + ")"
                return atoms[leaf]

            return [(n, of(t, (n,))) for n, t in graph.target.at(p).of.fields]

        selects.append(f"SELECT {', '.join(f'{x} AS `{n}`' for n, x in fields(0, f'r{k}'))} FROM src{k} r{k}")
    return f"WITH {', '.join(ctes)} {' UNION ALL '.join(selects)}"


def emit_xquery(graph: QueryGraph) -> str:
    """Text only (no Spark engine runs it): a sequence of one expression for each mapping. An element comes for every tuple of
    the source pattern; a nested set is an inner expression over the pattern again, with renamed variables and the
    condition that what the enclosing elements are made of is the same as outside. Functions of the mapping are calls
    ``map:apply`` of their SQL text, invented values calls ``map:invent`` of a name; both take the values as arguments."""

    def path_text(v: int, p: Path, suffix: str) -> str:
        return f"$x{v}{suffix}/{'/'.join(p)}"

    def value(t: Term, suffix: str) -> str:
        if t.skolem:
            return f"map:invent({', '.join([_quoted(t.skolem), *[value(a, suffix) for a in t.of]])})"
        if callable(t.sql):
            raise ValueError("a function of Columns has no script text")
        args = [f"{path_text(v, p, suffix)}/text()" for v, p in t.args]
        return args[0] if t.sql == "{0}" else f"map:apply({', '.join([_quoted(t.sql), *args])})"

    def pattern(m: Mapping, suffix: str, more: list[str]) -> str:
        binds = [f"$x{k}{suffix} in " + (f"$source/{'/'.join(v.set_path)}" if v.parent is None else path_text(v.parent, v.set_path[len(m.s.vars[v.parent].set_path) :], suffix)) for k, v in enumerate(m.s.vars)]
        tests = [f"{path_text(c.left, c.left_field, suffix)}/text() {c.op} " + (f"{path_text(c.right, c.right_field, suffix)}/text()" if c.right >= 0 else _quoted(c.right_field[0])) for c in m.s.conds]
        tests += [f"map:test({', '.join([_quoted(w), *[f'{path_text(v, p, suffix)}/text()' for v, p in predicate_leaves(w)]])})" for w in (*m.where, m.s.predicate) if w]
        return "for " + ", ".join(binds) + (f" where {' and '.join(tests + more)}" if tests + more else "")

    def element(m: Mapping, v: int, suffix: str, depth: int) -> str:
        p = m.t.vars[v].set_path

        def of(node, leaf: Path) -> str:
            if isinstance(node, SetOf):
                w = next((k for k, x in enumerate(m.t.vars) if x.parent == v and x.set_path == (*p, *leaf)), None)
                if w is None:
                    return ""
                inner = f"L{depth + 1}"
                same = [f"deep-equal({value(t, suffix)}, {value(t, inner)})" for u in lineage(m, v) for a in graph.nodes[m.t.vars[u].set_path].atoms if (t := m.value(u, a)) and not t.skolem]
                return f"{{ {pattern(m, inner, same)} return {element(m, w, inner, depth + 1)} }}"
            if isinstance(node, Record | Choice):
                return tag(leaf[-1], node.fields if isinstance(node, Record) else node.branches, leaf)
            t = m.value(v, leaf)
            return f"<{leaf[-1]}>{{ {value(t, suffix)} }}</{leaf[-1]}>" if t else ""

        def tag(name: str, rows, leaf: Path) -> str:
            heads = [f"{{ attribute {n} {{ {value(t, suffix)} }} }}" for n, x in rows if isinstance(x, Atom) and x.attribute and (t := m.value(v, (*leaf, n)))]
            return f"<{name}>" + "".join(heads) + "".join(of(x, (*leaf, n)) for n, x in rows if not (isinstance(x, Atom) and x.attribute)) + f"</{name}>"

        return tag(p[-1], graph.target.at(p).of.fields, ())

    return "(\n" + ",\n".join(f"{pattern(m, '', [])} return {element(m, 0, '', 0)}" for m in graph.mappings) + "\n)"


def _quoted(text: str) -> str:
    return '"' + text.replace('"', '""') + '"'


for _name, _f in (("sql", emit_sql), ("sql_xml", emit_sql_xml), ("flat_sql", emit_flat_sql), ("sql_basic", emit_sql_basic), ("xquery", emit_xquery)):
    register_emitter(_name, _f)


def run_sql(spark: SparkSession, mappings: list[Mapping], top: Path, sources: dict[str, DataFrame], emitter: str = "sql") -> DataFrame:
    for name, df in sources.items():
        df.createOrReplaceTempView(name)
    return spark.sql(script(mappings, top, emitter))
