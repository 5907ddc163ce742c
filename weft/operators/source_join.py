"""A source tableau as a DataFrame: the join of its variables, with only the fields that are read."""

from __future__ import annotations

import re
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from weft.mapping.tableau import Tableau
from weft.schema.types import Path

_LEAF = re.compile(r"\{x(\d+)\.([\w/]+)\}")


def column_name(v: int, leaf: Path) -> str:
    return f"x{v}__" + "__".join(leaf)


def predicate_leaves(text: str) -> list[tuple[int, Path]]:
    return [(int(v), tuple(p.split("/"))) for v, p in _LEAF.findall(text)]


def predicate_sql(text: str) -> str:
    return _LEAF.sub(lambda m: f"`{column_name(int(m[1]), tuple(m[2].split('/')))}`", text)


def _tree(t: Tableau) -> list[int] | None:
    """For each variable the one before it that all its conditions with earlier ones name (-1 for the first), if all variables
    range over top sets and all conditions are equalities that make such a tree; else None."""
    if any(v.parent is not None for v in t.vars) or any(c.op != "=" or c.right < 0 or c.left == c.right for c in t.conds):
        return None
    out = [-1]
    for k in range(1, len(t.vars)):
        before = {c.left + c.right - k for c in t.conds if k in (c.left, c.right) and c.left + c.right - k < k}
        if len(before) != 1:
            return None
        out.append(before.pop())
    return out


def tableau_df(t: Tableau, sources: dict[str, DataFrame], needed: dict[int, set[Path]], where: tuple[str, ...] = (), how: dict[int, str] | None = None, cross: bool = False, start: tuple[DataFrame, int] | None = None) -> DataFrame:
    """Rows of the tableau's join; columns ``x<variable>__<field>`` for the needed fields.

    ``how`` may change the kind of join of a top variable (``left``: rows without a partner stay). A top variable that no
    condition or predicate ties to the others is an error, unless ``cross`` asks for all pairs. ``start`` gives the rows of
    the first variables, with all the fields that are read of them.

    References are plain equalities: a null refers to nothing. Sets below a variable are exploded. Variables that refer to
    each other as a tree are joined from its leaves; others in their order, which Spark reorders and picks strategies for.
    """
    where = tuple(w for w in (*where, t.predicate) if w)
    read = {v: set(p) for v, p in needed.items()}
    for c in t.conds:
        read.setdefault(c.left, set()).add(c.left_field)
        if c.right >= 0:
            read.setdefault(c.right, set()).add(c.right_field)
    for w in where:
        for v, p in predicate_leaves(w):
            read.setdefault(v, set()).add(p)
    steps = {k: v.set_path[len(t.vars[v.parent].set_path) :] for k, v in enumerate(t.vars) if v.parent is not None}
    for k, s in steps.items():
        read.setdefault(t.vars[k].parent, set()).add(s)
    name = column_name

    def scan(k: int) -> DataFrame:
        fields = sorted(read.get(k, ()))
        df = sources[t.vars[k].set_path[0]]
        return df.select(*[F.col(".".join(f"`{x}`" for x in f)).alias(name(k, f)) for f in fields]) if fields else df.select(F.lit(1).alias(f"x{k}__"))

    def test(c):
        left, right = F.col(name(c.left, c.left_field)), F.col(name(c.right, c.right_field)) if c.right >= 0 else F.expr(c.right_field[0])
        return {"=": left == right, "<": left < right, ">": left > right, "<=": left <= right, ">=": left >= right, "!=": left != right}[c.op]

    above = None if start or how else _tree(t)
    if above:
        # each table is joined with those it refers to before it meets what refers to it, so rows of the first are moved once
        # for each of its own references only
        def branch(k: int) -> DataFrame:
            df = scan(k)
            for j in range(k + 1, len(t.vars)):
                if above[j] == k:
                    on = [test(c) for c in t.conds if {c.left, c.right} == {j, k}]
                    df = df.join(branch(j), reduce(lambda a, b: a & b, on))
            return df

        df = branch(0)
        for w in where:
            df = df.where(predicate_sql(w))
        return df
    first = start[1] if start else 1
    df, placed, waiting = start[0] if start else scan(0), set(range(first)), list(range(first, len(t.vars)))
    done = {c for c in t.conds if start and {c.left, c.right} - {-1} <= placed}
    while waiting:
        k = next((k for k in waiting if t.vars[k].parent in placed), None)
        if k is None:
            k = next((k for k in waiting if t.vars[k].parent is None and any({c.left, c.right} - {k} <= placed and k in (c.left, c.right) for c in t.conds)), waiting[0])
        waiting.remove(k)
        placed.add(k)
        ready = [c for c in t.conds if c not in done and {c.left, c.right} - {-1} <= placed]
        done |= set(ready)
        if t.vars[k].parent is not None:
            inner = f"x{k}__"
            df = df.withColumn(inner, F.explode(name(t.vars[k].parent, steps[k])))
            df = df.select("*", *[F.col(inner + "".join(f".`{x}`" for x in f)).alias(name(k, f)) for f in sorted(read.get(k, ()))]).drop(inner)
            for c in ready:
                df = df.where(test(c))
        else:
            on = F.lit(True)
            for n, c in enumerate(ready):
                on = test(c) if not n else on & test(c)
            if ready:
                df = df.join(scan(k), on, (how or {}).get(k, "inner"))
            elif cross or any({v for v, _ in predicate_leaves(w)} >= {k} and {v for v, _ in predicate_leaves(w)} & (placed - {k}) for w in where):
                df = df.crossJoin(scan(k))
            else:
                raise ValueError(f"no condition joins x{k} ({'/'.join(t.vars[k].set_path)}) to the other variables of the tableau")
    for c in t.conds:
        if c not in done:
            df = df.where(test(c))
    for w in where:
        df = df.where(predicate_sql(w))
    return df
