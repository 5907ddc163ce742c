"""Invented values and set identifiers: pure functions of values, so fragments made apart meet again.

Arguments are encoded injectively (a null tag, or a length and the text), the function's name stands in
front, and the whole is digested to 128 bits. ``bare`` joins texts without marks; it is kept to show
that it is not injective.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T


def canonical(c: Column) -> Column:
    """Text of a value for encoding, of one text for equal values if they are ``normal``. The session's zone must be
    UTC for zoned timestamps."""
    return c.cast("string")


def normal(c: Column, kind: T.DataType) -> Column:
    """The value with one zero and one NaN, inside arrays and structs too: equal values have equal texts then."""
    if isinstance(kind, T.DoubleType | T.FloatType):
        return F.when(F.isnan(c), F.lit("NaN").cast(kind)).otherwise((c + F.lit(0.0).cast(kind)).cast(kind))
    if isinstance(kind, T.ArrayType) and has_floats(kind):
        return F.transform(c, lambda x: normal(x, kind.elementType))
    if isinstance(kind, T.StructType) and has_floats(kind):
        return F.when(c.isNotNull(), F.struct(*[normal(c[f.name], f.dataType).alias(f.name) for f in kind.fields]))
    return c


def has_floats(kind: T.DataType) -> bool:
    if isinstance(kind, T.ArrayType):
        return has_floats(kind.elementType)
    return any(has_floats(f.dataType) for f in kind.fields) if isinstance(kind, T.StructType) else isinstance(kind, T.DoubleType | T.FloatType)


def sql_normal(text: str, kind: str) -> str:
    """The same for a double or float as SQL text."""
    if kind not in ("double", "float"):
        return text
    return f"CASE WHEN isnan({text}) THEN CAST('NaN' AS {kind}) ELSE CAST({text} + CAST(0 AS {kind}) AS {kind}) END"


def encoded(c: Column) -> Column:
    text = canonical(c)
    return F.when(c.isNull(), F.lit("N")).otherwise(F.concat(F.lit("V"), F.octet_length(text).cast("string"), F.lit(":"), text))


def term(name: str, args: list[Column]) -> Column:
    """Readable text of a function term."""
    return F.concat(F.lit(name + "("), *[encoded(a) for a in args], F.lit(")"))


def skolem(name: str, args: list[Column], encoding: str = "digest", inside: Column | None = None) -> Column:
    """encoding: ``digest`` (32 hexadecimal digits), ``binary`` (16 bytes), ``term`` or ``bare``. ``inside`` is an enclosing
    set's identifier that comes before the arguments: a digest is never null and has 32 bytes, so it is encoded
    without looking at it, and nested identifiers grow in proportion to their depth."""
    if inside is not None and encoding == "digest":
        return F.md5(F.concat(F.lit(name + "(V32:"), inside, *[encoded(a) for a in args], F.lit(")")))
    args = args if inside is None else [inside, *args]
    if encoding == "bare":
        return F.concat(*[canonical(a) for a in args])
    text = term(name, args)
    return text if encoding == "term" else F.unhex(F.md5(text)) if encoding == "binary" else F.md5(text)


def sql_encoded(text: str) -> str:
    return f"coalesce(concat('V', octet_length(string({text})), ':', string({text})), 'N')"


def sql_digest(name: str, encoded_args: list[str], inside: str = "") -> str:
    """The digest as SQL text, of arguments that are encoded already."""
    parts = [f"'{name}(V32:'", inside] if inside else [f"'{name}('"]
    return f"md5(concat({', '.join([*parts, *encoded_args])}, ')'))"


def sql_skolem(name: str, args: list[str], inside: str = "") -> str:
    """The digest as SQL text."""
    return sql_digest(name, [sql_encoded(a) for a in args], inside)
