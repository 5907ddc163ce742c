"""K-d tree partitioning of documents into shards of about equal bytes (operator 4, DataFrame functions only).

Every node splits at the weighted median of its widest metadata dimension (spread within the node over
spread in the table). A median is found without sorting: a node's rows are weighed in bins of the
dimension's position, and only the bin that holds the median is weighed again, more finely, until what
it holds is below the tolerance. Position is the dimension's value, then a hash of the text: copies of
a text have one position, and stay together unless they outweigh the tolerance and straddle a median,
in which case they are parted by id. All nodes of a level are weighed in one job, of which at most
nodes x bins rows come to the driver, whatever the input.

Slots number the rows of a shard without gaps: rows are counted in buckets of a hash of the id, the
buckets' first slots are running sums of the counts, and rows are numbered within their bucket.

Edge cases: a null text weighs one byte and has the checksum of the empty text; null metadata counts as
least; equal rows are placed together and get slots of their own; a null doc_id sorts first; other
columns are ignored; an empty table gives an empty result; fewer positions than leaves leave shards empty.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from weft.llm.common import forget, shared_dir, stored, width

BITS = 12
#: Digits of a position from the coarsest: the dimension's value (36 bits), the text's hash (24), the id's hash (48).
VALUE, TEXT, IDENT = 36, 24, 48
DIGITS = (VALUE + TEXT + IDENT) // BITS
COPIES = (VALUE + TEXT) // BITS


def _dimensions(df: DataFrame) -> dict[str, Column]:
    """Numeric metadata dimensions of the documents table; those whose column is missing are left out."""
    have = set(df.columns)
    dims = {"d_size": F.log2(F.col("size").cast("double"))}
    for c in ("n_chars", "doc_id"):
        if c in have:
            dims[f"d_{c}"] = F.coalesce(F.col(c).cast("double"), F.lit(-1.0))
    for c in ("source", "lang"):
        if c in have:
            dims[f"d_{c}"] = F.when(F.col(c).isNull(), F.lit(-1.0)).otherwise(F.pmod(F.xxhash64(F.col(c).cast("string")), F.lit(1 << 20)).cast("double"))
    return dims


def kd_shards(docs: DataFrame, leaves: int = 8, tolerance: float = 1 / 64) -> DataFrame:
    """doc_id, size, text_crc32, shard, slot; leaves is a power of two, tolerance a share of a leaf."""
    spark = docs.sparkSession
    where = shared_dir(spark)
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    sized = docs.withColumn("size", F.octet_length(text).cast("long") + 1)
    dims = _dimensions(sized)
    meta = sized.select(F.col("doc_id").cast("long").alias("doc_id"), "size", F.crc32(text.cast("binary")).alias("text_crc32"), F.xxhash64(text).alias("th"), *[c.alias(k) for k, c in dims.items()])
    rows = stored(meta, "metadata", where)
    names = list(dims)
    bounds = [f(c).alias(f"{n}_{c}") for c in names for n, f in (("lo", F.min), ("hi", F.max))]
    whole = rows.agg(F.sum("size").alias("w"), *bounds).first()
    if whole.w is None:
        return rows.select("doc_id", "size", "text_crc32", F.lit(0).alias("shard"), F.lit(0).cast("long").alias("slot"))
    depth = (leaves - 1).bit_length()
    leaf = whole.w / leaves
    rows = rows.withColumn("node", F.lit(0))
    for level in range(depth):
        rows = _split(rows, names, whole, leaf * tolerance, where, level)
        forget(spark, where, f"level-{level - 1}" if level else "metadata")
    return _slots(rows.select("doc_id", "size", "text_crc32", F.col("node").alias("shard")))


def _pick(node_values: dict[int, float | int | str], of: str = "double") -> Column:
    """A value for each node (at most as many as the leaves)."""
    return F.element_at(F.create_map(*[x for k, v in node_values.items() for x in (F.lit(k), F.lit(v).cast(of))]), F.col("node"))


def _split(rows: DataFrame, names: list[str], whole, slack: float, where: str, level: int) -> DataFrame:
    spread = rows.groupBy("node").agg(F.sum("size").alias("w"), *[f(c).alias(f"{n}_{c}") for c in names for n, f in (("lo", F.min), ("hi", F.max))]).collect()
    widest, low, scale, target = {}, {}, {}, {}
    for r in spread:
        def share(c, r=r):
            total = whole[f"hi_{c}"] - whole[f"lo_{c}"]
            return (r[f"hi_{c}"] - r[f"lo_{c}"]) / total if total else 0.0

        c = max(names, key=share)
        widest[r.node], low[r.node], target[r.node] = c, r[f"lo_{c}"], r.w / 2
        gap = r[f"hi_{c}"] - r[f"lo_{c}"]
        scale[r.node] = (2**VALUE - 1) / gap if gap else 0.0
    value = F.lit(0.0)
    for c in names:
        nodes = [n for n, w in widest.items() if w == c]
        if nodes:
            value = F.when(F.col("node").isin(nodes), F.col(c)).otherwise(value)
    place = F.floor((value - _pick(low)) * _pick(scale)).cast("long")
    at = rows.withColumn("p0", place).withColumn("p1", F.pmod("th", F.lit(1 << TEXT))).withColumn("p2", F.pmod(F.xxhash64("doc_id"), F.lit(1 << IDENT)))
    dealt = stored(at, f"level-{level}", where)
    # the border of each node: rows whose position is below it go left; prefix: the digits known so far
    prefix: dict[int, int] = dict.fromkeys(widest, 0)
    under = dict.fromkeys(widest, 0.0)
    border: dict[int, int] = {}
    for k in range(DIGITS):
        open_ = [n for n in widest if n not in border]
        if not open_:
            break
        left = BITS * (DIGITS - k)
        inside = F.lit(False)
        for n in open_:
            inside |= (F.col("node") == n) & ~_below(prefix[n] << left) & _below((prefix[n] + 1) << left)
        bins: dict[int, dict[int, int]] = {n: {} for n in open_}
        for r in dealt.where(inside).groupBy("node", _digit(k).alias("bin")).agg(F.sum("size").alias("w")).collect():
            bins[r.node][r.bin] = r.w
        for n in open_:
            before, w, b = under[n], 0, 0
            for b in sorted(bins[n]):
                w = bins[n][b]
                if before + w >= target[n]:
                    break
                before += w
            under[n] = before
            prefix[n] = (prefix[n] << BITS) | b
            near = slack * 4 if k == COPIES - 1 else slack  # equal texts are parted only if they weigh more
            if w <= near or k == DIGITS - 1:
                whole_bin = target[n] - before > before + w - target[n]
                border[n] = (prefix[n] + whole_bin) << (left - BITS)
    right = F.lit(False)
    for n, edge in border.items():
        right = F.when(F.col("node") == n, ~_below(edge)).otherwise(right)
    return dealt.withColumn("node", F.col("node") * 2 + right.cast("int")).drop("p0", "p1", "p2")


def _below(position: int) -> Column:
    """Rows whose position (p0, p1, p2) comes before the given one."""
    if position >= 1 << (VALUE + TEXT + IDENT):
        return F.lit(True)
    parts = [(position >> (TEXT + IDENT)) & ((1 << VALUE) - 1), (position >> IDENT) & ((1 << TEXT) - 1), position & ((1 << IDENT) - 1)]
    out = F.lit(False)
    for c, v in zip(("p2", "p1", "p0"), reversed(parts), strict=True):
        out = (F.col(c) < v) | ((F.col(c) == v) & out)
    return out


def _digit(k: int) -> Column:
    at = k * BITS
    for c, size in (("p0", VALUE), ("p1", TEXT), ("p2", IDENT)):
        if at < size:
            return F.shiftright(F.col(c), size - BITS - at).bitwiseAND(F.lit((1 << BITS) - 1)).cast("int")
        at -= size
    raise ValueError(k)


def _slots(rows: DataFrame) -> DataFrame:
    from pyspark.sql import Window

    spark = rows.sparkSession
    buckets = max(16, 4 * width(spark))
    placed = rows.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "text_crc32"), F.lit(buckets)).cast("int"))
    counts = placed.groupBy("shard", "bucket").agg(F.count("*").alias("n"))
    ahead = Window.partitionBy("shard").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    first = counts.select("shard", "bucket", F.coalesce(F.sum("n").over(ahead), F.lit(0)).alias("first"))
    within = Window.partitionBy("shard", "bucket").orderBy("doc_id", "text_crc32", "size")
    numbered = placed.withColumn("k", F.row_number().over(within))
    out = numbered.join(first, ["shard", "bucket"])
    return out.select("doc_id", "size", "text_crc32", F.col("shard").cast(T.IntegerType()).alias("shard"), (F.col("first") + F.col("k") - 1).cast("long").alias("slot"))
