"""Near-duplicate join by chosen paths (operator 5).

Texts are reduced to sets of hashed five-word shingles and to 128 minwise coordinates of four bytes. Equal sets
collapse first. Independent trees then branch every set by selected minwise coordinates: the first
level of tree r reads coordinate r, and a node with more than ``leaf`` members branches again by the
coordinates that its own path selects (one, and now and then a second, 1/similarity on average), so
that a pair at the threshold keeps one common node on average at any depth. Nodes of at most
``leaf`` members are compared exhaustively by the low bytes of their coordinates, so that little is moved: coordinates that agree have
equal low bytes, and of 256 others one.

Candidates are confirmed on full sets in two rounds. The first confirms, of the first level's nodes, a spanning
forest of every leaf and the star of every large node round its pivot (the member with the most company in all
trees, so about the middle of the crowd), and labels the components. Pairs within a component are done. So the second round only takes nodes whose members lie in more
components. A large one whose members outside its most common component are few (half a leaf at most) is cut
into blocks in which those few meet all others; any other large node branches. Of the leaves and blocks, the members that
may be similar to one of another component bring their full sets, and each such pair is confirmed once, in
the first tree that holds it. So large groups of near copies neither branch nor give all their pairs, and no link
between different components is left out. Nodes that are large at the greatest depth are compared whole, in blocks.

Recall: a pair at similarity s shares the first level of a tree with probability s; with 10 trees a
pair at 0.85 is missed with probability 0.15**10 < 1e-8 where first-level nodes are leaves or cut into blocks. In
branching nodes common paths die out, so a set in such nodes gets more trees: as many as it takes, at ``SPARE``
branchings beyond the deepest of its own, to miss such a pair with probability below ``MISSED`` (``trees_for``, taking trees as independent); a
pair's common nodes lie no deeper than those of either set. A pair whose common first-level nodes all branch has both its
sets among them. The coordinate filter passes a pair at 0.85 with
probability above 1 - 1e-6; low bytes only let more pairs pass.

Edge cases: null and blank texts have empty sets and are linked with nothing; a text of fewer than
five words has one shingle; equal rows share a class; a null doc_id row is returned with a null
component, unlinked and kept; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from weft.llm.common import BLOCK_BYTES, U64, blocks, forget, groups, over_batches, shared_dir, shingles, stored, swept, tidy, width, words
from weft.llm.components import connected_components

COORDS = 128
#: Share of the branchings that have a second child, in thousandths, and the wanted probability of missing a pair at 0.85.
SECOND, MISSED = 176, 1e-6
#: Branchings beyond a set's deepest node that its number of trees accounts for.
SPARE = 2
_rng = np.random.default_rng(97)
_XOR = _rng.integers(0, 2**63, COORDS, dtype=np.uint64)
_MUL = _rng.integers(0, 2**62, COORDS, dtype=np.uint64) * U64(2) + U64(1)


def _sets(data, offs):
    """(hashes, counts) with each text's hashes sorted and distinct."""
    h, counts, _, _ = words(data, offs)
    s, n = shingles(h, counts)
    out, sizes, at = [], np.zeros(len(n), np.int64), 0
    for d, k in enumerate(n):
        if k:
            u = np.unique(s[at : at + k])
            out.append(u)
            sizes[d] = len(u)
            at += k
    return (np.concatenate(out) if out else np.zeros(0, U64)), sizes


def _sketches(s: np.ndarray, sizes: np.ndarray, coords: int = COORDS) -> np.ndarray:
    """uint32[texts with shingles, coords]: the first coordinates"""
    full = sizes[sizes > 0]
    starts = np.concatenate([[0], np.cumsum(full)[:-1]]).astype(np.int64)
    out = np.empty((len(full), coords), np.uint32)
    for k in range(coords):
        v = (s ^ _XOR[k]) * _MUL[k]
        out[:, k] = np.minimum.reduceat((v >> U64(32)).astype(np.uint32), starts)
    return out


def signatures(docs: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, n (set size), rid (16-byte digest of the set, null if empty), the coordinates' low bytes and high bytes (three of
    each), and the string columns in keys."""

    def run(batch):
        ids = batch.column(0)
        for i, j, data, offs in blocks(batch.column(1)):
            s, sizes = _sets(data, offs)
            rid, low, high = ([None] * (j - i) for _ in range(3))
            if len(s):
                parts = _sketches(s, sizes).astype(">u4").view(np.uint8).reshape(-1, COORDS, 4)
                raw, at = s.tobytes(), 0
                for row, d in enumerate(np.flatnonzero(sizes)):
                    end = at + int(sizes[d]) * 8
                    rid[d] = hashlib.blake2b(raw[at:end], digest_size=16).digest()
                    low[d], high[d] = parts[row, :, 3].tobytes(), parts[row, :, :3].tobytes()
                    at = end
            yield {"doc_id": ids.slice(i, j - i), "n": sizes, "rid": rid, "low": low, "high": high} | {c: batch.column(2 + k).slice(i, j - i) for k, c in enumerate(keys)}

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), *keys)
    return over_batches(rows, run, "doc_id long, n long, rid binary, low binary, high binary" + "".join(f", {c} string" for c in keys))


def set_texts(rows: DataFrame) -> DataFrame:
    """rid, packed (a text, compressed: a third of the bytes of its hashes) of rows (least, rid, text) in order of least.
    Rows that repeat an id with another text would put a wrong set under a digest: of those with the right one, one stays."""

    def run(batches):
        last, seen = None, set()
        for batch in batches:
            least, rids = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for i, j, data, offs in blocks(batch.column(2)):
                s, sizes = _sets(data, offs)
                raw, at, out = s.tobytes(), 0, ([], [])
                for k in range(i, j):
                    end = at + int(sizes[k - i]) * 8
                    if least[k] != last:
                        last, seen = least[k], set()
                    if rids[k] not in seen and hashlib.blake2b(raw[at:end], digest_size=16).digest() == rids[k]:
                        seen.add(rids[k])
                        text = data[offs[k - i] : offs[k - i + 1]].tobytes()
                        out[0].append(rids[k])
                        out[1].append(_packed(text))
                    at = end
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.binary()) for c in out], names=["rid", "packed"])

    return rows.select("least", "rid", "text").mapInArrow(tidy(run), "rid binary, packed binary")


_ZSTD = pa.Codec("zstd", compression_level=1)


def _packed(text: bytes) -> bytes:
    return len(text).to_bytes(8, "little") + _ZSTD.compress(text, asbytes=True)


def _unpacked(packed: list[bytes]):
    """(first, end, sets laid end to end, sizes) of runs of packed texts, of about a block of bytes each."""
    i = 0
    while i < len(packed):
        some, size, j = [], 0, i
        while j < len(packed) and size < BLOCK_BYTES:
            n = int.from_bytes(packed[j][:8], "little")
            some.append(_ZSTD.decompress(packed[j][8:], decompressed_size=n, asbytes=True))
            size, j = size + n, j + 1
        yield i, j, *_sets(np.frombuffer(b"".join(some), np.uint8), np.concatenate([[0], np.cumsum([len(x) for x in some])]))
        i = j


def _window(rows: DataFrame, first: int, count: int) -> DataFrame:
    """rid, low, high of rows, with the count coordinates from ``first`` on only; the first coordinate follows the last."""
    at, of = first % COORDS, min(count, COORDS)
    part = lambda c, width: F.substring(F.concat(c, c), at * width + 1, of * width).alias(c)
    return rows.select("rid", part("low", 1), part("high", 3))


def _value(index):
    """A coordinate by its place in low and high."""
    return F.concat(F.substring(F.col("low"), index + 1, F.lit(1)), F.substring(F.col("high"), index * 3 + 1, F.lit(3)))


class _Node:
    """Members of a node: ids in order, set sizes, the coordinates' low bytes, and what else its table has."""

    def __init__(self, table: pa.Table):
        rid = table.column("rid").to_pylist()
        order = sorted(range(len(rid)), key=rid.__getitem__)
        order = [k for p, k in enumerate(order) if not p or rid[k] != rid[order[p - 1]]]
        self.table, self.order = table, order
        self.rid = [rid[k] for k in order]
        self.n = table.column("n").to_numpy()[order]
        self.low = np.frombuffer(b"".join(self.column("low")), np.uint8).reshape(len(order), COORDS)

    def column(self, name: str) -> list:
        values = self.table.column(name).to_pylist()
        return [values[k] for k in self.order]

    def near(self, x: int, floor: float) -> tuple[np.ndarray, np.ndarray]:
        """(later members that may be similar to member x, agreeing coordinates)"""
        est = (self.low[x + 1 :] == self.low[x]).sum(axis=1)
        lo, hi = np.minimum(self.n[x + 1 :], self.n[x]), np.maximum(self.n[x + 1 :], self.n[x])
        y = np.flatnonzero((est >= floor * COORDS) & (100 * lo >= 85 * hi))
        return y + x + 1, est[y]


class _Union:
    def __init__(self, size: int):
        self.up = list(range(size))

    def root(self, v: int) -> int:
        while self.up[v] != v:
            self.up[v] = self.up[self.up[v]]
            v = self.up[v]
        return v

    def join(self, u: int, v: int) -> bool:
        u, v = self.root(u), self.root(v)
        self.up[max(u, v)] = min(u, v)
        return u != v


def _forest(floor: float):
    """Pairs (a, b) of a spanning forest of each node's similar members, the likeliest first."""

    def run(batches):
        for table in groups(batches, "node"):
            if table.num_rows < 2:
                continue
            node = _Node(table)
            a, b, est = [], [], []
            for x in range(len(node.rid) - 1):
                y, e = node.near(x, floor)
                a.append(np.full(len(y), x))
                b.append(y)
                est.append(e)
            a, b, est = np.concatenate(a or [[]]).astype(int), np.concatenate(b or [[]]).astype(int), np.concatenate(est or [[]])
            union = _Union(len(node.rid))
            kept = [k for k in np.argsort(-est, kind="stable").tolist() if union.join(int(a[k]), int(b[k]))]
            if kept:
                yield pa.RecordBatch.from_arrays([pa.array([node.rid[a[k]] for k in kept], pa.binary()), pa.array([node.rid[b[k]] for k in kept], pa.binary())], names=["a", "b"])

    return tidy(run)


#: Columns of a member of a node in the second round.
MEMBER = ["node", "tree", "rid", "label", "n", "low"]


def _unsettled(floor: float):
    """The rows (node, tree, rid, label, n, low) of the members that may be similar to a member of another component."""

    def run(batches):
        for table in groups(batches, "node"):
            node = _Node(table)
            label = node.column("label")
            code = np.unique(np.array(label, dtype=object), return_inverse=True)[1]
            hit = np.zeros(len(label), bool)
            for x in range(len(label) - 1):
                y, _ = node.near(x, floor)
                y = y[code[y] != code[x]]
                hit[y] = True
                hit[x] |= len(y) > 0
            if hit.any():
                yield from table.take([node.order[k] for k in np.flatnonzero(hit)]).select(MEMBER).combine_chunks().to_batches()

    return tidy(run)


def _exact(floor: float):
    """Links (u, v) between members of different components, on full sets; a pair is left to the first tree that has it in a leaf."""

    def run(batches):
        for table in groups(batches, "node"):
            if table.num_rows < 2:
                continue
            node = _Node(table)
            label, mask, tree = node.column("label"), np.array([m or 0 for m in node.column("mask")], np.int64), node.column("tree")[0]
            runs = list(_unpacked(node.column("packed")))
            flat, size = np.concatenate([r[2] for r in runs]), np.concatenate([r[3] for r in runs])
            begin = np.cumsum(size) - size
            coords = _sketches(flat, size, tree)  # whole ones: low bytes would take some pairs as those of an earlier tree
            union = _Union(len(label))
            first: dict = {}
            for k, x in enumerate(label):
                union.join(first.setdefault(x, k), k)
            links = []
            for x in range(len(label) - 1):
                y, _ = node.near(x, floor)
                if tree:
                    same = (coords[y] == coords[x]) & ((mask[y][:, None] & mask[x]) >> np.arange(tree) & 1 > 0)
                    y = y[~same.any(axis=1)]
                own = union.root(x)
                y = y[[union.root(k) != own for k in y.tolist()]] if len(y) else y
                if not len(y):
                    continue
                mine = flat[begin[x] : begin[x] + size[x]]
                at = np.repeat(begin[y] - np.cumsum(size[y]) + size[y], size[y]) + np.arange(size[y].sum())
                theirs = flat[at]
                common = np.add.reduceat(mine[np.minimum(np.searchsorted(mine, theirs), len(mine) - 1)] == theirs, np.cumsum(size[y]) - size[y], dtype=np.int64)
                for k in y[100 * common >= 85 * (size[x] + size[y] - common)].tolist():
                    if union.join(x, k):
                        links.append((x, k))
            if links:
                yield pa.RecordBatch.from_arrays([pa.array([node.rid[k[side]] for k in links], pa.binary()) for side in (0, 1)], names=["u", "v"])

    return tidy(run)


def _confirm(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """Links (u, v) among pairs (a, b) by the exact rule on full sets."""
    left, right = sets.select(F.col("rid").alias("a"), F.col("packed").alias("x")), sets.select(F.col("rid").alias("b"), F.col("packed").alias("y"))

    def run(batches):
        for t in batches:
            both = [p for pair in zip(t.column(2).to_pylist(), t.column(3).to_pylist(), strict=True) for p in pair]
            ok, mine = [], None
            for _, _, flat, sizes in _unpacked(both):
                for one in np.split(flat, np.cumsum(sizes)[:-1]):
                    if mine is None:
                        mine = one.copy()  # else it would hold its whole block
                        continue
                    i = len(np.intersect1d(mine, one, assume_unique=True))
                    ok.append(100 * i >= 85 * (len(mine) + len(one) - i))
                    mine = None
            yield pa.RecordBatch.from_arrays([t.column(k).filter(pa.array(ok, pa.bool_())) for k in (0, 1)], names=["u", "v"])

    return pairs.join(left, "a").join(right, "b").select("a", "b", "x", "y").mapInArrow(tidy(run), "u binary, v binary")


def _likely(rows: DataFrame, wanted: DataFrame, key: str = "least") -> DataFrame:
    """Rows whose key is in wanted, and some others: judged by a bitmap of about eight bits or more for each wanted key (up to
    4 MB, beyond which more others pass), so that few other rows are shuffled."""
    bits = F.lit(1 << min(25, max(10, (8 * wanted.agg(F.approx_count_distinct(key)).first()[0]).bit_length())))
    slot = F.pmod(F.xxhash64(key), bits)
    bit = F.expr("shiftleft(1L, cast(slot % 64 as int))")
    placed = lambda rows: rows.withColumn("slot", slot).withColumn("word", F.shiftright("slot", 6)).withColumn("bit", bit)
    bitmap = placed(wanted.select(key)).groupBy("word").agg(F.bit_or("bit").alias("map"))
    return placed(rows).join(F.broadcast(bitmap), "word").where(F.col("map").bitwiseAND(F.col("bit")) != 0).select(*rows.columns)


def trees_for(branchings: int) -> int:
    """Trees that miss a pair at 0.85 with probability below MISSED when every first-level node branches that often."""
    gone = 0.0  # probability that no common node is left below a common node
    for _ in range(branchings):
        z = 0.15 + 0.85 * gone
        gone = z * (1 - SECOND / 1000 * (1 - z))
    return math.ceil(math.log(MISSED) / math.log(0.15 + 0.85 * gone))


def _nodes(reps: DataFrame, trees, first: int = 0) -> DataFrame:
    """First-level rows rid, tree, node; the coordinates of reps begin with that of tree ``first``."""
    return reps.select("rid", "low", "high", F.explode(trees).alias("tree")).select("rid", "tree", F.xxhash64("tree", _value(F.col("tree") - first)).alias("node"))


def _stars(top: DataFrame, leaf: int, reps: DataFrame, floor: float, where: str) -> DataFrame:
    """Pairs (a, b) of the pivot of each large node and the members that may be similar to it."""
    large = top.where(F.col("m") > leaf)
    company = large.groupBy("rid").agg(F.sum("m").alias("c"))
    pivot = large.join(company, "rid").groupBy("node").agg(F.max(F.struct("c", F.xxhash64("rid").alias("h"), "rid")).alias("p")).select("node", F.col("p.rid").alias("a"))
    pivot = stored(pivot, "pivots", where)
    named = pivot.join(_likely(reps.select(F.col("rid").alias("a"), F.col("n").alias("an"), F.col("low").alias("alow")), pivot, "a"), "a")
    both = large.select("node", "rid").join(named, "node").where("rid != a").select("a", "rid", "an", "alow").join(_likely(reps.select("rid", "n", "low"), large, "rid"), "rid")

    def run(batches):
        for t in batches:
            if t.num_rows:
                x, y = (np.frombuffer(b"".join(t.column(c).to_pylist()), np.uint8).reshape(-1, COORDS) for c in ("alow", "low"))
                p, q = t.column("an").to_numpy(), t.column("n").to_numpy()
                ok = pa.array(((x == y).sum(axis=1) >= floor * COORDS) & (100 * np.minimum(p, q) >= 85 * np.maximum(p, q)))
                yield pa.RecordBatch.from_arrays([t.column("a").filter(ok), t.column("rid").filter(ok)], names=["a", "b"])

    return both.select("a", "rid", "an", "n", "alow", "low").mapInArrow(tidy(run), "a binary, b binary")


def _mixed(rows: DataFrame) -> DataFrame:
    """Rows (rid, tree, node, label) of the nodes with more than one component, and m (members), top (the most common
    component), out (members outside it)."""
    per = rows.groupBy("node", "label").agg(F.count("*").alias("c"))
    top = per.groupBy("node").agg(F.max(F.struct("c", "label")).alias("t"), F.sum("c").alias("m"))
    return rows.join(top.select("node", F.col("t.label").alias("top"), "m", (F.col("m") - F.col("t.c")).alias("out")).where("out > 0"), "node")


def _cut(mixed: DataFrame, leaf: int) -> DataFrame:
    """Blocks (node, tree, rid, label) of about ``leaf`` members, such that any two members of different components
    meet in one. The members outside the most common component lie in parts of half a leaf (one, if they are few), the
    others in parts of their own; a block is two parts, the first of which is of the former."""
    half = F.lit(max(leaf // 2, 1))
    of = lambda c: F.greatest(F.ceil(c / half), F.lit(1)).cast("int")
    hash_ = F.xxhash64("rid")
    inside = F.col("label") == F.col("top")
    rows = mixed.withColumn("p", of(F.col("out"))).withColumn("q", of(F.col("m") - F.col("out"))).withColumn("part", F.when(inside, F.pmod(hash_, F.col("q")) + F.col("p")).otherwise(F.pmod(hash_, F.col("p"))))
    # partners: a part of the top component meets every part outside it; a part outside meets every part
    others = F.when(inside, F.sequence(F.lit(0).cast("long"), F.col("p").cast("long") - 1)).otherwise(F.sequence(F.lit(0).cast("long"), (F.col("p") + F.col("q")).cast("long") - 1))
    rows = rows.select("rid", "label", "tree", "node", "part", F.explode(others).alias("other"))
    lo, hi = F.least("part", "other"), F.greatest("part", "other")
    return rows.select(F.xxhash64("node", lo, hi).alias("node"), F.lit(0).alias("tree"), "rid", "label")


def _branched(rows: DataFrame, reps: DataFrame, leaf: int, depth: int, name: str, where: str, trees: range) -> tuple[list[DataFrame], list[DataFrame], DataFrame]:
    """(leaves and blocks: node, tree, rid, label; members of nodes that branch: rid, level; the first level's leaves) of
    first-level rows (rid, tree, node, label) of trees. Only sets whose nodes branch bring coordinates, those that a level reads."""
    out, crowded = [], []
    small, few = F.col("m") <= leaf, F.col("out") <= leaf // 2
    for level in range(1, depth + 1):
        here = swept(stored(_mixed(rows), f"{name}-{level}", where))
        leaves = here.where(small).select("node", "tree", "rid", "label")
        out.append(leaves)
        first = leaves if level == 1 else first
        large = here.where(~small)
        if large.isEmpty():
            break
        out.append(_cut(large if level == depth else large.where(few), leaf))
        many = large.where(~few)
        if level == depth or many.isEmpty():
            break
        crowded.append(many.select("rid", F.lit(level).alias("level")))
        second = F.pmod(F.xxhash64("node", F.lit(level)), F.lit(1000)) < SECOND
        index = F.col("tree") - trees.start + F.pmod("node", F.lit(7)).cast("int")
        child = lambda k, index=index: F.xxhash64("node", F.lit(k), _value(F.pmod(index + 29 * k, F.lit(COORDS))))
        coords = _window(_likely(reps.select("rid", "low", "high"), many, "rid"), trees.start + 17 * level, len(trees) + 6 + 29)
        rows = many.select("rid", "tree", "node", "label").join(coords, "rid").select("rid", "tree", F.explode(F.when(second, F.array(child(0), child(1))).otherwise(F.array(child(0)))).alias("node"), "label")
    return out, crowded, first


def near_duplicate_classes(docs: DataFrame, trees: int = 10, leaf: int = 2048, depth: int = 8, floor: float = 0.68, keys: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, n_shingles, component_id, kept: one row per row of docs(doc_id, text). With ``keys``, string columns of
    docs that are carried along, also class_id: one for each class, null for empty sets."""
    spark = docs.sparkSession
    home = shared_dir(spark)
    where = f"{home}/scratch"
    sig = stored(signatures(docs, keys), "signatures", where)
    reps = stored(
        sig.where("rid is not null").groupBy("rid").agg(F.min(F.struct("n", "low", "high")).alias("s"), F.min("doc_id").alias("least")).select("rid", "s.n", "s.low", "s.high", "least"),
        "sets", where,
    )
    sig = swept(stored(sig.select("doc_id", "n", "rid", *keys), "rows", home))  # from here on the coordinates of the sets do
    forget(spark, where, "signatures")
    small = F.col("m") <= leaf

    def by_node(nodes: DataFrame) -> DataFrame:
        return nodes.repartition(width(spark), "node").sortWithinPartitions("node")

    # first round: forests of the first level's leaves, stars of its large nodes
    rows = _nodes(reps, F.sequence(F.lit(0), F.lit(trees - 1)))
    top = swept(stored(rows.join(rows.groupBy("node").agg(F.count("*").alias("m")).where("m > 1"), "node"), "top", where))
    members = top.where(small).select("node", "rid").join(reps.select("rid", "n", "low"), "rid")
    forest = by_node(members).mapInArrow(_forest(floor), "a binary, b binary")
    pairs = swept(stored(forest.unionByName(_stars(top, leaf, reps, floor, where)).distinct(), "pairs", where))
    active = pairs.select(F.col("a").alias("rid")).unionByName(pairs.select(F.col("b").alias("rid"))).distinct()
    texts = docs.select(F.col("doc_id").cast("long").alias("least"), F.col("text").cast("string").alias("text"))

    def sets_of(wanted: DataFrame) -> DataFrame:
        # merged: then a set's texts come one after the other
        return set_texts(_likely(texts, wanted).join(wanted.hint("merge"), "least"))

    active = stored(active.join(reps.select("rid", "least"), "rid"), "active", where)
    sets = swept(stored(sets_of(active), "texts-1", where))
    links = swept(stored(_confirm(pairs, sets), "links-1", where))
    labels = swept(stored(connected_components(links, where, "cc-1"), "labels-1", where))
    # second round: leaves and blocks that hold several components
    named = lambda rows: rows.join(labels.withColumnRenamed("u", "rid"), "rid", "left").withColumn("label", F.coalesce("label", "rid"))
    bits = top.where(small).select("rid", "tree")
    # first-level leaves: sets that were in no pair have no similar partner in any of the first trees' leaves
    placed = top.where(small).select("node", "tree", "rid").join(named(active.select("rid")), "rid")
    placed = placed.join(placed.groupBy("node").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).where("lo != hi").select("node"), "node", "left_semi")
    below, crowded, _ = _branched(named(top.where(~small).select("rid", "tree", "node")), reps, leaf, depth, "below", where, range(trees))
    tries, more, first, crowd, most = 0, [], None, None, max(trees, trees_for(depth + SPARE))
    while crowded:
        rows = crowded[0]
        for level in crowded[1:]:
            rows = rows.unionByName(level)
        deepest = rows.groupBy("rid").agg(F.max("level").alias("level"))
        if crowd is not None:  # sets whose nodes branched deeper in the further trees than their trees account for
            deeper = deepest.join(crowd.withColumnRenamed("level", "was"), "rid").where(F.col("level") > F.col("was") + SPARE).drop("was")
            if deeper.isEmpty():
                break
            deepest = crowd.unionByName(deeper).groupBy("rid").agg(F.max("level").alias("level"))
        crowd = swept(stored(deepest, f"crowd-{tries}", where))
        wanted = F.element_at(F.array(*[F.lit(trees_for(k + SPARE)) for k in range(1, depth + 1)]), F.col("level"))
        owners = crowd.withColumn("wanted", wanted).where(F.col("wanted") > trees)
        owners = owners.join(_window(_likely(reps.select("rid", "low", "high"), owners, "rid"), trees, most - trees), "rid")
        more, crowded, first = _branched(named(_nodes(owners, F.sequence(F.lit(trees), F.col("wanted") - 1), trees)), reps, leaf, depth, f"more-{tries}", where, range(trees, most))
        tries += 1
    reps = stored(reps.select("rid", "n", "low", "least"), "sets-low", where)  # nodes are made; the high bytes can go
    forget(spark, where, "sets")
    if first is not None:
        bits = bits.unionByName(first.select("rid", "tree"))
    for rows in below + more:
        placed = placed.unionByName(rows.select("node", "tree", "rid", "label"))
    doubtful = swept(stored(placed.select("node", "tree", "rid", "label"), "doubtful", where))
    doubtful = doubtful.join(_likely(reps.select("rid", "n", "low"), doubtful, "rid"), "rid")
    unsettled = swept(stored(by_node(doubtful.select(*MEMBER)).mapInArrow(_unsettled(floor), "node long, tree int, rid binary, label binary, n long, low binary"), "unsettled", where))
    if below:
        late = unsettled.select("rid").distinct().join(active, "rid", "left_anti").join(reps.select("rid", "least"), "rid")
        late = stored(late, "late", where)
        if not late.isEmpty():
            sets = sets.unionByName(swept(stored(sets_of(late), "texts-2", where)))
    mask = bits.groupBy("rid").agg(F.sum(F.expr("shiftleft(1L, tree)")).alias("mask"))
    whole = unsettled.join(mask, "rid", "left").join(sets, "rid")
    second = swept(stored(by_node(whole).mapInArrow(_exact(floor), "u binary, v binary"), "links-2", where))
    least = reps.select("rid", "least").join(labels.withColumnRenamed("u", "rid"), "rid", "left").select("rid", "least", F.coalesce("label", "rid").alias("label"))
    if not second.isEmpty():  # components of the components that the second round links
        side = lambda c: labels.select(F.col("u").alias(c), F.col("label").alias(f"{c}l"))
        between = second.join(side("u"), "u", "left").join(side("v"), "v", "left").select(F.coalesce("ul", "u").alias("u"), F.coalesce("vl", "v").alias("v"))
        joined = connected_components(between, where, "cc-2")
        least = least.join(joined.select(F.col("u").alias("label"), F.col("label").alias("whole")), "label", "left").select("rid", "least", F.coalesce("whole", "label").alias("label"))
    component = least.groupBy("label").agg(F.min("least").alias("component_id"))
    named_sets = stored(least.join(component, "label").select("rid", "component_id", F.col("label").alias("class_id")), "classes", home)
    forget(spark, home, "scratch")
    out = sig.select("doc_id", F.col("n").alias("n_shingles"), "rid", *keys).join(named_sets, "rid", "left")
    component_id = F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id"))
    return out.select("doc_id", "n_shingles", component_id.alias("component_id"), *(("class_id", *keys) if keys else ())).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))
