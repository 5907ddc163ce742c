"""Benchmark decontamination by q-gram lemma filtering (operator 1).

Texts are compared lower-cased, with white space collapsed. A document is contaminated by an item if
some window of ``window`` bytes of the item (the whole item, if shorter) occurs in it with at most
``budget`` edits (in proportion, for shorter items). By the q-gram lemma such an occurrence shares at
least window + 1 - q * (budget + 1) q-grams with the item, all within a band of diagonals; so shared
q-grams are counted in overlapping diagonal bands, bands below that bound are done, and in the others every
window whose own q-grams reach the bound, whatever its start, is verified by banded alignment.

The benchmark is a small fixed list: its index is sent to every task after its size is checked. Documents are
mapped where they are read: no shuffle. For a longer list, one pass over the documents keeps the different texts that
share enough q-grams with any item, by a bitmap of fixed size; these few are written and searched for one part of the
items after the other, each under that bound. The matches are put together by the text's digest (a verdict depends on the
text alone) and joined to the rows, so both ways give the same rows. Memory is a block of texts and one index.

Texts are searched in pieces that overlap by more than an occurrence, and equal pairs of window and place are
aligned once, so long and periodic texts cost in proportion to their length.

Edge cases: null and blank texts are clean; items without at least q bytes are left out (they can't be
told from chance); repeated items give a match each; repeated rows are judged alike; a null doc_id is
carried; other columns are ignored; an empty table gives an empty result, and without items all is clean.
"""

from __future__ import annotations

from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from weft.llm.common import U64, _pow, blocks, groups, mix, over_batches, release, shared_dir, stored, strings, width

Q = 10
INDEX_BYTES = 32 << 20
#: Windows aligned at a time, bytes of a text searched at a time, and bits of the filter for long lists.
ALIGNED = 2048
PIECE = 1 << 15
FILTER_BITS = 26
_TABLE = np.random.default_rng(11).integers(1, 2**63, 256, dtype=np.uint64)


def normal(text: str | None) -> bytes:
    return " ".join((text or "").lower().split()).encode()


def _grams(data: np.ndarray) -> np.ndarray:
    if len(data) < Q:
        return np.zeros(0, U64)
    p = 0x9E3779B97F4A7C15
    h1 = _TABLE[data]
    h2 = h1[:-1] * U64(p) + h1[1:]
    p2 = p * p % (1 << 64)
    h4 = h2[:-2] * U64(p2) + h2[2:]
    p4 = p2 * p2 % (1 << 64)
    h8 = h4[:-4] * U64(p4) + h4[4:]
    return mix(h8[: len(data) - Q + 1] * U64(p2) + h2[8 : 8 + len(data) - Q + 1])


def within(pattern: bytes, text: bytes, budget: int) -> int | None:
    """Least edits that turn pattern into some part of text, or None beyond the budget. Columns are cut to the band of
    cells that can still end within the budget."""
    m = len(pattern)
    last = list(range(m + 1))
    reach = min(budget, m)  # rows beyond it are over the budget
    best = m if m <= budget else None
    for c in text:
        prev, top = 0, min(reach + 1, m)
        new_reach = 0
        for i in range(1, top + 1):
            here = min(prev + (pattern[i - 1] != c), last[i] + 1 if i <= reach else budget + 1, last[i - 1] + 1)
            prev, last[i] = last[i], here
            if i > reach:
                prev = budget + 1
            if here <= budget:
                new_reach = i
        reach = new_reach
        if reach == m and (best is None or last[m] < best):
            best = last[m]
    return best


class Index:
    """q-grams of the items: sorted hashes, and their places (item, position)."""

    def __init__(self, items: list[tuple[int, bytes]], window: int, budget: int):
        self.items = [(i, t) for i, t in items if len(t) >= Q]
        self.window, self.budget = window, budget
        grams = [_grams(np.frombuffer(t, np.uint8)) for _, t in self.items]
        flat = np.concatenate(grams) if grams else np.zeros(0, U64)
        self.bytes = np.frombuffer(b"".join(t for _, t in self.items), np.uint8)
        self.begins = np.cumsum([0, *(len(t) for _, t in self.items)])
        item = np.repeat(np.arange(len(grams)), [len(g) for g in grams])
        place = np.concatenate([np.arange(len(g)) for g in grams]) if grams else np.zeros(0, np.int64)
        order = np.argsort(flat, kind="stable")
        self.item, self.place = item[order], place[order]
        self.hashes, self.first = np.unique(flat[order], return_index=True)
        self.many = np.diff(np.concatenate([self.first, [len(flat)]]))
        self.filter = np.zeros(1 << 20, bool)
        self.filter[(self.hashes >> U64(44)).astype(np.int64)] = True

    def allowed(self, size: int) -> int:
        return self.budget * min(size, self.window) // self.window

    def least(self, size: int) -> int:
        """Shared q-grams that an occurrence of an item's window must have at least."""
        return max(1, min(size, self.window) + 1 - Q * (self.allowed(size) + 1))

    def search(self, data: np.ndarray, offs: np.ndarray) -> list[tuple[int, int, int]]:
        """(text, item number, edits) of the matches in a block of normal texts."""
        size = np.diff(offs)
        if not len(size) or size.max() <= PIECE:
            return self._search(data, offs)
        out: dict[tuple[int, int], int] = {}
        short = np.flatnonzero(size <= PIECE)
        if len(short):
            part = np.concatenate([data[offs[t] : offs[t + 1]] for t in short])
            out |= {(int(short[t]), n): e for t, n, e in self._search(part, np.concatenate([[0], np.cumsum(size[short])]))}
        for t in np.flatnonzero(size > PIECE).tolist():
            for at in range(int(offs[t]), int(offs[t + 1]), PIECE):
                # an occurrence has at most a window's bytes and the budget's
                some = data[at : min(at + PIECE + self.window + self.budget, offs[t + 1])]
                for _, n, e in self._search(some, np.array([0, len(some)])):
                    out[t, n] = min(e, out.get((t, n), e))
        return [(t, n, e) for (t, n), e in sorted(out.items())]

    def _search(self, data: np.ndarray, offs: np.ndarray) -> list[tuple[int, int, int]]:
        h = _grams(data)
        at = np.flatnonzero(self.filter[(h >> U64(44)).astype(np.int64)])
        if not len(at) or not len(self.hashes):
            return []
        k = np.minimum(np.searchsorted(self.hashes, h[at]), len(self.hashes) - 1)
        good = self.hashes[k] == h[at]
        at, k = at[good], k[good]
        text = np.searchsorted(offs, at, side="right") - 1
        inside = at + Q <= offs[text + 1]
        at, k, text = at[inside], k[inside], text[inside]
        if not len(at):
            return []
        many = self.many[k]
        src = np.repeat(self.first[k] - np.concatenate([[0], np.cumsum(many)[:-1]]), many) + np.arange(int(many.sum()))
        item, where, text = self.item[src], np.repeat(at - offs[text], many), np.repeat(text, many)
        width = self.budget + 1
        band = (where - self.place[src] + (1 << 31)) // width  # a band and its neighbour hold every run of diagonals of that width
        key = (text.astype(np.int64) * len(self.items) + item) << 32 | band
        order = np.argsort(key, kind="stable")
        hit = self.place[src][order]  # by band
        found, begin, count = np.unique(key[order], return_index=True, return_counts=True)
        end = begin + count
        after = np.zeros(len(found), np.int64)
        if len(found) > 1:
            after[:-1] = np.where(found[1:] == found[:-1] + 1, count[1:], 0)
        sizes = np.array([self.least(len(t)) for _, t in self.items])
        number = (found >> 32) % len(self.items)
        windows = defaultdict(list)
        for c in np.flatnonzero(count + after >= sizes[number]).tolist():
            n = int(number[c])
            starts = self._starts(n, hit[begin[c] : end[c + 1] if after[c] else end[c]])
            if len(starts):
                first = int((found[c] & 0xFFFFFFFF) * width - (1 << 31))
                windows[min(len(self.items[n][1]), self.window)].append((int((found[c] >> 32) // len(self.items)), n, first, starts))
        out = {}
        for size, some in windows.items():
            budget = self.allowed(size)
            many = [len(x[3]) for x in some]
            t, n, first = (np.repeat([x[k] for x in some], many) for k in range(3))
            starts = np.concatenate([x[3] for x in some])
            place, wide = starts + first - budget, 2 * width + 2 * budget
            once, like = _unlike(n, starts, data, offs[t], offs[t + 1], place, size + wide)
            # of each alignment those that are like it, as a stretch of this order
            order = once if like is None else np.argsort(like, kind="stable")
            ends = np.arange(len(once) + 1) if like is None else np.concatenate([[0], np.cumsum(np.bincount(like, minlength=len(once)))])
            pair = t.astype(np.int64) * len(self.items) + n
            done = np.zeros(0, np.int64)  # pairs that are known to match without edits
            for i in range(0, len(once), ALIGNED):
                j = min(i + ALIGNED, len(once))
                owners, own = order[ends[i] : ends[j]], np.repeat(np.arange(i, j), np.diff(ends[i : j + 1]))
                if len(done):  # an alignment is needed as long as any pair that shares it is open
                    keep = ~np.isin(pair[owners], done)
                    owners, own = owners[keep], own[keep]
                if not len(owners):
                    continue
                some, at_some = np.unique(own, return_inverse=True)
                k = once[some]
                edits = aligned(self.bytes, self.begins[n[k]] + starts[k], size, data, offs[t[k]], offs[t[k] + 1], place[k], wide)[at_some]
                good = edits <= budget
                for x, e in zip(pair[owners[good]].tolist(), edits[good].tolist(), strict=True):
                    at_pair = divmod(x, len(self.items))
                    out[at_pair] = min(e, out.get(at_pair, e))
                done = np.array([x * len(self.items) + y for (x, y), e in out.items() if not e], np.int64)
        return [(t, n, e) for (t, n), e in sorted(out.items())]

    def _starts(self, n: int, hit: np.ndarray) -> np.ndarray:
        """Starts of the item's windows that hold enough of a band's shared q-grams, from their places."""
        length = len(self.items[n][1])
        reach = min(length, self.window) - Q + 1
        total = np.concatenate([[0], np.cumsum(np.bincount(hit, minlength=length - Q + 1))])
        return np.flatnonzero(total[reach:] - total[:-reach] >= self.least(length))


def _unlike(n: np.ndarray, starts: np.ndarray, data: np.ndarray, low: np.ndarray, high: np.ndarray, place: np.ndarray, wide: int) -> tuple[np.ndarray, np.ndarray | None]:
    """(indices of the different alignments, for each alignment the place of its like among them); all alignments and None,
    if they are few. Alike are those of one window with one stretch of text, cut alike by the text's ends."""
    every = np.arange(len(n))
    if len(n) <= 4 * ALIGNED:
        return every, None
    power, inverse = _pow(len(data) + 1)
    total = np.concatenate([np.zeros(1, U64), np.cumsum(_TABLE[data] * power[: len(data)])])
    a, b = np.clip(low + place, low, high), np.clip(low + place + wide, low, high)
    text = (total[b] - total[a]) * inverse[a]
    key = mix(mix(text + (b - a).astype(U64)) + (a - low - place).astype(U64) * U64(0x9E3779B97F4A7C15) + mix((n.astype(np.int64) << 32 | starts).astype(U64)))
    _, once, like = np.unique(key, return_index=True, return_inverse=True)
    if len(once) == len(n):
        return every, None
    return once, like


def aligned(items: np.ndarray, at: np.ndarray, size: int, data: np.ndarray, low: np.ndarray, high: np.ndarray, place: np.ndarray, width: int) -> np.ndarray:
    """Least edits that turn every window (``size`` bytes from ``at``) into some part of its text (data from low to high) in
    the ``width`` diagonals that start at ``place`` of the text. Places beyond the text's ends match nothing, which costs as
    much as a left-out byte. Cells are kept less their diagonal's number, so that inserted bytes are a running minimum."""
    where = (low + place)[None, :] + np.arange(size + width)[:, None]
    text = np.where((where >= low) & (where < high), data[np.clip(where, 0, len(data) - 1)], np.int16(-1)).astype(np.int16)
    window = items[at[None, :] + np.arange(size)[:, None]].astype(np.int16)
    off = np.arange(width, dtype=np.int16)[:, None]
    last = np.repeat(-off, len(at), axis=1)
    for i in range(size):
        here = last + (text[i : i + width] != window[i])
        np.minimum(here[:-1], last[1:] + np.int16(2), out=here[:-1])
        for o in range(1, width):  # much faster than accumulate() along this axis
            np.minimum(here[o], here[o - 1], out=here[o])
        last = here
    return (last + off).min(axis=0)


def _parts(items: DataFrame) -> int:
    # the index holds some 25 bytes for each byte of an item
    total = items.agg(F.sum(F.octet_length(F.col("text").cast("string")))).first()[0] or 0
    return -(-total * 25 // INDEX_BYTES) or 1


def _items(items: DataFrame) -> list[tuple[int, bytes]]:
    return [(r.item_id, normal(r.text)) for r in items.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text")).collect()]


def _digest(docs: DataFrame):
    return F.sha2(docs["text"].cast("string"), 256)


def _filter(items: DataFrame) -> np.ndarray:
    """A bit for each hash (its first FILTER_BITS bits) of the items' q-grams. Its size is fixed; bits of chunks are put
    together before the few chunks come to the driver."""
    chunk = 1 << 16

    def bits(batches):
        for batch in batches:
            if batch.num_rows:
                _, _, texts = _normals(batch.column(0))
                own = np.zeros(1 << FILTER_BITS, bool)
                for _, _, data, offs in blocks(texts):
                    own[(_grams(data) >> U64(64 - FILTER_BITS)).astype(np.int64)] = True
                packed = np.packbits(own).reshape(-1, chunk // 8)
                at = np.flatnonzero(packed.any(axis=1))
                yield pa.RecordBatch.from_arrays([pa.array(at, pa.int32()), pa.array([packed[k].tobytes() for k in at], pa.binary())], names=["chunk", "bits"])

    def joined(batches):
        for table in groups(batches, "chunk"):
            every = np.bitwise_or.reduce([np.frombuffer(x, np.uint8) for x in table.column("bits").to_pylist()])
            yield pa.RecordBatch.from_arrays([table.column("chunk").combine_chunks()[:1], pa.array([every.tobytes()], pa.binary())], names=["chunk", "bits"])

    schema = "chunk int, bits binary"
    parts = items.select(items["text"].cast("string").alias("text")).mapInArrow(bits, schema)
    out = np.zeros((1 << FILTER_BITS) // chunk * (chunk // 8), np.uint8).reshape(-1, chunk // 8)
    for r in parts.repartition(width(items.sparkSession), "chunk").sortWithinPartitions("chunk").mapInArrow(joined, schema).collect():
        out[r.chunk] = np.frombuffer(bytes(r.bits), np.uint8)
    return np.unpackbits(out.ravel()).astype(bool)


def _suspects(texts: DataFrame, seen: np.ndarray, least: int) -> DataFrame:
    """digest, text of the different texts with ``least`` q-grams or more whose bit is set."""

    def run(batches):
        for batch in batches:
            if batch.num_rows:
                _, _, normals = _normals(batch.column(1))
                hit = np.zeros(batch.num_rows, bool)
                for i, j, data, offs in blocks(normals):
                    known = np.concatenate([[0], np.cumsum(seen[(_grams(data) >> U64(64 - FILTER_BITS)).astype(np.int64)])])
                    end = np.maximum(np.minimum(offs[1:] - Q + 1, len(known) - 1), 0)
                    hit[i:j] = known[np.maximum(end, 0)] - known[np.minimum(offs[:-1], len(known) - 1)] >= least
                yield batch.filter(pa.array(hit))

    return texts.mapInArrow(run, "digest string, text string").dropDuplicates(["digest"])


def _matches(docs: DataFrame, items: DataFrame, parts: int, window: int, budget: int) -> DataFrame:
    """digest, item_ids, edits of the contaminated texts, by all parts of a long list, one after the other."""
    where = shared_dir(docs.sparkSession)
    texts = docs.select(_digest(docs).alias("digest"), docs["text"].cast("string").alias("text")).where("text is not null")
    least = Index([], window, budget)
    few = min(least.least(n) for n in range(Q, window + 1))
    texts = stored(_suspects(texts, _filter(items), few), "suspects", where)
    out = None
    for k in range(parts):
        # text and id: many items may have one id or none
        rows = _items(items.where(F.pmod(F.xxhash64("item_id", F.col("text").cast("string")), F.lit(parts)) == k))
        found = stored(_judge(texts, Index(rows, window, budget), "digest", "string").where("contaminated"), f"matches-{k}", where)
        out = found if out is None else out.unionByName(found)
    every = F.array_sort(F.flatten(F.collect_list("item_ids")))
    return out.groupBy("digest").agg(every.alias("item_ids"), F.min("edits").alias("edits"))


def contaminated(docs: DataFrame, items: DataFrame, window: int = 80, budget: int = 6) -> DataFrame:
    """doc_id, contaminated, item_ids (ascending), edits (the least, null if clean); one row per row of docs."""
    parts = _parts(items)
    if parts == 1:
        rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
        return _judge(rows, Index(_items(items), window, budget), "doc_id", "long")
    found = _matches(docs, items, parts, window, budget)
    # rows without a text match nothing, and are spread by their ids
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(_digest(docs), F.concat_ws(" ", F.lit("none"), F.col("doc_id").cast("string"))).alias("digest"))
    return rows.join(found, "digest", "left").select("doc_id", F.col("item_ids").isNotNull().alias("contaminated"), F.coalesce("item_ids", F.expr("cast(array() as array<bigint>)")).alias("item_ids"), "edits")


def _normals(column) -> tuple[np.ndarray, np.ndarray, pa.Array]:
    """(bytes, offsets, normal texts) of an Arrow column of texts."""
    raw, offs = strings(column)
    data = raw.tobytes() if len(raw) else b""
    return raw, offs, pa.array([normal(data[a:b].decode()) for a, b in zip(offs[:-1].tolist(), offs[1:].tolist(), strict=True)], pa.large_binary())


def judge_batch(index: Index, column) -> tuple[list[list[int]], list[int | None]]:
    """(item ids, least edits) of every text of an Arrow column."""
    _, _, texts = _normals(column)
    ids: list[list[int]] = [[] for _ in range(len(texts))]
    edits: list[int | None] = [None] * len(texts)
    for i, _, block, at in blocks(texts):
        for t, n, e in index.search(block, at):
            ids[i + t].append(index.items[n][0])
            edits[i + t] = e if edits[i + t] is None else min(e, edits[i + t])
    return [sorted(x) for x in ids], edits


def _judge(texts: DataFrame, index: Index, key: str, kind: str) -> DataFrame:
    def run(batch):
        ids, edits = judge_batch(index, batch.column(1))
        yield {key: batch.column(0), "contaminated": [bool(x) for x in ids], "item_ids": ids, "edits": edits}

    return over_batches(texts, run, f"{key} {kind}, contaminated boolean, item_ids array<long>, edits int")


def clean_documents(docs: DataFrame, items: DataFrame, window: int = 80, budget: int = 6) -> DataFrame:
    """The documents without contaminated ones, all columns kept. Texts are judged where they are read: no join, unless
    the list is long."""
    parts = _parts(items)
    if parts > 1:
        bad = _matches(docs, items, parts, window, budget).select("digest")
        return docs.join(bad, _digest(docs) == bad["digest"], "left_anti")
    index = Index(_items(items), window, budget)
    at = docs.columns.index("text")

    def run(batches):
        release()
        for b in batches:
            if b.num_rows:
                ids, _ = judge_batch(index, b.column(at).cast(pa.string()))
                yield b.filter(pa.array([not x for x in ids]))

    return docs.mapInArrow(run, docs.schema)
