"""Removal of repeated passages by merged Burrows-Wheeler transforms (operator 7).

Rule: a byte of a text goes if it lies in a run of ``span`` bytes that also starts in a document
with a smaller id. Runs never cross documents and are judged on the input.

Which bytes are repeated is told by merged transforms alone, but for copies of whole texts:

* Equal texts of ``span`` bytes or more are collapsed first, by digest: all of a copy goes whose text a smaller id has.
* Every run belongs to one *anchor*, the leftmost least-hashed 16-gram in it, and so to one *core*: the anchor and
  the bytes to its left or its right that every run on that side of it holds (33 bytes for a span of 50). Equal runs have equal
  cores at equal places. Texts are scanned once, and hashes of cores are sent to buckets, which answer with the places of the
  cores that more documents hold; no other text can be repeated.
* The runs of a core lie within a few bytes more on either side, the core's *context*. The contexts of a block
  of text are a shard: ordered by a Burrows-Wheeler order in steps of eight bytes, once of their texts from the core on and
  once of the bytes before it, backwards. ``merge`` refines the interleave of shards from the last bytes to the first. It reads
  their transformed symbols only, never sorts their suffixes anew, and carries common prefix lengths along. Places between two
  prefix lengths under d are an interval of equal prefixes of d bytes; a run with x bytes before the core is a
  class of the intervals of depth x (before) and span - x (from the core on). The least document of a class stays.
* The shards of a batch are merged where they are read, which tells what repeats within the batch; what is left of the
  contexts goes to the core's bucket, where the shards of all batches are merged.
* A core that is in a share of ``hot`` or more of some batch's documents (24 at least) is hot: its runs travel one
  by one, each under its own hash, so that a frequent phrase is spread over the buckets.

Memory: a batch, and one bucket of contexts; the number of buckets follows the bytes of the texts. The text is shuffled
once, by row key, and that exchange serves both the contexts and the final cut.

Edge cases: null texts count as empty; texts under ``span`` bytes keep all; rows that repeat an id
are no source for each other; a row with a null doc_id keeps all and is no source; other columns are
ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from weft.llm.common import U64, blocks, groups, mix, tidy, width

GRAM = 16
_TABLE = np.random.default_rng(5).integers(1, 2**63, 256, dtype=np.uint64)
_B = 0x9E3779B97F4A7C15
#: A core's place told to a document (rows that repeat an id may be told one too many, which does no harm).
_PLACE = np.dtype([("doc", "<i8"), ("code", "<i8")])
_SEEN = np.dtype([("h", "<i8"), ("doc", "<i8"), ("code", "<i8")])
_HASH = np.dtype([("h", "<u8")])
#: A context: row key (id and text hash), the core's position, and the least and the most bytes of its runs before the core.
_CONTEXT = np.dtype([("doc", "<i8"), ("th", "<i8"), ("core", "<i8"), ("lo", "<i4"), ("hi", "<i4")])
#: Stands for a null id within the plan.
_NONE = -(2**63)
_SPAN = np.dtype([("doc", "<i8"), ("th", "<i8"), ("start", "<i8"), ("end", "<i8")])
#: Bytes of text for each bucket, about, and those that are scanned or searched at a time.
BUCKET_BYTES = 16 << 20
CHUNK_BYTES = 4 << 20
#: Rows cut at a time.
CUT_ROWS = 512


class Sizes:
    """Bytes of a run, a core, and what a run has besides its core."""

    def __init__(self, span: int):
        self.span, self.half = span, (span - GRAM) // 2
        self.core = GRAM + self.half
        self.more = span - self.core


def gram_hashes(data: np.ndarray) -> np.ndarray:
    """Hashes of all 16-grams."""
    h, p = _TABLE[data], _B
    for s in (1, 2, 4, 8):
        h = h[:-s] * U64(p) + h[s:]
        p = p * p % (1 << 64)
    return mix(h)


def anchors(data: np.ndarray, offs: np.ndarray, span: int) -> tuple[np.ndarray, ...]:
    """(text, hash, position, first run, last run) of every anchor; positions count from the block's start."""
    n = len(data)
    w = span - GRAM + 1
    if n < span:
        return tuple(np.zeros(0, t) for t in (np.int64, U64, np.int64, np.int64, np.int64))
    h = gram_hashes(data)
    key = (h & U64(0xFFFFFFFF00000000)) | np.arange(len(h), dtype=U64)
    k = 1
    while k * 2 <= w:
        key = np.minimum(key[:-k], key[k:])
        k *= 2
    if w > k:
        key = np.minimum(key[: len(key) - (w - k)], key[w - k :])
    text = np.repeat(np.arange(len(offs) - 1), np.diff(offs))[: len(key)]
    ok = np.flatnonzero(np.arange(len(key)) + span <= offs[1:][text])
    owner = (key[ok] & U64(0xFFFFFFFF)).astype(np.int64)
    if not len(owner):
        return tuple(np.zeros(0, t) for t in (np.int64, U64, np.int64, np.int64, np.int64))
    cut = np.flatnonzero(np.concatenate([[True], owner[1:] != owner[:-1]]))
    last = np.concatenate([cut[1:], [len(ok)]]) - 1
    return text[ok[cut]], h[owner[cut]], owner[cut], ok[cut], ok[last]


def _chunks(column, limit: int):
    """Lists of blocks of about limit bytes together."""
    some, size = [], 0
    for block in blocks(column):
        some.append(block)
        size += len(block[2])
        if size >= limit:
            yield some
            some, size = [], 0
    if some:
        yield some


def _tiles(h: np.ndarray, at: np.ndarray, size: int, salt: int) -> np.ndarray:
    """Hashes of the size bytes from each place, from the hashes of their 16-grams."""
    out = np.full(len(at), salt, U64)
    for k in sorted({*range(0, size - GRAM, GRAM), size - GRAM}):
        out = out * U64(_B) + h[at + k]
    return mix(out)


def cores(data: np.ndarray, offs: np.ndarray, z: Sizes) -> tuple[np.ndarray, ...]:
    """(text, hash, position, side, first run, last run) of every core of a block, and the hashes of its 16-grams; side 0
    is the core left of an anchor. Positions count from the block's start."""
    t, _, pos, first, last = anchors(data, offs, z.span)
    h = gram_hashes(data) if len(t) else np.zeros(0, U64)
    left, right = np.flatnonzero(pos - first >= z.half), np.flatnonzero(pos - last < z.half)
    side = np.repeat(np.array([0, 1]), [len(left), len(right)])
    k = np.concatenate([left, right])
    at = pos[k] - np.where(side == 0, z.half, 0)
    lo = np.where(side == 0, first[k], np.maximum(first[k], pos[k] - z.half + 1))
    hi = np.where(side == 0, np.minimum(last[k], pos[k] - z.half), last[k])
    return t[k], _tiles(h, at, z.core, 1), at, side, lo, hi, h


def _parts(bucket: np.ndarray):
    """(bucket, indices) of every bucket that occurs."""
    order = np.argsort(bucket, kind="stable")
    cuts = np.concatenate([[0], np.flatnonzero(np.diff(bucket[order])) + 1, [len(order)]])
    for i, j in zip(cuts[:-1], cuts[1:], strict=True):
        if j > i:
            yield int(bucket[order[i]]), order[i:j]


def _packed(rows: np.ndarray, bucket: np.ndarray):
    """(bucket, packed rows) of every bucket."""
    for b, part in _parts(bucket):
        yield b, _pack(rows[part])


def _pack(rows: np.ndarray, tail: bytes = b"") -> bytes:
    """Rows column by column in as few bytes as their ranges (or the steps of a rising column) need, and bytes after them, compressed."""
    head, cols = [len(rows), len(tail)], []
    for name in rows.dtype.names:
        col = rows[name]
        if col.dtype.kind == "u" and col.dtype.itemsize == 8:
            low, kind = 0, 8
        else:
            low = int(col.min()) if len(col) else 0
            col = col.astype(np.int64) - low
            steps = np.diff(col, prepend=0)
            rising = len(col) > 0 and int(steps.min()) >= 0
            col = steps if rising else col
            kind = next(k for k in (1, 2, 4, 8) if not len(col) or int(col.max()) < 1 << (8 * k - (k == 8)))
            low, kind = low, -kind if rising else kind
        head += [low, kind]
        cols.append(col.astype(f"<u{abs(kind)}").tobytes())
    raw = np.array(head, "<i8").tobytes() + b"".join(cols) + tail
    return len(raw).to_bytes(8, "little") + _ZSTD.compress(raw, asbytes=True)


def _unpack(packed: bytes, kind: np.dtype) -> tuple[np.ndarray, bytes]:
    raw = _ZSTD.decompress(packed[8:], decompressed_size=int.from_bytes(packed[:8], "little"), asbytes=True)
    head = np.frombuffer(raw, "<i8", 2 + 2 * len(kind.names)).tolist()
    rows, at = np.empty(head[0], kind), 8 * len(head)
    for k, name in enumerate(kind.names):
        low, size = head[2 + 2 * k : 4 + 2 * k]
        col = np.frombuffer(raw, f"<u{abs(size)}", head[0], at)
        rows[name] = col if kind[name].kind == "u" and size == 8 else (np.cumsum(col.astype(np.int64)) if size < 0 else col.astype(np.int64)) + low
        at += head[0] * abs(size)
    return rows, raw[at : at + head[1]]


_ZSTD = pa.Codec("zstd", compression_level=1)
_OUT = pa.schema([("bucket", pa.int32()), ("kind", pa.int8()), ("rows", pa.binary())])
_OUT_DDL = "bucket int, kind byte, rows binary"


def _batch(items: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*items, strict=True), _OUT.types, strict=True)], schema=_OUT)


def _scan(span: int, buckets: int, hot: float):
    """Batches of (doc_id, th, text) to packed cores: kind 0 in one document of the batch, 1 in more, 2 hashes of hot ones,
    3 places of hot ones, which pass through."""
    z = Sizes(span)

    def run(batches):
        for ids, documents, chunk in ((batch.column(0).to_numpy(zero_copy_only=False), c[-1][1] - c[0][0], c) for batch in batches for c in _chunks(batch.column(2), CHUNK_BYTES)):
            hs, ds, ps = [], [], []
            for i, _, data, offs in chunk:
                t, h, at, side, _, _, _ = cores(data, offs, z)
                hs.append(h)
                ds.append(ids[t + i])
                ps.append((at - offs[t]) * 2 + side)
            h, doc, code = np.concatenate(hs), np.concatenate(ds), np.concatenate(ps)
            if not len(h):
                continue
            # the bucket and 32 bits: buckets are bounded, and a false match only costs a look
            h = ((h >> U64(32)) % U64(buckets)) << U64(32) | (h & U64(0xFFFFFFFF))
            order = np.argsort(h, kind="stable")
            h, doc, code = h[order], doc[order], code[order]
            bucket, h = (h >> U64(32)).astype(np.int64), h & U64(0xFFFFFFFF)
            new = np.concatenate([[True], (h[1:] != h[:-1]) | (bucket[1:] != bucket[:-1])])
            start = np.flatnonzero(new)
            size = np.diff(np.concatenate([start, [len(h)]]))
            many = np.minimum.reduceat(doc, start) < np.maximum.reduceat(doc, start)
            heat = np.add.reduceat((~new & np.concatenate([[False], doc[1:] != doc[:-1]])).astype(np.int64), start) + 1 >= max(24, hot * documents)
            kind = np.repeat(many + 1 * (many & heat), size)
            out = []
            for k in (0, 1):
                at = np.flatnonzero(kind == k)
                at = at[np.lexsort((code[at], doc[at]))]
                seen = np.zeros(len(at), _SEEN)
                seen["h"], seen["doc"], seen["code"] = h[at], doc[at], code[at]
                out += [(b, k, r) for b, r in _packed(seen, bucket[at])]
            warm = start[many & heat]
            heated = np.zeros(len(warm), _HASH)
            heated["h"] = h[warm]
            out += [(b, 2, r) for b, r in _packed(heated, bucket[warm])]
            at = np.flatnonzero(kind == 2)
            place = np.zeros(len(at), _PLACE)
            place["doc"], place["code"] = doc[at], code[at] * 2 + 1
            out += [(b, 3, r) for b, r in _packed(place, place["doc"] % buckets)]
            yield _batch(out)
            del hs, ds, ps, h, doc, code, order, bucket, kind, seen, out  # before the next chunk is read

    return tidy(run)


def _answer(parts: int):
    """Buckets of cores to places of shared cores (twice their code, odd if hot), packed by part of the ids."""

    def run(batches):
        for group in groups(batches, "bucket"):
            kinds, raws = group.column("kind").to_pylist(), group.column("rows").to_pylist()
            places = [_unpack(r, _PLACE)[0] for k, r in zip(kinds, raws, strict=True) if k == 3]
            warm = np.unique(np.concatenate([np.zeros(0, U64), *[_unpack(r, _HASH)[0]["h"] for k, r in zip(kinds, raws, strict=True) if k == 2]]))
            cols = [(_unpack(r, _SEEN)[0], k) for k, r in zip(kinds, raws, strict=True) if k < 2]
            if cols:
                seen = np.concatenate([c for c, _ in cols])
                h, doc, code = seen["h"].astype(U64), seen["doc"], seen["code"]
                told = np.concatenate([np.full(len(c), k, np.int8) for c, k in cols])
                order = np.argsort(h, kind="stable")
                h, doc, code, told = h[order], doc[order], code[order], told[order]
                start = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]]))
                size = np.diff(np.concatenate([start, [len(h)]]))
                heat = np.isin(h[start], warm)
                shared = heat | (np.maximum.reduceat(told, start) > 0) | (np.minimum.reduceat(doc, start) < np.maximum.reduceat(doc, start))
                at = np.flatnonzero(np.repeat(shared, size))
                found = np.zeros(len(at), _PLACE)
                found["doc"], found["code"] = doc[at], code[at] * 2 + np.repeat(heat, size)[at]
                places.append(found)
            rows = np.concatenate(places) if places else np.zeros(0, _PLACE)
            if len(rows):
                yield _batch([(b, 0, r) for b, r in _packed(rows, rows["doc"] % parts)])

    return tidy(run)


def _by_row(kind: np.dtype, keys: tuple[str, ...], values: tuple[str, ...], names: list[str]):
    """Packed rows of a part to one row for each key, with its values as one binary."""

    def run(batches):
        for group in groups(batches, "bucket"):
            rows = np.concatenate([_unpack(r, kind)[0] for r in group.column("rows").to_pylist()])
            rows = rows[np.lexsort([rows[k] for k in reversed(keys)])]
            new = np.zeros(len(rows), bool)
            new[0] = True
            for k in keys:
                new[1:] |= rows[k][1:] != rows[k][:-1]
            cut = np.flatnonzero(new)
            ends = np.concatenate([cut[1:], [len(rows)]])
            flat = np.stack([rows[v] for v in values], axis=1).astype("<i8")
            for i in range(0, len(cut), 10_000):
                yield pa.RecordBatch.from_arrays([*[pa.array(rows[k][cut[i : i + 10_000]]) for k in keys], pa.array([flat[a:b].tobytes() for a, b in zip(cut[i : i + 10_000], ends[i : i + 10_000], strict=True)], pa.binary())], names=names)

    return tidy(run)


def _joined_spans(rows: np.ndarray) -> np.ndarray:
    """Spans of each row key in order, overlapping and touching ones joined."""
    if not len(rows):
        return rows
    rows = rows[np.lexsort((rows["start"], rows["th"], rows["doc"]))]
    new = np.concatenate([[True], (rows["doc"][1:] != rows["doc"][:-1]) | (rows["th"][1:] != rows["th"][:-1])])
    group = np.cumsum(new)
    reach = np.maximum.accumulate(rows["end"].astype(np.int64) + group * (1 << 32))
    begin = np.concatenate([[True], new[1:] | (rows["start"][1:].astype(np.int64) + group[1:] * (1 << 32) > reach[:-1])])
    at = np.flatnonzero(begin)
    out = rows[at].copy()
    out["end"] = np.maximum.reduceat(rows["end"], at)
    return out


# The merge of Burrows-Wheeler transforms.

STEP = 8


def symbols(text: np.ndarray, start: np.ndarray, size: np.ndarray, most: int, step: int = 1) -> np.ndarray:
    """The ``size`` bytes of text from each start (backwards with step -1), zeros behind them, as numbers of eight bytes in a row each."""
    wide = -(-most // STEP) * STEP
    at = start[:, None] + step * np.arange(wide)
    out = text[np.clip(at, 0, max(len(text) - 1, 0))] if len(text) else np.zeros(at.shape, np.uint8)
    out[np.arange(wide) >= size[:, None]] = 0
    return out.view(">u8").astype(U64)


class Shard:
    """Transform of a shard's texts in steps of eight bytes: ``last`` are the sorted tails, ``before[k]`` the symbols that stand
    before the suffixes of level k in their order, ``order`` the order of the texts."""

    def __init__(self, sym: np.ndarray):
        self.order = np.argsort(sym[:, -1], kind="stable")
        self.last = sym[self.order, -1]
        self.before = []
        for k in range(sym.shape[1] - 2, -1, -1):
            self.before.append(sym[self.order, k])
            self.order = self.order[np.argsort(self.before[-1], kind="stable")]


def _common(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Equal leading bytes of two symbols."""
    x = a ^ b
    out = np.zeros(len(x), np.uint8)
    for k in range(STEP):
        out += x < U64(1 << (8 * k)) if k else x == 0
    return out


def _least_between(values: np.ndarray, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Least of values[i + 1 .. j] for each pair i < j."""
    out = np.empty(len(i), values.dtype)
    level = np.frexp((j - i).astype(float))[1] - 1  # the power of two within the distance
    row = values
    for k in range(int(level.max(initial=0)) + 1):
        at = np.flatnonzero(level == k)
        out[at] = np.minimum(row[i[at] + 1], row[j[at] - (1 << k) + 1])
        if len(row) > 1 << k:
            row = np.minimum(row[: -(1 << k)], row[1 << k :])
    return out


def merge(shards: list[Shard]) -> tuple[np.ndarray, np.ndarray]:
    """(shard of each place of the merged order, bytes that each place's text has in common with the one before).

    The interleave starts from the texts' tails. Each refinement reads the shards' next symbols in the present
    interleave and deals the places stably by symbol, so places keep their order within a symbol: neighbours with
    one symbol have eight bytes more in common than the least of the lengths between their places before."""
    z = np.repeat(np.arange(len(shards)), [len(s.last) for s in shards])
    sym = np.concatenate([s.last for s in shards])
    order = np.argsort(sym, kind="stable")
    z, sym = z[order], sym[order]
    length = np.zeros(len(z), np.uint8)
    length[1:] = _common(sym[1:], sym[:-1])
    for k in range(len(shards[0].before)):
        own = np.argsort(z, kind="stable")  # places of each shard, in its own order
        sym = np.empty(len(z), U64)
        sym[own] = np.concatenate([s.before[k] for s in shards])
        order = np.argsort(sym, kind="stable")
        z, sym = z[order], sym[order]
        common = _common(sym[1:], sym[:-1])
        same = np.flatnonzero(common == STEP)
        common[same] += _least_between(length, order[same], order[same + 1])
        length[1:], length[:1] = common, 0
    return z, length


def merged(parts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """(order, common prefix lengths) of the texts of all parts laid end to end, given as symbols."""
    shards = [Shard(p) for p in parts if len(p)]
    if not shards:
        return np.zeros(0, np.int64), np.zeros(0, np.uint8)
    z, length = merge(shards)
    base = np.concatenate([[0], np.cumsum([len(s.order) for s in shards])])
    order = np.empty(len(z), np.int64)
    order[np.argsort(z, kind="stable")] = np.concatenate([b + s.order for b, s in zip(base[:-1], shards, strict=True)])
    return order, length


def repeats(doc: np.ndarray, lo: np.ndarray, hi: np.ndarray, after: list[np.ndarray], before: list[np.ndarray], z: Sizes) -> np.ndarray:
    """Whether the run with x bytes before the core of each context is also in a smaller document's context, by context and x,
    from the shards' symbols of the texts from the cores on and of the bytes before them, backwards."""
    out = np.zeros((len(doc), z.more + 1), bool)
    if not len(doc):
        return out
    order, length = merged(after)
    # only intervals of equal cores that hold two documents matter
    first = np.flatnonzero(length < z.core)
    ordered = doc[order]
    alive = np.repeat(np.minimum.reduceat(ordered, first) < np.maximum.reduceat(ordered, first), np.diff(np.concatenate([first, [len(order)]])))
    if not alive.any():
        return out
    back, back_length = merged(before)
    here, live = np.empty(len(doc), np.int64), np.empty(len(doc), bool)
    there = np.empty(len(doc), np.int64)
    live[order] = alive
    live = np.flatnonzero(live)
    for x in range(z.more + 1):
        own = live[(lo[live] <= x) & (hi[live] >= x)]
        if not len(own):
            continue
        here[order] = np.cumsum(length < z.span - x)
        there[back] = np.cumsum(back_length < x)
        key = here[own] * (len(doc) + 1) + there[own]
        at = np.argsort(key, kind="stable")
        begin = np.flatnonzero(np.concatenate([[True], np.diff(key[at]) > 0]))
        least = np.repeat(np.minimum.reduceat(doc[own[at]], begin), np.diff(np.concatenate([begin, [len(at)]])))
        out[own[at], x] = doc[own[at]] > least
    return out


def _spans_of(rows: np.ndarray, gone: np.ndarray, z: Sizes) -> np.ndarray:
    """Joined spans of the repeated runs of contexts; runs that follow each other give one."""
    edge = np.zeros((len(rows), gone.shape[1] + 2), np.int8)
    edge[:, 1:-1] = gone
    step = np.diff(edge, axis=1)
    k, low = np.nonzero(step == 1)
    high = np.nonzero(step == -1)[1] - 1
    out = np.zeros(len(k), _SPAN)
    out["doc"], out["th"] = rows["doc"][k], rows["th"][k]
    out["start"], out["end"] = rows["core"][k] - high, rows["core"][k] - low + z.span
    return _joined_spans(out)


def _contexts(span: int, buckets: int):
    """Batches of (doc_id, th, text, places) to packed contexts (kind 0) and spans known here (kind 1)."""
    z = Sizes(span)

    def shard(ids, th, places, i, j, data, offs):
        t, h, at, side, lo, hi, grams = cores(data, offs, z)
        told = [np.frombuffer(places[k], "<i8") for k in range(i, j)]
        known = np.concatenate([x + 4 * offs[k] for k, x in enumerate(told)])
        if not len(t) or not len(known):
            return None
        known.sort()
        key = (at * 2 + side) * 2
        k = np.minimum(np.searchsorted(known, key), len(known) - 1)
        hit = np.flatnonzero(known[k] >> 1 == key >> 1)
        heat = known[k[hit]] & 1 > 0
        cold, warm = hit[~heat], hit[heat]
        # a hot core's runs travel one by one, under their own hashes
        many = hi[warm] - lo[warm] + 1
        src = np.repeat(warm, many)
        own = np.repeat(lo[warm] - np.cumsum(many) + many, many) + np.arange(many.sum())
        k = np.concatenate([cold, src])
        g = np.concatenate([h[cold], _tiles(grams, own, span, 2)])
        low, high = np.concatenate([lo[cold], own]), np.concatenate([hi[cold], own])
        rows = np.zeros(len(k), _CONTEXT)
        rows["doc"], rows["th"], rows["core"] = ids[t[k] + i], th[t[k] + i], at[k] - offs[t[k]]
        rows["lo"], rows["hi"] = at[k] - high, at[k] - low
        after = symbols(data, at[k], span - rows["lo"], span)
        before = symbols(data, at[k] - 1, rows["hi"], z.more, -1)
        return rows, g, after, before

    def sent(found):
        rows, g = np.concatenate([x[0] for x in found]), np.concatenate([x[1] for x in found])
        after, before = [x[2] for x in found], [x[3] for x in found]
        gone = repeats(rows["doc"], rows["lo"], rows["hi"], after, before, z)
        spans = _spans_of(rows, gone, z)
        out = [(b, 1, r) for b, r in _packed(spans, spans["doc"] % buckets)]
        # contexts with a run that this batch does not know to be repeated, cut to such runs
        x = np.arange(z.more + 1)
        open_ = ~gone & (x >= rows["lo"][:, None]) & (x <= rows["hi"][:, None])
        stay = np.flatnonzero(open_.any(axis=1))
        rows, g, open_ = rows[stay], g[stay], open_[stay]
        rows["lo"], rows["hi"] = open_.argmax(axis=1), z.more - open_[:, ::-1].argmax(axis=1)
        text = np.concatenate(after)[stay].astype(">u8").view(np.uint8).reshape(len(stay), -1)
        back = np.concatenate(before)[stay].astype(">u8").view(np.uint8).reshape(len(stay), -1)
        for b, part in _parts((g % U64(buckets)).astype(np.int64)):
            part = part[np.argsort(rows["doc"][part], kind="stable")]
            own = rows[part]
            tail = text[part, :span][np.arange(span) < span - own["lo"][:, None]].tobytes() + back[part, : z.more][np.arange(z.more) < own["hi"][:, None]].tobytes()
            out.append((b, 0, _pack(own, tail)))
        return out

    def run(batches):
        for batch in batches:
            ids, th = batch.column(0).to_numpy(zero_copy_only=False), batch.column(1).to_numpy(zero_copy_only=False)
            places = batch.column(3).to_pylist()
            for chunk in _chunks(batch.column(2), 2 * CHUNK_BYTES):
                found = [x for b in chunk if (x := shard(ids, th, places, *b))]
                if found:
                    yield _batch(sent(found))

    return tidy(run)


def _resolve(span: int, parts: int, shard_runs: int):
    """Buckets of contexts and known spans to spans, packed by part of the ids."""
    z = Sizes(span)

    def read(packed: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        rows, tail = _unpack(packed, _CONTEXT)
        raw = np.frombuffer(tail, np.uint8)
        ahead, behind = (span - rows["lo"]).astype(np.int64), rows["hi"].astype(np.int64)
        begin = np.cumsum(ahead) - ahead
        after = symbols(raw, begin, ahead, span)
        return rows, after, symbols(raw, ahead.sum() + np.cumsum(behind) - behind, behind, z.more)

    def run(batches):
        for group in groups(batches, "bucket"):
            kinds, raws = group.column("kind").to_numpy(), group.column("rows").to_pylist()
            spans = [_unpack(r, _SPAN)[0] for k, r in zip(kinds, raws, strict=True) if k == 1]
            packs = [read(r) for k, r in zip(kinds, raws, strict=True) if k == 0]
            if packs:
                rows = np.concatenate([p[0] for p in packs])
                # small batches' contexts make one shard
                number = np.cumsum([len(p[0]) for p in packs]) // shard_runs
                cuts = np.flatnonzero(np.diff(number)) + 1
                after, before = ([np.concatenate([p[k] for p in packs[a:b]]) for a, b in zip([0, *cuts], [*cuts, len(packs)], strict=True)] for k in (1, 2))
                del packs
                spans.append(_spans_of(rows, repeats(rows["doc"], rows["lo"], rows["hi"], after, before, z), z))
            found = _joined_spans(np.concatenate(spans))
            if len(found):
                yield _batch([(b, 0, r) for b, r in _packed(found, found["doc"] % parts)])

    return tidy(run)


def cut_spans(raw: bytes, spans: np.ndarray) -> tuple[bytes, np.ndarray]:
    """(bytes left, joined spans) of one text."""
    if not len(spans):
        return raw, spans.reshape(0, 2)
    spans = spans[np.argsort(spans[:, 0], kind="stable")]
    reach = np.maximum.accumulate(spans[:, 1])
    begin = np.concatenate([[True], spans[1:, 0] > reach[:-1]])
    at = np.flatnonzero(begin)
    joined = np.stack([spans[at, 0], np.maximum.reduceat(spans[:, 1], at)], axis=1)
    kept, last = [], 0
    for a, b in joined.tolist():
        kept.append(raw[last:a])
        last = b
    kept.append(raw[last:])
    return b"".join(kept), joined


def whole_characters(data: bytes, spans: np.ndarray) -> np.ndarray:
    """Spans without the characters that they cut."""
    raw = np.frombuffer(data + b"\0", np.uint8)
    starts = np.flatnonzero(raw & 0xC0 != 0x80)
    low, high = starts[np.searchsorted(starts, spans[:, 0])], starts[np.searchsorted(starts, spans[:, 1], side="right") - 1]
    return np.stack([low, high], axis=1)[low < high]


def _cut(texts: bool, span: int):
    def run(batches):
        for batch in (b.slice(i, CUT_ROWS) for b in batches for i in range(0, b.num_rows, CUT_ROWS)):
            raw = batch.column("text").to_pylist()
            spans = batch.column("spans").to_pylist()
            n, gone, count, sha, left = [], [], [], [], []
            for x, s, th, copy in zip(raw, spans, batch.column("th").to_pylist(), batch.column("copy").to_pylist(), strict=True):
                data = (x or "").encode()
                own = np.frombuffer(s or b"", "<i8").reshape(-1, 3)
                own = np.array([[0, len(data)]]) if copy else own[own[:, 0] == th, 1:]
                kept, joined = cut_spans(data, own)
                n.append(len(data))
                gone.append(len(data) - len(kept))
                count.append(len(joined))
                if texts:
                    left.append(None if x is None else cut_spans(data, whole_characters(data, joined))[0].decode())
                else:
                    sha.append(hashlib.sha256(kept).hexdigest())
            cols = [batch.column("doc_id"), pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(count, pa.int64()), pa.array(left if texts else sha, pa.string())]
            rest = [c for c in batch.schema.names if c not in ("doc_id", "th", "text", "spans", "copy")]
            yield pa.RecordBatch.from_arrays(cols + [batch.column(c) for c in rest], names=["doc_id", "n_bytes", "n_removed", "n_spans", "text" if texts else "kept_sha256", *rest])

    return tidy(run)


def _copies(rows: DataFrame, span: int) -> DataFrame:
    """doc_id, copies (text hashes) of the rows whose whole text a row with a smaller id has too."""
    own = rows.where((F.col("doc_id") != _NONE) & (F.octet_length("text") >= span)).select("doc_id", "th", F.md5("text").alias("digest"))
    least = own.groupBy("digest").agg(F.min("doc_id").alias("least"), F.max("doc_id").alias("most")).where("least < most").select("digest", "least")
    return own.join(least, "digest").where("doc_id > least").groupBy("doc_id").agg(F.collect_set("th").alias("copies"))


def remove_repeats(docs: DataFrame, span: int = 50, texts: bool = False, hot: float = 1 / 128, shard_runs: int = 1 << 14, keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans and kept_sha256 (or with ``texts`` the remaining text, in which a character that a
    span cuts stays), then the columns in ``keep``; one row per row of docs. ``span`` is 34 bytes at least."""
    if span < 2 * GRAM + 2:
        raise ValueError("a span must hold two anchors and more")
    spark = docs.sparkSession
    text = F.col("text").cast("string")
    total = docs.agg(F.sum(F.octet_length(text).cast("long"))).first()[0] or 0
    parts = max(width(spark), -(-total // (2 * BUCKET_BYTES)))
    buckets = 2 * parts
    # keys that can't be null: then no null filter is pushed below the exchange of the texts, and both of its uses share it
    key = F.coalesce(F.col("doc_id").cast("long"), F.lit(_NONE))
    rows = docs.select(key.alias("doc_id"), F.pmod(F.xxhash64(text), F.lit(1 << 32)).alias("th"), text.alias("text"), *[F.col(c) for c in keep])
    plain = rows.select("doc_id", "th", "text").where((F.col("doc_id") != _NONE) & F.col("text").isNotNull())
    dealt = rows.repartition(parts, "doc_id")
    copies = _copies(rows, span)

    def exchanged(df: DataFrame) -> DataFrame:
        return df.repartition(parts, "bucket").sortWithinPartitions("bucket")

    copy = F.coalesce(F.array_contains("copies", F.col("th")), F.lit(False))
    answers = exchanged(exchanged(plain.mapInArrow(_scan(span, buckets, hot), _OUT_DDL)).mapInArrow(_answer(parts), _OUT_DDL))
    places = answers.mapInArrow(_by_row(_PLACE, ("doc",), ("code",), ["doc_id", "places"]), "doc_id long, places binary").join(copies, "doc_id", "left")
    contexts = dealt.join(places, "doc_id").where(~copy).select("doc_id", "th", "text", "places").mapInArrow(_contexts(span, buckets), _OUT_DDL)
    resolved = exchanged(exchanged(contexts).mapInArrow(_resolve(span, parts, shard_runs), _OUT_DDL))
    spans = resolved.mapInArrow(_by_row(_SPAN, ("doc",), ("th", "start", "end"), ["doc_id", "spans"]), "doc_id long, spans binary").join(copies, "doc_id", "full")
    whole = dealt.join(spans, "doc_id", "left").withColumn("copy", copy).drop("copies")
    kinds = {f.name: f.dataType.simpleString() for f in docs.schema}
    schema = f"doc_id long, n_bytes long, n_removed long, n_spans long, {'text' if texts else 'kept_sha256'} string" + "".join(f", `{c}` {kinds[c]}" for c in keep)
    return whole.mapInArrow(_cut(texts, span), schema).withColumn("doc_id", F.nullif("doc_id", F.lit(_NONE)))
