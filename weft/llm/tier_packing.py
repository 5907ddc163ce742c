"""Hierarchical multi-length packing of tokenized documents (operator 10).

Every document's ids (with the end id) are first cut into whole windows of the largest context size;
the rest goes to the smallest tier that holds it. Within a buffer of documents, each tier from the
longest down is packed best-fit: rests of the tier open windows in decreasing length, the gap of a
window is filled from rests of the shorter tiers, longest first, and what is still open takes the
head of one more rest, whose tail goes to its own tier. What a tier can no longer fill is carried to
the next buffer, and at the end of a partition (less than a window of the largest size is left) to the next round, in which the
leftovers of ``FAN`` partitions are packed together, and so on. What the last round leaves is laid out in windows of
decreasing powers of two. So every sequence is full and needs no padding, and only the last few of a run are smaller
than the smallest tier.

Step groups are closed over the whole corpus: sequences are dealt, the long ones first, to steps of ``step_tokens`` ids.
Their sizes are powers of two, so no sequence crosses a border of steps: every step has ``step_tokens`` ids but the
very last, and two neighbouring tiers at most meet in one step (the short tails of all partitions share the last ones). A
sequence's step follows from the numbers of sequences by partition and size, a small table.

Packing is a map over partitions: nothing is shuffled but the leftovers, and memory is one buffer of ``buffer_tokens``
ids and one text. A lost task is run again on the same split, with the same result. The pieces are written once, so that they
can be counted before steps are given.

Edge cases: null and empty texts are the end id alone; equal rows are packed each for itself; a null
doc_id is carried; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import os
import re
import zlib
from array import array
from bisect import bisect_right, insort
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window
from pyspark.sql import functions as F

from weft.llm.common import held, shared_dir, stored, trim

TIERS = (512, 1024, 2048, 4096)


#: Characters of the simple case: blanks, ASCII without apostrophe and "<", and Latin-1 letters.
_ODD = re.compile("[^ \\n\\r\\t!-&(-;=-~\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u00ff]")
_RUNS = re.compile("[a-z\u00df-\u00f6\u00f8-\u00ff]+|[^a-z\u00df-\u00f6\u00f8-\u00ff \\n\\r\\t]+")


class _Known(dict):
    """Ids of runs as bytes; an unknown run is encoded when it is asked for. Emptied when it reaches its bound."""

    def __init__(self, tool, most: int):
        super().__init__()
        self.tool, self.most = tool, most

    def __missing__(self, run: str) -> bytes:
        if len(self) >= self.most:
            self.clear()
        self[run] = ids = array("I", self.tool.encode(run, add_special_tokens=False).ids).tobytes()
        return ids


class Encoder:
    """Ids of texts by a public tokenizer file, encoding every different run of characters once.

    Some tokenizers drop white space and never join across it, ignore case, and never join letters with other
    characters either. Then a text's ids are its runs' ids in order, and texts of the simple case are put together from
    the ids of their runs of letters and of other characters; in other texts, the words that hold an odd character are
    encoded whole. Whether a file is of that kind is tried out on fixed strings first; texts are encoded whole if not.
    The table is emptied when it reaches its bound of some 60 MB, so memory is bounded.
    """

    def __init__(self, path: str, most: int = 300_000):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tool = Tokenizer.from_file(path)
        self.known = _Known(self.tool, most)
        rng = np.random.default_rng(31)
        odds = list("aAbzZ \n\t.,!-&(;=09") + ["é", "É", "ü", "ing", "The ", "'s", "<", "x1", " ", "日", "\u0301"]
        tries = ["".join(odds[k] for k in rng.integers(0, len(odds), 24)) for _ in range(400)]
        self.by_runs = True
        self.by_runs = all(x == array("I", e.ids).tobytes() for x, e in zip(self(tries), self.tool.encode_batch_fast(tries, add_special_tokens=False), strict=True))
        self.known.clear()

    def _runs(self, text: str) -> list[str]:
        if not _ODD.search(text):
            return _RUNS.findall(text.lower())
        out = []
        for word in text.replace("\n", " ").replace("\r", " ").replace("\t", " ").split(" "):
            if _ODD.search(word):
                out.append(word)
            else:
                out += _RUNS.findall(word.lower())
        return out

    def __call__(self, texts: list[str]) -> Iterator[bytes]:
        """The ids of every text as 32-bit numbers of this machine's byte order."""
        if not self.by_runs:
            for e in self.tool.encode_batch_fast(texts, add_special_tokens=False):
                yield array("I", e.ids).tobytes()
            return
        for text in texts:
            yield b"".join(map(self.known.__getitem__, self._runs(text)))


def encoder(path: str) -> Encoder:
    """This process's encoder of a file; worker processes keep it from task to task."""
    if ("encoder", path) not in held:
        held["encoder", path] = Encoder(path)
    return held["encoder", path]


class Packer:
    """Takes documents' ids and gives pieces (document number, start, length, ids, total, sequence, offset, tier)."""

    def __init__(self, tiers: tuple[int, ...], buffer_tokens: int):
        self.tiers, self.most, self.full = tiers, tiers[-1], buffer_tokens
        self.sequence, self.held = 0, 0
        self.rests: list[list[tuple]] = [[] for _ in tiers]  # by tier, sorted: (length, number, start, ids, total)
        self.out: list[tuple] = []

    def _emit(self, parts: list[tuple], tier: int) -> None:
        at = 0
        for length, number, start, ids, total in parts:
            self.out.append((number, start, length, ids, total, self.sequence, at, tier))
            at += length
        self.sequence += 1

    def _put(self, rest: tuple) -> None:
        insort(self.rests[int(np.searchsorted(self.tiers, rest[0]))], rest, key=lambda r: (r[0], r[1], r[2]))
        self.held += rest[0]

    def _take(self, k: int, at: int) -> tuple:
        rest = self.rests[k].pop(at)
        self.held -= rest[0]
        return rest

    def _fill(self, parts: list[tuple], gap: int, k: int) -> bool:
        """Fill a gap from tier k and shorter ones; at last with the head of one rest. False if nothing was left to cut."""
        while gap:
            for j in range(k, -1, -1):
                row = self.rests[j]
                at = bisect_right(row, gap, key=lambda r: r[0])
                if at:
                    rest = self._take(j, at - 1)
                    parts.append(rest)
                    gap -= rest[0]
                    break
            else:
                for j in range(k + 1):
                    if self.rests[j]:  # all are longer than the gap: cut the shortest
                        length, number, start, ids, total = self._take(j, 0)
                        parts.append((gap, number, start, ids[:gap], total))
                        self._put((length - gap, number, start + gap, ids[gap:], total))
                        return True
                return False
        return True

    def _pack(self) -> None:
        for k in range(len(self.tiers) - 1, -1, -1):
            size = self.tiers[k]
            while self.rests[k] and self.held >= size:
                parts = [self._take(k, len(self.rests[k]) - 1)]
                self._fill(parts, size - parts[0][0], k) or self._fill(parts, size - sum(p[0] for p in parts), len(self.tiers) - 1)
                if sum(p[0] for p in parts) < size:
                    for p in parts:
                        self._put(p)
                    break
                self._emit(parts, size)

    def add(self, number, ids: np.ndarray) -> None:
        total, start = len(ids), 0
        while total - start >= self.most:
            self._emit([(self.most, number, start, ids[start : start + self.most], total)], self.most)
            start += self.most
        if start < total:
            self._put((total - start, number, start, ids[start:], total))
        if self.held >= self.full:
            self._pack()

    def left(self) -> list[tuple]:
        """What whole windows could not take: (length, number, start, ids, total)."""
        self._pack()
        out = sorted((r for row in self.rests for r in row), key=lambda r: (r[1], r[2]))
        self.rests, self.held = [[] for _ in self.tiers], 0
        return out

    def close(self) -> None:
        self._pack()
        left = sorted((r for row in self.rests for r in row), key=lambda r: (-r[0], r[1], r[2]))
        held = sum(r[0] for r in left)
        size = self.most
        while held:
            while size > held:
                size //= 2
            parts, gap = [], size
            while gap:
                length, number, start, ids, total = left.pop(0)
                parts.append((min(gap, length), number, start, ids[:gap], total))
                if length > gap:
                    left.insert(0, (length - gap, number, start + gap, ids[gap:], total))
                gap -= min(gap, length)
            self._emit(parts, size)
            held -= size
        self.rests, self.held = [[] for _ in self.tiers], 0


_KINDS = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, tier int, part int, place long, ids binary"
#: Partitions whose leftovers are packed together.
FAN = 64


def _stepped(pieces: DataFrame, step_tokens: int) -> DataFrame:
    """Pieces with step_group in place of part and place (the sequence's number among those of its size in the partition)."""
    counts = pieces.where("offset = 0").groupBy("tier", "part").agg(F.count("*").alias("c"))
    earlier = F.sum("c").over(Window.partitionBy("tier").orderBy("part").rowsBetween(Window.unboundedPreceding, -1))
    counts = counts.select("tier", "part", F.coalesce(earlier, F.lit(0)).alias("earlier"))
    sizes = pieces.where("offset = 0").groupBy("tier").agg((F.count("*") * F.col("tier")).alias("w"))
    # a row for each size: powers of two up to the largest
    longer = F.coalesce(F.sum("w").over(Window.orderBy(F.desc("tier")).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    base = counts.join(F.broadcast(sizes.select("tier", longer.alias("longer"))), "tier").select("tier", "part", (F.col("longer") + F.col("earlier") * F.col("tier")).alias("base"))
    step = F.floor((F.col("base") + F.col("place") * F.col("tier")) / step_tokens).cast("long")
    return pieces.join(base, ["tier", "part"]).withColumn("step_group", step)


def pack(docs: DataFrame, tokenizer: str, end: int = 2, tiers: tuple[int, ...] = TIERS, buffer_tokens: int = 1 << 20, step_tokens: int = 1 << 16, with_ids: bool = False) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset, tier, step_group (and token_ids).
    Tiers are powers of two, and ``step_tokens`` is a multiple of the largest."""
    if any(t & (t - 1) for t in tiers) or list(tiers) != sorted(set(tiers)) or step_tokens % tiers[-1]:
        raise ValueError("tiers must be rising powers of two, and a step must hold whole sequences of the largest")

    class Output:
        """Rows of a partition's pieces; ``part`` is unique over rounds."""

        def __init__(self, part: int):
            self.part, self.packer, self.keys, self.places = part, Packer(tiers, buffer_tokens), {}, {}

        def batch(self, rows: list[tuple], rest: bool = False) -> pa.RecordBatch:
            at = []
            for r in rows:
                if not rest and r[6] == 0:  # a new sequence
                    self.places[r[7]] = self.places.get(r[7], -1) + 1
                at.append(None if rest else self.places[r[7]])
            base = self.part << 32
            cols = [
                pa.array([self.keys[r[0]] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.int64()), pa.array([r[2] for r in rows], pa.int64()),
                pa.array([None if rest else zlib.crc32(r[3].astype("<u4", copy=False)) for r in rows], pa.int64()), pa.array([r[4] for r in rows], pa.int64()), pa.array([None if rest else base + r[5] for r in rows], pa.int64()),
                pa.array([r[6] for r in rows], pa.int64()), pa.array([r[7] for r in rows], pa.int32()), pa.array([self.part] * len(rows), pa.int32()), pa.array(at, pa.int64()), pa.array([r[3].tobytes() if rest else None for r in rows], pa.binary()),
            ]
            names = [x.split()[0] for x in _KINDS.split(", ")]
            if with_ids:
                cols.append(pa.array([None if rest else r[3].astype(np.int64) for r in rows], pa.list_(pa.int64())))
                names.append("token_ids")
            return pa.RecordBatch.from_arrays(cols, names=names)

        def flush(self) -> pa.RecordBatch:
            rows, self.packer.out = self.packer.out, []
            out = self.batch(rows)
            open_ = {r[1] for row in self.packer.rests for r in row}
            for k in [k for k in self.keys if k not in open_]:
                del self.keys[k]
            return out

        def end(self, last: bool):
            """The rest of the partition: leftovers as rows of their own, or in the last round small windows."""
            if last:
                self.packer.close()
            over = [] if last else self.packer.left()
            if self.packer.out:
                keys = dict(self.keys)
                yield self.flush()
                self.keys = keys
            if over:
                yield self.batch([(n, start, length, ids, total, None, None, None) for length, n, start, ids, total in over], True)

    def run(batches):
        from pyspark import TaskContext

        trim()
        task = TaskContext.get()
        out, encode = Output(task.partitionId() if task else 0), encoder(tokenizer)
        last = array("I", [end]).tobytes()
        number = 0
        for batch in batches:
            ids = batch.column(0).to_pylist()
            texts = batch.column(1)
            for i in range(0, batch.num_rows, 256):
                for k, tokens in enumerate(encode([x or "" for x in texts.slice(i, 256).to_pylist()])):
                    out.keys[number] = ids[i + k]
                    out.packer.add(number, np.frombuffer(tokens + last, np.uint32))
                    number += 1
                if len(out.packer.out) >= 2000:
                    yield out.flush()
        yield from out.end(False)

    def again(round_: int, last: bool):
        """Leftovers of a round, sorted by group, to pieces and leftovers of the next."""

        def repack(batches):
            out, number = None, 0
            names = ("doc_id", "start", "doc_tokens", "ids", "group")
            for batch in batches:
                for doc, start, total, ids, group in zip(*[batch.column(batch.schema.get_field_index(c)).to_pylist() for c in names], strict=True):
                    part = (round_ << 24) + group
                    if out is None or out.part != part:
                        if out is not None:
                            yield from out.end(last)
                        out, number = Output(part), 0
                    out.keys[number] = doc
                    own = np.frombuffer(ids, np.uint32)
                    out.packer._put((len(own), number, start, own, total))
                    number += 1
                    if out.packer.held >= out.packer.full:
                        out.packer._pack()
            if out is not None:
                yield from out.end(last)

        return repack

    schema = _KINDS + (", token_ids array<long>" if with_ids else "")
    spark, where = docs.sparkSession, shared_dir(docs.sparkSession)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    pieces = stored(rows.mapInArrow(run, schema), "pieces-0", where)
    whole, over = pieces.where("ids is null"), pieces.where("ids is not null")
    for round_ in range(1, 100):
        most = over.agg(F.max("part")).first()[0]
        if most is None:
            break
        groups_ = ((most & ((1 << 24) - 1)) // FAN) + 1
        group = F.floor(F.pmod("part", F.lit(1 << 24)) / FAN).cast("int")
        dealt = over.withColumn("group", group).repartition(groups_, "group").sortWithinPartitions("group", "part", "doc_id", "start", "length", "doc_tokens")
        pieces = stored(dealt.mapInArrow(again(round_, groups_ == 1), schema), f"pieces-{round_}", where)
        whole, over = whole.unionByName(pieces.where("ids is null")), pieces.where("ids is not null")
    names = [x.split()[0] for x in _KINDS.split(", ")][:-3] + ["step_group"] + ["token_ids"] * with_ids
    return _stepped(whole, step_tokens).select(*names)
