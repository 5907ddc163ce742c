"""Threshold-scaled sketches as document fingerprints (operator 8).

A text's sketch keeps every hash of its five-word shingles that is below a fixed fraction of the
hash range (one in ``scale``). The threshold does not depend on the text, so sketches of parts merge
by union, and the share of one sketch found in another estimates containment even between texts of
very different lengths. A text whose shingles all lie above the threshold keeps its least hash, so
that short texts have fingerprints too; ``merge`` drops such a stand-in beside regular hashes.

Likeness is the containment estimate of the smaller sketch in the larger: 1 for equal texts, 0 where
nothing is shared; two empty sketches are alike (1), one empty and one not are unlike (0).

Neighbours: ranges of ids of about equal size are cut at quantiles of the id column, the
first row of each range is also dealt to the range before it, and each range is read in order. The
text is shuffled once; a task holds two rows at a time.

Edge cases: null texts count as empty; blank texts have an empty fingerprint; rows that repeat an id
follow each other by text; a null doc_id sorts as the last; with one row, the next document is the
row itself; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import base64
import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from weft.llm.common import U64, over_batches, shingles, width, words

_NONE = -(2**63)


def sketch(text: str, scale: int = 8) -> np.ndarray:
    """Sorted hashes below 2**64 / scale, or the least one."""
    data = np.frombuffer(text.encode(), np.uint8)
    h, counts, _, _ = words(data, np.array([0, len(data)]))
    s, _ = shingles(h, counts)
    s = np.unique(s)
    low = s[s < U64(2**64 // scale)]
    return low if len(low) else s[:1]


def merge(a: np.ndarray, b: np.ndarray, scale: int = 8) -> np.ndarray:
    """Sketch of two texts' shingles together."""
    both = np.union1d(a, b)
    low = both[both < U64(2**64 // scale)]
    return low if len(low) else both[:1]


def containment(a: np.ndarray, b: np.ndarray) -> float:
    """Estimated share of the smaller set of shingles that the larger holds."""
    if not len(a) or not len(b):
        return float(len(a) == len(b))
    return len(np.intersect1d(a, b, assume_unique=True)) / min(len(a), len(b))


def encode(s: np.ndarray) -> str:
    return base64.b64encode(s.astype(">u8").tobytes()).decode()


def decode(fingerprint: str) -> np.ndarray:
    return np.frombuffer(base64.b64decode(fingerprint), ">u8").astype(U64)


def fingerprints(docs: DataFrame, scale: int = 8) -> DataFrame:
    """doc_id, fingerprint of every row of docs."""

    def run(batch):
        yield {"doc_id": batch.column(0), "fingerprint": [encode(sketch(x or "", scale)) for x in batch.column(1).to_pylist()]}

    return over_batches(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")), run, "doc_id long, fingerprint string")


def _cuts(ids: DataFrame, parts: int) -> list[int]:
    """At most parts - 1 ids that divide the ids into ranges of about equal numbers of rows."""
    if parts < 2:
        return []
    at = [k / parts for k in range(1, parts)]
    found = ids.agg(F.percentile_approx("doc_id", at, max(10_000, 20 * parts)).alias("q")).first().q
    return sorted(set(found or []))


def edited_likeness(docs: DataFrame, scale: int = 8) -> DataFrame:
    """doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next."""
    spark = docs.sparkSession
    parts = width(spark)
    rows = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(_NONE)).alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    cuts = np.array(_cuts(rows.select("doc_id"), parts), np.int64)
    # range k holds the ids from cuts[k - 1] on, up to below cuts[k]; ids are read downwards, so its head is its greatest id
    def place(batches):
        for b in batches:
            ids = b.column(0).to_numpy(zero_copy_only=False)
            yield pa.RecordBatch.from_arrays([pa.array(np.searchsorted(cuts, ids, side="right").astype(np.int32)), *b.columns], names=["part", *b.schema.names])

    heads = rows.select("doc_id").mapInArrow(place, "part int, doc_id long").groupBy("part").agg(F.max("doc_id").alias("head"))
    # at most one row a range, as many as the ranges: the bound of what is collected and sent out
    head = {r.part: r.head for r in heads.collect()}
    held = sorted(head, reverse=True)
    if not held:
        return spark.createDataFrame([], "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")
    after = {head[p]: held[k - 1] if k else held[-1] for k, p in enumerate(held)}  # the head of each range is read again at the end of the range before it

    def deal(batches):
        for b in placed_rows(batches):
            part, ids = b.column(0).to_numpy(), b.column(1).to_numpy()
            again = np.flatnonzero(np.isin(ids, np.fromiter(after, np.int64)))
            target = pa.array(np.concatenate([part, [after[i] for i in ids[again].tolist()]]).astype(np.int32))
            guest = pa.array(np.concatenate([np.zeros(len(ids), bool), np.ones(len(again), bool)]))
            every = np.concatenate([np.arange(len(ids)), again])
            yield pa.RecordBatch.from_arrays([target, guest, b.column(1).take(pa.array(every)), b.column(2).take(pa.array(every))], names=["part", "guest", "doc_id", "text"])

    def placed_rows(batches):
        for b in place(batches):
            for i in range(0, b.num_rows, 2000):
                yield b.slice(i, 2000)

    def read(batches):
        def done(x, y):
            (i, a, fa), (_, b, fb) = x, y
            n = len(a)
            edited = a[: n - n // 3] + b[: n // 3]
            fe = sketch(edited, scale) if edited != a else fa
            return i if i != _NONE else None, n, hashlib.sha256(edited.encode()).hexdigest(), encode(fa), encode(fe), containment(fa, fe), containment(fa, fb)

        names = ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]
        kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]
        now, last, closed = None, None, True
        for b in batches:
            out = []
            for part, guest, i, text in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if guest and part == now and closed:
                    continue  # a head that is repeated in its table
                row = (i, text, sketch(text, scale))
                if part == now and not closed:
                    out.append(done(last, row))
                now, last, closed = part, row, guest
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), kinds, strict=True)], names=names)

    dealt = rows.mapInArrow(deal, "part int, guest boolean, doc_id long, text string").repartition(parts, "part")
    # ties of an id: by hash, then by text; of a guest head that repeats, the first in this order is the next document
    ordered = dealt.sortWithinPartitions("part", "guest", F.desc("doc_id"), F.xxhash64("text"), "text")
    return ordered.mapInArrow(read, "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")
