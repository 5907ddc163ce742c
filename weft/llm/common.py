"""Shared parts of the training-data operators: table access, shared folders, vectorised text hashing.

The hashing works on blocks of whole documents laid end to end as UTF-8 bytes, so numpy sees
long arrays whatever the document lengths are, and memory is bounded by the block (or by the
longest single document).
"""

from __future__ import annotations

import ctypes
import gc
import os
import re
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession

BLOCK_BYTES = 1 << 18
#: What operators keep in a worker process from task to task, by name. Operators with large tasks call ``release``.
held: dict = {}


def release() -> None:
    """Let go of other operators' tables in this worker process, and give their memory back to the system, so that they
    don't add up over the stages of a job."""
    if held:
        held.clear()
        gc.collect()
    trim()


def trim() -> None:
    """Give memory that this process has freed back to the system; what earlier tasks left there would count on."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # another C library
        pass


def tidy(run: Callable) -> Callable:
    """A mapper of batches that begins with ``release`` and ends with ``trim``: idle workers wait for their next task, and what
    they have freed but not given back would count beside those at work."""

    def tidied(batches):
        release()
        try:
            yield from run(batches)
        finally:
            trim()

    return tidied


U64 = np.uint64
_M1, _M2 = U64(0xBF58476D1CE4E5B9), U64(0x94D049BB133111EB)
_P = 0x9E3779B97F4A7C15 | 1
_PINV = pow(_P, -1, 1 << 64)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """A new folder below the checkpoint folder that the cluster names; a temporary one only where none is named and all
    runs in one process, as in tests."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not re.fullmatch(r"local(\[[^\]]*\])?", spark.conf.get("spark.master", "")):
            raise RuntimeError("name a folder that all executors share in spark.checkpoint.dir")
        root = "file://" + os.path.join(tempfile.gettempdir(), "weft-checkpoints")
    made.append(f"{root.rstrip('/')}/weft-{uuid.uuid4().hex}")
    return made[-1]


#: Folders named in this driver, for ``forget_since``.
made: list[str] = []


def forget_since(spark: SparkSession, mark: int) -> None:
    """Delete the folders named since there were ``mark`` of them, once nothing reads them any more."""
    for where in made[mark:]:
        forget(spark, where, "")
    del made[mark:]


def stored(df: DataFrame, name: str, where: str) -> DataFrame:
    """Write df as Parquet below a shared folder and read it again: lineage is cut and any executor can read it."""
    path = f"{where}/{name}"
    df.write.mode("overwrite").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def swept(df: DataFrame) -> DataFrame:
    """df, once Spark was told to delete the shuffle files of queries that are over. Else they stay until the driver happens
    to collect its garbage."""
    gc.collect()
    df.sparkSession._jvm.System.gc()
    return df


def forget(spark: SparkSession, where: str, *names: str) -> None:
    """Delete tables that ``stored`` wrote below a folder and that nothing reads any more."""
    for name in names:
        path = spark._jvm.org.apache.hadoop.fs.Path(f"{where}/{name}".rstrip("/"))
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def width(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def mix(h: np.ndarray) -> np.ndarray:
    """Finalizer of 64-bit hashes (in place where possible)."""
    h = h ^ (h >> U64(30))
    h *= _M1
    h ^= h >> U64(27)
    h *= _M2
    h ^= h >> U64(31)
    return h


def strings(column) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of an Arrow string column; nulls count as empty texts."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = pc.fill_null(column, "")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    n = len(column)
    offs = np.frombuffer(offsets, dtype=np.int64 if wide else np.int32, count=n + 1 + column.offset)[column.offset :].astype(np.int64) if n else np.zeros(1, np.int64)
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw, offs


def blocks(column, limit: int = BLOCK_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets from 0) of runs of whole texts of about limit bytes."""
    raw, offs = strings(column)
    n, i = len(offs) - 1, 0
    while i < n:
        j = max(i + 1, int(np.searchsorted(offs, offs[i] + limit, side="right")) - 1)
        yield i, j, raw[offs[i] : offs[j]], offs[i : j + 1] - offs[i]
        i = j


_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(9, 14)]] = True
#: All ASCII but letters: breaks for words without punctuation and digits.
NOT_LETTERS = np.array([b < 128 and not chr(b).isalpha() for b in range(256)])
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_TABLE = np.random.default_rng(20240229).integers(1, 2**63, 256, dtype=np.uint64) * U64(2) + U64(1)
_powers: list[np.ndarray] = [np.ones(1, U64), np.ones(1, U64)]


def _pow(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_powers[0]) < n:
        size = max(n, BLOCK_BYTES + 4096)
        for k, base in ((0, _P), (1, _PINV)):
            p = np.full(size, base, U64)
            p[0] = 1
            _powers[k] = np.multiply.accumulate(p)
    return _powers[0], _powers[1]


def words(data: np.ndarray, offs: np.ndarray, lower: bool = True, breaks: np.ndarray = _SPACE) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(hashes, counts by text, starts, ends) of the maximal runs of bytes that are no breaks (0x20 and 0x09-0x0D)."""
    n = len(data)
    if not n:
        return np.zeros(0, U64), np.zeros(len(offs) - 1, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64)
    low = _LOWER[data] if lower else data
    solid = ~breaks[low]
    edge = np.zeros(n + 1, bool)
    edge[offs] = True
    before = np.empty(n, bool)
    before[0] = False
    before[1:] = solid[:-1]
    starts = np.flatnonzero(solid & (~before | edge[:n]))
    after = np.empty(n, bool)
    after[-1] = False
    after[:-1] = solid[1:]
    ends = np.flatnonzero(solid & (~after | edge[1:])) + 1
    power, inverse = _pow(n + 1)
    total = np.empty(n + 1, U64)
    total[0] = 0
    np.cumsum(_TABLE[low] * power[:n], out=total[1:])
    h = (total[ends] - total[starts]) * inverse[starts]
    h += (ends - starts).astype(U64) * U64(0x2545F4914F6CDD1D)
    return mix(h), np.diff(np.searchsorted(starts, offs)), starts, ends


def heads(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """(numbers, hashes) of the words with more than size bytes, hashed by their first size bytes in lower case."""
    at = np.flatnonzero(ends - starts > size)
    low, h = _LOWER[data], np.full(len(at), size, U64)
    for k in range(size):
        h = h * U64(_P) + _TABLE[low[starts[at] + k]]
    return at, mix(h)


_Q = [U64(pow(0xD6E8FEB86659FD93, k, 1 << 64)) for k in range(64)]


def shingles(h: np.ndarray, counts: np.ndarray, size: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """(hashes, counts by text) of runs of size words; a text with fewer words gives its whole sequence as one."""
    base = np.concatenate([[0], np.cumsum(counts)])
    many = np.maximum(counts - size + 1, 0)
    short = (counts > 0) & (counts < size)
    out_counts = many + short
    out = np.empty(int(out_counts.sum()), U64)
    if not len(out):
        return out, out_counts
    place = np.concatenate([[0], np.cumsum(out_counts)])
    if len(h) >= size:
        run = h[: len(h) - size + 1].copy()
        for k in range(1, size):
            run += h[k : len(h) - size + 1 + k] * _Q[k]
        full = np.flatnonzero(many)
        start = np.repeat(base[:-1][full] - np.concatenate([[0], np.cumsum(many[full])[:-1]]), many[full])
        src = start + np.arange(int(many.sum()))
        dst = np.repeat(place[:-1][full] - np.concatenate([[0], np.cumsum(many[full])[:-1]]), many[full]) + np.arange(int(many.sum()))
        out[dst] = mix(run[src])
    for d in np.flatnonzero(short):
        part = h[base[d] : base[d + 1]]
        v = U64(0)
        with np.errstate(over="ignore"):
            for k, x in enumerate(part):
                v = v + x * _Q[k]
            v = v + U64(0xA0761D6478BD642F) * U64(len(part))
        out[place[d]] = mix(np.array([v], U64))[0]
    return out, out_counts


def over_batches(df: DataFrame, fn: Callable[[pa.RecordBatch], Iterator[dict]], schema: str) -> DataFrame:
    """Apply fn to every Arrow batch; fn yields dicts of columns (arrays or lists) of the given schema."""
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    arrow = to_arrow_schema(StructType.fromDDL(schema))

    def run(batches):
        for batch in batches:
            if batch.num_rows:
                for out in fn(batch):
                    yield pa.RecordBatch.from_arrays([pa.array(out[f.name], type=f.type) for f in arrow], schema=arrow)

    return df.mapInArrow(tidy(run), schema)


def groups(batches: Iterator[pa.RecordBatch], key: str) -> Iterator[pa.Table]:
    """Tables of the consecutive rows with the same key, from a partition that is sorted by it."""
    held: list[pa.RecordBatch] = []
    last = None
    for batch in batches:
        if not batch.num_rows:
            continue
        col = batch.column(batch.schema.get_field_index(key))
        keys = np.array(col.to_pylist(), dtype=object) if not pa.types.is_integer(col.type) else col.to_numpy(zero_copy_only=False)
        cuts = np.concatenate([[0], np.flatnonzero(keys[1:] != keys[:-1]) + 1, [len(keys)]])
        for i, j in zip(cuts[:-1], cuts[1:], strict=True):
            if held and keys[i] != last:
                yield pa.Table.from_batches(held)
                held = []
            held.append(batch.slice(i, j - i))
            last = keys[i]
    if held:
        yield pa.Table.from_batches(held)
