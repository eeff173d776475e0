"""Helpers that several operators share: tables in the shared folder, joins that survive hot keys, packed exchanges."""

from __future__ import annotations

import atexit
import ctypes
import tempfile
import uuid

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


#: Rows of an Arrow batch at most: whole texts go to Python workers, and a batch stands in memory several times.
BATCH_ROWS = 1000


def small_batches(spark: SparkSession) -> None:
    """Lowers the session's Arrow batch size to BATCH_ROWS; a smaller one stays."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    set_to = int(spark.conf.get(key))
    if set_to <= 0 or set_to > BATCH_ROWS:
        spark.conf.set(key, BATCH_ROWS)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    small_batches(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fresh(df: DataFrame, *names: str) -> list[str]:
    """The names, each with as many underscores before it as keep it apart from df's columns."""
    taken, out = {c.lower() for c in df.columns}, []
    for name in names:
        while name.lower() in taken:
            name = f"_{name}"
        taken.add(name.lower())
        out.append(name)
    return out


def ascii_lower(c: Column) -> Column:
    """A-Z only; other letters stay as they are."""
    return F.translate(c, UPPER, LOWER)


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: the session's spark.checkpoint.dir, else the context's checkpoint
    folder; on a single machine without either, a temporary one. A cluster without either is an error."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    context = spark.sparkContext._jsc.sc()
    if not context.getCheckpointDir().isDefined():
        if not context.isLocal():
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        spark.sparkContext.setCheckpointDir(f"file://{tempfile.mkdtemp(prefix='facetgraph_')}")
    return context.getCheckpointDir().get().rstrip("/")


def _delete(spark: SparkSession, path: str) -> None:
    try:
        p = spark._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)
    except Exception:  # noqa: BLE001  the session may be gone when the interpreter ends
        pass


#: Folders that materialise wrote and nobody has dropped.
_SCRATCH: list[tuple[SparkSession, str]] = []


def scratch() -> int:
    """A mark for drop_scratch: what is written after it."""
    return len(_SCRATCH)


def drop_scratch(since: int = 0, keep: DataFrame | None = None) -> None:
    """Deletes the folders written since the mark, but for the one that materialise gave `keep` from. Only for tables
    that nothing reads any more."""
    own = getattr(keep, "scratch_path", None)
    for entry in _SCRATCH[since:]:
        if entry[1] != own:
            _delete(*entry)
            _SCRATCH.remove(entry)


atexit.register(drop_scratch)


def materialise(df: DataFrame) -> DataFrame:
    """Writes df to the shared folder and reads it again: lineage ends there, and lost executors cost nothing already done.

    The files go with drop_scratch, at the latest when the driver's interpreter ends."""
    spark = df.sparkSession
    small_batches(spark)
    path = f"{shared_dir(spark)}/facetgraph-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _SCRATCH.append((spark, path))
    out = spark.read.schema(df.schema).parquet(path)
    out.scratch_path = path
    return out


def give_back() -> None:
    """Returns what this process has freed to the system. Python workers go on to other stages, beside a JVM that keeps its
    heap, so what one stage took counts in the next."""
    import pyarrow as pa

    pa.default_memory_pool().release_unused()
    if hasattr(libc := ctypes.CDLL(None), "malloc_trim"):
        libc.malloc_trim(0)


def shuffle_count(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


#: A key with more than 1/HEAVY_SHARE of all rows is heavy. So there are fewer than HEAVY_SHARE heavy keys, whatever the input.
HEAVY_SHARE = 2000


def heavy_split_join(rows: DataFrame, keyed: DataFrame, on: list[str], count: str, total: int, how: str = "inner") -> DataFrame:
    """rows joined with keyed (one row for each key, with the count of its rows) without a hot task.

    Keys with over total/HEAVY_SHARE rows number under HEAVY_SHARE by arithmetic, so that part is broadcast;
    the others have at most that many rows each, so the shuffled join is even."""
    bound = max(1, total // HEAVY_SHARE)
    heavy = F.broadcast(keyed.filter(F.col(count) > bound).withColumn("_heavy", F.lit(1)))
    light = keyed.filter(F.col(count) <= bound)
    extra = [c for c in keyed.columns if c not in on]
    hit = rows.join(heavy, on, "left")
    first = hit.filter("_heavy = 1").drop("_heavy")
    rest = hit.filter("_heavy is null").drop("_heavy", *extra)
    return first.select(*rows.columns, *extra).unionByName(rest.join(light, on, how).select(*rows.columns, *extra))


def planes(a: np.ndarray) -> bytes:
    """The bytes of an integer array plane by plane; sorted or small numbers then compress well."""
    return np.ascontiguousarray(a.view(np.uint8).reshape(len(a), a.dtype.itemsize).T).tobytes()


def unplanes(b: bytes, dtype) -> np.ndarray:
    size = np.dtype(dtype).itemsize
    return np.ascontiguousarray(np.frombuffer(b, np.uint8).reshape(size, -1).T).reshape(-1).view(dtype)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit words (the finaliser of splitmix64)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


_RNG = np.random.Generator(np.random.PCG64(20240601))
BYTE_CODE = _RNG.integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BASE, _POW = np.uint64(0x9E3779B97F4A7C15 | 1), [np.ones(1, np.uint64)]
_INV = np.uint64(pow(int(_BASE), -1, 2**64))


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POW) == 1 or len(_POW[0]) < n:
        m = 1 << max(16, int(n - 1).bit_length())
        up, down = np.full(m, _BASE), np.full(m, _INV)
        up[0] = down[0] = 1
        _POW[:] = [np.multiply.accumulate(up), np.multiply.accumulate(down)]
    return _POW[0], _POW[1]


def prefix_hash(data: np.ndarray) -> np.ndarray:
    """h with len(data) + 1 entries, for range_hash."""
    up, _ = _powers(len(data) + 1)
    h = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(BYTE_CODE[data] * up[: len(data)], out=h[1:])
    return h


def range_hash(h: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """64-bit fingerprints of data[lo:hi], equal for equal bytes wherever they stand."""
    _, down = _powers(len(h))
    return mix((h[hi] - h[lo]) * down[lo] + (hi - lo).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))


_LOWER_BYTES = np.arange(256, dtype=np.uint8)
_LOWER_BYTES[65:91] += 32
CHUNK_BYTES = 1 << 20


def byte_chunks(texts, limit: int = CHUNK_BYTES):
    """(first row, offsets, bytes) of runs of rows of a pyarrow string array with about `limit` bytes each; null is empty."""
    import pyarrow as pa

    texts = texts.cast(pa.large_string()).cast(pa.large_binary())
    n = len(texts)
    if not n:
        return
    off = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + n + 1]
    data = np.frombuffer(texts.buffers()[2] or b"", np.uint8)
    lo = 0
    while lo < n:
        hi = min(n, max(lo + 1, int(np.searchsorted(off, off[lo] + limit, side="right")) - 1))
        yield lo, off[lo : hi + 1] - off[lo], data[off[lo] : off[hi]]
        lo = hi


def word_hashes(texts, word_byte: np.ndarray):
    """For runs of rows: first row, places of each row's first word (one more at the end), 64-bit hashes of all words.

    A word is a run of bytes b with word_byte[b], A-Z lower-cased; rows don't run into each other."""
    for lo, off, data in byte_chunks(texts):
        ends_of_rows = off[1:] + np.arange(len(off) - 1)
        low = np.insert(_LOWER_BYTES[data], off[1:], 32)  # a blank after each row
        inside = word_byte[low].astype(np.int8)
        edge = np.flatnonzero(np.diff(inside, prepend=np.int8(0)))
        starts, ends = edge[0::2], edge[1::2]
        at = np.concatenate([[0], np.searchsorted(starts, ends_of_rows)])
        yield lo, at, range_hash(prefix_hash(low), starts, ends)
