"""Helpers shared by the document operators: reading, Arrow batches, hashing."""

from __future__ import annotations

import contextlib
import ctypes
import gc
import hashlib
import time
from collections.abc import Callable, Hashable, Iterator
from typing import Any

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: ASCII capitals and their small letters, for lower-casing A-Z only.
CAPITALS = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
SMALL = "abcdefghijklmnopqrstuvwxyz"
LOWER = bytes.maketrans(CAPITALS.encode(), SMALL.encode())

#: Rows of an Arrow batch on the way to Python. Documents are a few KB, so this
#: bounds a batch to some MB whatever the session's default is.
BATCH_ROWS = 512


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents")


def small_batches(spark: SparkSession) -> None:
    """Bound the rows of an Arrow batch (a run-time setting, read when a plan is made)."""
    if int(spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")) != BATCH_ROWS:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", BATCH_ROWS)


def texts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, text) with a null text made empty."""
    return docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))


def column_bytes(batch: pa.RecordBatch, name: str = "text") -> list[bytes]:
    """The UTF-8 bytes of a string column."""
    return batch.column(name).cast(pa.binary()).to_pylist()


def to_batch(rows: list[tuple], schema: pa.Schema) -> pa.RecordBatch:
    cols = zip(*rows, strict=True) if rows else [[] for _ in schema]
    return pa.RecordBatch.from_arrays([pa.array(list(c), type=f.type) for c, f in zip(cols, schema, strict=True)], schema=schema)


_KEPT: dict[Hashable, Any] = {}


def kept(key: Hashable, make: Callable[[], Any]) -> Any:
    """What a worker keeps from task to task: one thing at a time, made when it is first asked for."""
    if key not in _KEPT:
        _KEPT.clear()
        _KEPT[key] = make()
    return _KEPT[key]


def let_go() -> None:
    """Drop what this worker keeps from task to task."""
    _KEPT.clear()


def give_back() -> None:
    """Return freed memory to the system; the allocators of Arrow and of C would keep it as long as the worker lives."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # a C library without malloc_trim
        ctypes.CDLL(None).malloc_trim(0)


Batches = Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]


def tidy(run: Batches, keeps: bool = False) -> Batches:
    """A task's work that leaves no memory behind: workers go from one operator's tasks to the next one's and live on between them.

    Before it, what the worker keeps for another operator is dropped, unless this one
    ``keeps`` something itself; after it, freed memory is given back.
    """

    def task(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if not keeps:
            let_go()
        try:
            yield from run(it)
        finally:
            give_back()

    return task


def extended(df: DataFrame, add: Callable[[pa.RecordBatch], list[pa.Array]], columns: str, drop: tuple[str, ...] = (), keeps: bool = False) -> DataFrame:
    """The rows of df with columns that ``add`` computes from each batch; columns of these names are replaced, those of ``drop`` not given back. ``keeps``: as of tidy."""
    new = T.StructType.fromDDL(columns) if hasattr(T.StructType, "fromDDL") else T._parse_datatype_string(columns)
    old = df.drop(*new.names)
    same = [f for f in old.schema.fields if f.name not in drop]

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            yield pa.RecordBatch.from_arrays([*(batch.column(f.name) for f in same), *add(batch)], names=[*(f.name for f in same), *new.names])

    return old.mapInArrow(tidy(run, keeps), T.StructType([*same, *new.fields]))


def sha256_hex(data: bytes) -> str:
    return hashlib.sha256(data).hexdigest()


#: An odd multiplier that is 3 mod 4, so that A - 1 keeps almost all bits.
ROLL = 0x9E3779B97F4A7C17


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, dtype=np.uint64)
    out[0] = 1
    return np.multiply.accumulate(out)


_POWERS: dict[int, np.ndarray] = {}


def powers(base: int, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) mod 2**64, kept up to 4M entries."""
    have = _POWERS.get(base)
    if have is None or len(have) < n:
        size = max(1 << 16, 1 << (n - 1).bit_length())
        have = _powers(base, size)
        if size <= 1 << 22:
            _POWERS[base] = have
    return have[:n]


def mix(h: np.ndarray) -> np.ndarray:
    """A finaliser that spreads every input bit over the 64 output bits."""
    h = h ^ (h >> np.uint64(30))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x94D049BB133111EB)
    h ^= h >> np.uint64(31)
    return h


_INVERSE = pow(ROLL, -1, 1 << 64)


def window_hashes(values: np.ndarray, width: int) -> np.ndarray:
    """Hash of each run of ``width`` consecutive values (uint64), mixed; empty if there are fewer."""
    n = len(values)
    if n < width:
        return np.empty(0, dtype=np.uint64)
    sums = np.empty(n + 1, dtype=np.uint64)
    sums[0] = 0
    np.cumsum(values * powers(_INVERSE, n), out=sums[1:])
    return mix((sums[width:] - sums[:-width]) * powers(ROLL, n)[: n - width + 1])


def window_minimum(keys: np.ndarray, width: int) -> np.ndarray:
    """Minimum of each run of ``width`` consecutive keys, by doubling."""
    out, have = keys, 1
    while have * 2 <= width:
        out = np.minimum(out[:-have], out[have:])
        have *= 2
    if have < width:
        out = np.minimum(out[: len(out) - (width - have)], out[width - have :])
    return out


_PLACE = np.uint64(0xFFFFFFFF)


def anchors(hashes: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Content-chosen anchors: for each run of ``width`` hashes, the place of its smallest (by the high half; leftmost of equals).

    Returns (places, first, last): each distinct anchor and the runs first..last that
    chose it. Equal runs choose anchors of equal content at equal offsets, so runs
    that recur anywhere have anchors that recur.
    """
    n = len(hashes)
    if n < width:
        e = np.empty(0, dtype=np.int64)
        return e, e, e
    key = (hashes & ~_PLACE) | np.arange(n, dtype=np.uint64)
    best = (window_minimum(key, width) & _PLACE).astype(np.int64)
    change = np.flatnonzero(np.concatenate(([True], best[1:] != best[:-1])))
    return best[change], change, np.concatenate((change[1:], [len(best)])) - 1


_SEPARATOR = np.zeros(256, dtype=bool)
_SEPARATOR[[0x20, *range(0x09, 0x0E)]] = True
_BYTE_VALUE = mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(0xD6E8FEB86659FD93))


def bulk_word_hashes(raw: list[bytes], lower: bool, chunk: int = 1 << 20) -> tuple[np.ndarray, np.ndarray]:
    """(64-bit hashes of the words of all texts, words of each text): cut and hashed in bulk, without word objects."""
    out, count = [], np.empty(len(raw), dtype=np.int64)
    lo = 0
    while lo < len(raw):
        hi, size = lo, 0
        while hi < len(raw) and (hi == lo or size + len(raw[hi]) < chunk):
            size += len(raw[hi]) + 1
            hi += 1
        joined = b"\n".join(raw[lo:hi]) + b"\n"
        b = np.frombuffer(joined.translate(LOWER) if lower else joined, np.uint8)
        sep = _SEPARATOR[b]
        gap = np.concatenate(([True], sep))
        starts, ends = np.flatnonzero(gap[:-1] & ~sep), np.flatnonzero(~gap[1:-1] & sep[1:]) + 1
        sums = np.zeros(len(b) + 1, dtype=np.uint64)
        np.cumsum(_BYTE_VALUE[b] * powers(_INVERSE, len(b)), out=sums[1:])
        out.append(mix((sums[ends] - sums[starts]) * powers(ROLL, len(b))[starts]))
        count[lo:hi] = np.diff(np.searchsorted(starts, np.cumsum([len(t) + 1 for t in raw[lo:hi]])), prepend=0)
        lo = hi
    return (np.concatenate(out) if out else np.empty(0, np.uint64)), count


def shared_folder(spark: SparkSession) -> str:
    """The folder that the session names in spark.checkpoint.dir or has set as its checkpoint folder.

    An own one only where none is named and driver and executors are one process; on
    a cluster without one this is an error.
    """
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if not named:
        if not sc.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        import tempfile

        named = tempfile.mkdtemp(prefix="checkpoints-")
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(named)
    return named


def cut_lineage(df: DataFrame) -> DataFrame:
    """A reliable checkpoint in the shared folder."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def free_shuffles(spark: SparkSession, patience: float = 2.0) -> None:
    """Let shuffle files go that no plan in use needs any more: Spark removes them once the driver has collected the plans that wrote them.

    Plans are let go of by a thread that looks every second, and the last one only when
    another job runs, so the collection waits for both.
    """
    gc.collect()
    time.sleep(patience)
    spark.range(1).count()
    spark.sparkContext._jvm.System.gc()
