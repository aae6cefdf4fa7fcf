"""Byte-level text kernels shared by the text operators.

A chunk of texts is one byte buffer, the texts joined by newlines; words are
found for the whole chunk with array operations. Every chunk is bounded in
bytes, so a worker's memory does not follow the size of an Arrow batch.
"""

from __future__ import annotations

import ctypes
import gc

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from py4j.protocol import Py4JError
from pyspark.sql import functions as F

CHUNK_BYTES = 1 << 21
ODD = 0x9E3779B97F4A7C15
ODD_INVERSE = pow(ODD, -1, 1 << 64)

_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
#: Digits, letters (lower-cased before) and every byte of a multi-byte character.
_ALNUM = np.zeros(256, bool)
_ALNUM[48:58] = _ALNUM[97:123] = _ALNUM[65:91] = True
_ALNUM[128:] = True
#: Everything but space, tab, newline, vertical tab, form feed, carriage return.
_NONSPACE = np.ones(256, bool)
_NONSPACE[[32, 9, 10, 11, 12, 13]] = False
_MIX = np.random.default_rng(20240229).integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def pieces(batches, column: str = "text", limit: int = CHUNK_BYTES):
    """Slices of the record batches whose texts hold about ``limit`` bytes; one longer text is a slice of its own."""
    for batch in batches:
        size = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False)
        end = np.cumsum(size, dtype=np.int64)
        start = 0
        while start < batch.num_rows:
            before = end[start - 1] if start else 0
            stop = max(start + 1, int(np.searchsorted(end, before + limit, "right")))
            yield batch.slice(start, stop - start)
            start = stop


def texts_of(batch, column: str = "text") -> list[str]:
    """The texts; null counts as empty."""
    return [x or "" for x in batch.column(column).to_pylist()]


class Words:
    """Words of a chunk: where they start and end in ``buf`` and to which text each belongs."""

    __slots__ = ("buf", "starts", "ends", "first", "offsets", "_hash")

    def __init__(self, texts: list[str], spaced: bool = False):
        raw = [t.encode("utf-8", "surrogatepass") for t in texts]
        buf = np.frombuffer(b"\n".join(raw) + b"\n", np.uint8)
        self.buf = _LOWER[buf]
        inside = (_NONSPACE if spaced else _ALNUM)[self.buf]
        edge = np.flatnonzero(np.diff(inside, prepend=False))
        self.starts, self.ends = edge[0::2], edge[1::2]
        sizes = np.fromiter((len(r) + 1 for r in raw), np.int64, len(raw))
        self.offsets = np.concatenate(([0], np.cumsum(sizes)))
        self.first = np.searchsorted(self.starts, self.offsets)
        self._hash = None

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.first)

    def hashes(self) -> np.ndarray:
        """A 64-bit hash of each word's bytes: a polynomial with random byte weights, from running sums."""
        if self._hash is None:
            n = len(self.buf)
            total = np.empty(n + 1, np.uint64)
            total[0] = 0
            np.cumsum(_MIX[self.buf] * powers(n), out=total[1:])
            self._hash = (total[self.ends] - total[self.starts]) * inverse_powers(n)[self.starts]
        return self._hash

    def word(self, k: int) -> bytes:
        return self.buf[self.starts[k] : self.ends[k]].tobytes()


_POWERS: dict[int, np.ndarray] = {}


def _table(base: int, n: int) -> np.ndarray:
    kept = _POWERS.get(base)
    if kept is None or len(kept) < n:
        size = max(CHUNK_BYTES + (1 << 16), n)
        kept = np.full(size, np.uint64(base), np.uint64)
        kept[0] = 1
        kept = np.cumprod(kept)
        if size <= 4 * CHUNK_BYTES:
            _POWERS[base] = kept
    return kept


def powers(n: int) -> np.ndarray:
    return _table(ODD, n)[:n]


def inverse_powers(n: int) -> np.ndarray:
    return _table(ODD_INVERSE, n)[:n]


def freed(run):
    """``run`` for mapInArrow; what it kept is given back to the machine when its partition ends, as workers stay for later stages."""

    def inner(batches):
        yield from run(batches)
        give_back()

    return inner


def give_back() -> None:
    _POWERS.clear()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def shared_folder(spark) -> str:
    """The folder that all executors share; set here only where the session has none and runs on one machine, as in tests."""
    context = spark.sparkContext
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder is None:
        if not context.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        folder = "/tmp/checkpoints"
    if context._jsc.sc().getCheckpointDir().isEmpty():
        context.setCheckpointDir(folder)
    return folder


def drop_folder(spark, path: str) -> None:
    """Removes a folder of the shared store, wherever that is."""
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


#: Rows of a few numbers that may be sent to every task.
SENT_ROWS = 500_000


#: Rows of a few numbers that one task works on faster than many.
FEW_ROWS = 50_000


def together(df, count: int, rows: int = FEW_ROWS):
    """Rows counted to be few in one partition, so that joins and sums of them need no shuffle; others as they are."""
    return df.coalesce(1) if count <= rows else df


def sent(df, rows: int = SENT_ROWS):
    """For a join: written rows, sent to every task if they were counted to be few, else shuffled."""
    return F.broadcast(df) if df.count() <= rows else df


def trim_jvm(spark) -> None:
    """What the driver's JVM has freed outside its heap (its compilers', for the most part) is given back to the machine; JVMs that can't keep it."""
    jvm = spark._jvm
    try:
        name = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand")
        # by reflection on the interface, as the server's own class is closed to callers
        invoke = next(m for m in jvm.java.lang.Class.forName("javax.management.MBeanServer").getMethods() if m.getName() == "invoke")
        given = spark.sparkContext._gateway.new_array(jvm.java.lang.Object, 4)
        given[0], given[1] = name, "systemTrimNativeHeap"
        invoke.invoke(jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer(), given)
    except Py4JError:
        pass


def tidy(spark) -> None:
    """The driver drops what nothing refers to any more, shuffle files with it, and gives freed memory back."""
    gc.collect()
    spark._jvm.System.gc()
    trim_jvm(spark)
    give_back()


def cut(df):
    """The rows written to the shared folder and read back, so that a lost executor costs no recomputation.

    Shuffle files and earlier checkpoints go when the driver's memory is
    collected, which by itself may take half an hour; it is asked to after each
    step, so that they don't pile up and the driver's heap stays small.
    """
    spark = df.sparkSession
    shared_folder(spark)
    kept = df.checkpoint(eager=True)
    # what was written no longer needs its shuffles
    del df
    tidy(spark)
    # fresh column identities: a checkpoint can't be renewed in a self-join if its constraints name columns it lacks
    return kept.select(*[kept[f"`{c}`"].alias(c) for c in kept.columns])


def sql_words(column: str) -> str:
    """DuckDB: the words of a text, A-Z lowered."""
    lowered = f"translate(coalesce({column}, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    return f"regexp_extract_all({lowered}, '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+')"


def columns(batch_schema, rows: dict) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(rows[f.name], f.type) for f in batch_schema], schema=batch_schema)
