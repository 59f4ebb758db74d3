"""What several training-data operators share: the shared folder, label splits, and hashing of UTF-8 bytes in numpy."""

from __future__ import annotations

import contextlib
import ctypes
import sys
import tempfile
import types
import uuid

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

# Odd multipliers of the hash functions; fixed values, results depend on them.
_MULT = np.uint64(0x9E3779B97F4A7C15)
_MIX_1 = np.uint64(0xBF58476D1CE4E5B9)
_MIX_2 = np.uint64(0x94D049BB133111EB)
_BASE = 0x5851F42D4C957F2D

#: Bytes of text that one numpy pass takes at a time.
SLICE_BYTES = 1 << 17
#: Rows of an Arrow batch of whole texts.
BATCH_ROWS = 1_000


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: ``spark.checkpoint.dir``. A temporary one is set only where the session has none and runs in
    one process; on a cluster that is an error, as executors don't see each other's folders."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder:
        return folder.rstrip("/")
    current = spark.sparkContext._jsc.sc().getCheckpointDir()
    if current.isDefined():
        return current.get().rstrip("/")
    if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
        raise ValueError("spark.checkpoint.dir is not set; it has to be a folder that all executors share")
    folder = tempfile.mkdtemp(prefix="anonspark-")
    spark.sparkContext.setCheckpointDir(folder)
    return spark.sparkContext._jsc.sc().getCheckpointDir().get().rstrip("/")


def new_folder(spark: SparkSession, tag: str) -> str:
    return f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"


def written(df: DataFrame, tag: str) -> DataFrame:
    """Cut the lineage: write to the shared folder as Parquet and read it again. Lost executors cost only unfinished tasks."""
    spark = df.sparkSession
    path = new_folder(spark, tag)
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def id_mod(column: str, by: int) -> Column:
    """crc32 of the id as text, modulo ``by``; null for a null id."""
    return F.crc32(F.col(column).cast("string")) % by


def worker_cache(name: str) -> dict:
    """A dict that lives as long as the Python worker, so that models are loaded once and not once per task."""
    home = sys.modules.setdefault("_anonspark_worker_cache", types.ModuleType("_anonspark_worker_cache"))
    return home.__dict__.setdefault(name, {})


def small_batches(spark: SparkSession) -> None:
    """Arrow batches are cut by rows and not by bytes, and a batch of whole texts stands in memory several times on its way to Python:
    from now on the session's batches have at most BATCH_ROWS rows, or fewer if it has set fewer."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(name)) <= BATCH_ROWS:
        spark.conf.set(name, str(BATCH_ROWS))


def release() -> None:
    """Give back what a Python worker holds but doesn't use, as workers outlive their tasks."""
    import pyarrow as pa

    if len(worker_cache("powers").get("up", ())) > SLICE_BYTES:
        worker_cache("powers").clear()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(AttributeError, OSError):  # other C libraries have no such call
        ctypes.CDLL(None).malloc_trim(0)


def mix(x: np.ndarray) -> np.ndarray:
    """Finalizer that spreads 64-bit values; wraps modulo 2**64."""
    x = (x ^ (x >> np.uint64(30))) * _MIX_1
    x = (x ^ (x >> np.uint64(27))) * _MIX_2
    return x ^ (x >> np.uint64(31))


def constants(n: int, seed: int) -> np.ndarray:
    """n fixed 64-bit values that look random."""
    with np.errstate(over="ignore"):
        return mix(np.arange(1, n + 1, dtype=np.uint64) * _MULT + np.uint64(seed))


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse modulo 2**64, at least n of each."""
    cache = worker_cache("powers")
    if len(cache.get("up", ())) < n:
        size = 1 << max(16, int(n - 1).bit_length())
        for name, base in (("up", _BASE), ("down", pow(_BASE, -1, 1 << 64))):
            out = np.full(size, np.uint64(base))
            out[0] = 1
            cache[name] = np.multiply.accumulate(out)
    return cache["up"], cache["down"]


class ByteHash:
    """Hashes of any substring of a byte buffer in O(1) after one prefix sum: exact functions of the substring's bytes."""

    def __init__(self, data: np.ndarray, table: np.ndarray):
        n = len(data)
        up, self._down = _powers(n + 1)
        self._sums = np.zeros(n + 1, dtype=np.uint64)
        np.cumsum(table[data] * up[:n], out=self._sums[1:])

    def of(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix((self._sums[end] - self._sums[start]) * self._down[start] + (end - start).astype(np.uint64) * _MULT)

    def grams(self, n: int) -> np.ndarray:
        """Of every substring of n bytes, unmixed but for one multiplication."""
        m = max(0, len(self._sums) - n)
        x = (self._sums[n:] - self._sums[:m]) * self._down[:m] + np.uint64(n)
        return x ^ (x >> np.uint64(29))


def lower_table() -> np.ndarray:
    """Byte to byte, A-Z to a-z."""
    t = np.arange(256, dtype=np.uint8)
    t[65:91] += 32
    return t


def space_table() -> np.ndarray:
    """True for the bytes 0x20 and 0x09 to 0x0D, which end a word."""
    t = np.zeros(256, dtype=bool)
    t[[0x20, 9, 10, 11, 12, 13]] = True
    return t


def slices(texts: list[bytes], limit: int = SLICE_BYTES):
    """(first, last) of runs of texts with about ``limit`` bytes; a longer text is a run of its own."""
    first, size = 0, 0
    for i, t in enumerate(texts):
        if i > first and size + len(t) > limit:
            yield first, i
            first, size = i, 0
        size += len(t)
    if first < len(texts):
        yield first, len(texts)


def spread(first: np.ndarray, count: np.ndarray) -> np.ndarray:
    """first, first + 1, ..., count of them, for each in turn."""
    upto = np.cumsum(count)
    return np.repeat(first - (upto - count), count) + np.arange(upto[-1] if len(upto) else 0)


def word_tables(letters_only: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """(byte map, which mapped bytes end a word). letters_only: ASCII bytes that are no letter or digit end a word too."""
    lower, space = lower_table(), space_table()
    if letters_only:
        letters = np.zeros(256, dtype=bool)
        letters[48:58] = letters[97:123] = letters[128:] = True
        space = ~letters
    return lower, space


def words_of(texts: list[bytes], letters_only: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """(64-bit hash of each lower-cased word of the texts in turn, number of words by text)."""
    lower, ends_word = word_tables(letters_only)
    data = lower[np.frombuffer(b" ".join(texts) + b" ", dtype=np.uint8)]
    space = ends_word[data]
    before = np.empty(len(space), dtype=bool)
    before[0] = True
    before[1:] = space[:-1]
    start = np.flatnonzero(~space & before)
    end = np.flatnonzero(space & ~before)
    text_end = np.cumsum([len(t) + 1 for t in texts])
    upto = np.searchsorted(start, text_end, side="left")
    return ByteHash(data, constants(256, 11)).of(start, end), np.diff(upto, prepend=0)


def text_bytes(column) -> list[bytes]:
    """Of an Arrow string column; null as empty."""
    import pyarrow as pa

    return [x or b"" for x in column.cast(pa.large_binary()).to_pylist()]
