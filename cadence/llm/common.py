"""Shared pieces: loading, the shared folder, vectorised hashing of texts."""

from __future__ import annotations

import contextlib
import ctypes
import functools
import re
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes that separate words: [^\x20\x09-\x0D]+ are the words.
SPACES = (0x20, *range(0x09, 0x0E))
SHINGLE = 5


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share: spark.checkpoint.dir, set here only where it is unset."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        live = spark.sparkContext._jsc.sc().getCheckpointDir()
        found = live.get() if live.isDefined() else None
    if not found:
        import tempfile

        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        found = tempfile.mkdtemp(prefix="cadence-shared-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def stored(df: DataFrame, tag: str, codec: str = "zstd") -> DataFrame:
    """Writes df to the shared folder and reads it back, which cuts the lineage."""
    path = f"{shared_dir(df.sparkSession)}/{tag}-{uuid.uuid4().hex}"
    df.write.option("compression", codec).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


#: Of text in one Arrow batch: whole batches are held on both sides, by Spark outside of its heap, and count against the executor.
BATCH_BYTES = 4 << 20


@contextlib.contextmanager
def small_batches(spark: SparkSession):
    """What is run inside sends batches of about BATCH_BYTES to Python, unless the session asks for less."""
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    old = spark.conf.get(key)
    try:
        asked = int(old)
    except ValueError:  # with a unit
        asked = BATCH_BYTES + 1
    if not 0 < asked <= BATCH_BYTES:
        spark.conf.set(key, str(BATCH_BYTES))
    try:
        yield
    finally:
        spark.conf.set(key, old)


#: Bits of a map of keys that goes to all executors: at most 4 MB, as words of 64 bits with their number.
MAP_BITS = 1 << 24


def told(df: DataFrame, key: str, wanted: DataFrame, flag: str) -> DataFrame:
    """df with a boolean column: False only if df's key is not among wanted's column of that name.

    The map of bits is of a fixed size, so it may be broadcast whatever wanted holds; where very much is wanted it says True too
    often, never False."""
    slot = F.pmod(F.xxhash64(F.col(key)), F.lit(MAP_BITS))
    words = wanted.select(slot.alias("__s")).groupBy(F.expr("__s div 64").alias("__word")).agg(F.expr("bit_or(shiftleft(1L, cast(__s % 64 AS int)))").alias("__bits"))
    asked = df.withColumn("__s", slot).withColumn("__at", F.expr("__s div 64")).join(F.broadcast(words), F.expr("__at = __word"), "left")
    return asked.withColumn(flag, F.expr("coalesce((shiftrightunsigned(__bits, cast(__s % 64 AS int)) & 1L) = 1, false)")).drop("__s", "__at", "__word", "__bits")


def plain_names(df: DataFrame) -> DataFrame:
    """df with its columns named c0, c1, ..., so that no name of its own clashes with an operator's."""
    return df.toDF(*[f"c{k}" for k in range(len(df.columns))])


def partitions(spark: SparkSession, rows: int, per: int) -> int:
    """As many partitions as the rows need, and at least those that the session asks for."""
    return max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-rows // per))


def words(text: str | None) -> list[str]:
    """A-Z lower-cased, then the runs without white space; the plain form that tests hold the fast one against."""
    low = re.sub("[A-Z]+", lambda m: m[0].lower(), text or "")
    return re.findall(r"[^\x20\x09-\x0D]+", low)


# ---- vectorised hashing over the one buffer of an Arrow string column ----

_MUL = np.uint64(0x9E3779B97F4A7C15)
_ODD = np.uint64(0x5851F42D4C957F2D)  # odd, so it has an inverse modulo 2**64


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser of splitmix64, on a copy."""
    x = x ^ (x >> np.uint64(30))
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def _random_table(seed: int) -> np.ndarray:
    return mix(np.arange(1, 257, dtype=np.uint64) * _MUL + np.uint64(seed))


BYTE = _random_table(17)
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
IS_SPACE = np.zeros(256, bool)
IS_SPACE[list(SPACES)] = True


_POWERS: dict[int, np.ndarray] = {}


def powers(n: int, base: np.uint64 = _ODD) -> np.ndarray:
    """base ** 0 up to base ** (n - 1); the common sizes are kept."""
    key = int(base)
    if n > len(_POWERS.get(key, ())):
        out = np.full(max(n, 1 << 16), base, np.uint64)
        out[0] = 1
        out = np.multiply.accumulate(out)
        if n > 4 << 20:
            return out[:n]
        _POWERS[key] = out
    return _POWERS[key][:n]


def inverse(base: int) -> int:
    return pow(int(base), -1, 1 << 64)


def buffer_of(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string column; a null is an empty text. Offsets start at 0."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks() if column.num_chunks != 1 else column.chunk(0)
    if column.null_count:
        column = column.fill_null("")
    column = column.cast(pa.large_string())
    n = len(column)
    if not n:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, off, data = column.buffers()
    off = np.frombuffer(off, np.int64)[column.offset : column.offset + n + 1]
    raw = np.frombuffer(data, np.uint8)[off[0] : off[-1]] if data is not None else np.zeros(0, np.uint8)
    return raw, off - off[0]


def word_hashes(raw: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hash of each word in order, first word of each document with the total at the end)."""
    n = len(raw)
    if not n:
        return np.zeros(0, np.uint64), np.zeros(len(off), np.int64)
    inside = ~IS_SPACE[raw]
    start = inside.copy()
    start[1:] &= ~inside[:-1]
    heads = off[:-1][off[:-1] < n]
    start[heads] = inside[heads]
    begin = np.flatnonzero(start)
    # a word ends where white space, another document or the buffer begins
    stop = ~inside
    stop[heads] = True
    stop = np.flatnonzero(stop)
    at = np.searchsorted(stop, begin, side="right")
    end = np.where(at < len(stop), stop[np.minimum(at, len(stop) - 1)] if len(stop) else n, n)
    code = BYTE[LOWER[raw]]
    code *= powers(n)
    np.cumsum(code, out=code)
    total = code[end - 1]
    before = np.where(begin > 0, code[np.maximum(begin - 1, 0)], np.uint64(0))
    back = powers(n, np.uint64(inverse(_ODD)))
    found = mix((total - before) * back[begin] + (end - begin).astype(np.uint64) * _MUL)
    return found, np.searchsorted(begin, off)


def shingle_hashes(hashes: np.ndarray, first: np.ndarray, size: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """(hash of every shingle, document of each). Fewer words than `size`: one shingle of all; no words: none."""
    count = np.diff(first)
    n = len(hashes)
    if not n:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    doc = np.repeat(np.arange(len(count)), count)
    rank = np.arange(n) - first[doc]
    room = count[doc] - rank
    starts = (room >= size) | ((rank == 0) & (room < size))
    begin = np.flatnonzero(starts)
    take = np.minimum(room[begin], size)
    out = np.zeros(len(begin), np.uint64)
    for k in range(size):
        here = take > k
        part = np.zeros(len(begin), np.uint64)
        part[here] = hashes[begin[here] + k]
        out = np.where(here, mix(out * _ODD + part + np.uint64(k + 1)), out)
    return out, doc[begin]


def distinct_by_doc(hashes: np.ndarray, doc: np.ndarray, n_docs: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct hashes of each document, and their boundaries."""
    order = np.lexsort((hashes, doc))
    hashes, doc = hashes[order], doc[order]
    keep = np.ones(len(hashes), bool)
    keep[1:] = (hashes[1:] != hashes[:-1]) | (doc[1:] != doc[:-1])
    hashes, doc = hashes[keep], doc[keep]
    return hashes, np.searchsorted(doc, np.arange(n_docs + 1))


def slices(batch: pa.RecordBatch, column: str, most_bytes: int = 2 << 20):
    """The batch in pieces of about most_bytes of text; a longer text is a piece of its own."""
    if not batch.num_rows:
        return
    _, off = buffer_of(batch.column(column))
    start = 0
    while start < batch.num_rows:
        stop = int(np.searchsorted(off, off[start] + most_bytes, side="right")) - 1
        stop = max(start + 1, min(stop, batch.num_rows))
        yield batch.slice(start, stop - start)
        start = stop
    give_back()


@functools.cache
def _trim():
    try:
        return ctypes.CDLL(None).malloc_trim
    except (OSError, AttributeError):  # not glibc
        return lambda _: 0


def give_back() -> None:
    """Freed memory goes back to the system: workers stay for further tasks, and what they keep counts against the executor."""
    pa.default_memory_pool().release_unused()
    _trim()(0)


def long_or_null(name: str):
    return F.col(name).cast("long").alias(name)
