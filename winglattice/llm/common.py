"""Helpers shared by the training-data operators: tables, shared folders, packed byte blocks, word hashing."""

from __future__ import annotations

import atexit
import functools
import re
import shutil
import tempfile
import uuid

import numpy as np
import zstandard
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII white space as the contracts name it: space and tab..carriage return.
SPACES = " \t\n\x0b\f\r"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; one is made only where a local session names none (tests)."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base and not re.match(r"local(\[|$)", spark.sparkContext.master):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    if not base:
        base = getattr(shared_dir, "fallback", None)
        if not base:
            base = shared_dir.fallback = tempfile.mkdtemp(prefix="wl-shared-")
            atexit.register(shutil.rmtree, base, ignore_errors=True)
    return base


def materialise(df: DataFrame, tag: str) -> DataFrame:
    """Write ``df`` as a compressed table in the shared folder and read it back: lineage ends at that table."""
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/{tag}-{uuid.uuid4().hex}"
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(at)  # what nobody dropped goes with the session
    df.write.option("compression", "zstd").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._table_path = path
    return out


def drop_materialised(df: DataFrame) -> None:
    """Delete a table written by :func:`materialise` once nothing reads it any more."""
    path = getattr(df, "_table_path", None)
    if path:
        spark = df.sparkSession
        at = spark._jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def text_or_empty(col: str | Column = "text") -> Column:
    return F.coalesce(F.col(col) if isinstance(col, str) else col, F.lit(""))


def without_spaces(text: Column) -> Column:
    """Delete every ASCII white-space character; byte-level replaces are far cheaper than a regular expression."""
    for c in SPACES:
        text = F.replace(text, F.lit(c), F.lit(""))
    return text


def ascii_lower(text: Column) -> Column:
    return F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def text_megabytes(docs: DataFrame, text_col: str = "text") -> float:
    """Size of all texts, one aggregate over the column; it sizes block counts, never a result."""
    return float(docs.agg(F.coalesce(F.sum(F.octet_length(text_col)), F.lit(0)).alias("b")).first()["b"]) / 1e6


BATCH_ROWS, BATCH_BYTES = 1000, 8 << 20  #: of an Arrow batch of texts
BLOCK = 1 << 18  #: text bytes that a Python function of the pipeline works on at once


def small_batches(spark: SparkSession) -> None:
    """Let the session hand texts to Python in small Arrow batches. By default one holds 10,000 rows or 64 MB, which the JVM has as
    direct memory twice a task, and the worker once more. Batches say nothing about results; smaller settings stay. The setting
    outlives the call, as tables that a stage returns run later."""
    for key, most in (("maxRecordsPerBatch", BATCH_ROWS), ("maxBytesPerBatch", BATCH_BYTES)):
        key = f"spark.sql.execution.arrow.{key}"
        have = spark._jvm.org.apache.spark.network.util.JavaUtils.byteStringAsBytes(spark.conf.get(key))
        if not 0 < have <= most:
            spark.conf.set(key, str(most))


HOT_SHARE = 1000  #: a key is hot if it has over one row in so many; there are fewer such keys than this
SALTS = 64  #: tasks that the rows of a hot key are dealt to


def salted_join(rows: DataFrame, groups: DataFrame, keys: list[str], size: str, how: str = "inner") -> DataFrame:
    """``rows`` joined with one row a key; the rows of hot keys are dealt to many tasks.

    ``groups`` is a written table, ``size`` its column with the number of rows of each key. Only the hot keys are broadcast: there
    are fewer than HOT_SHARE of them at any size of the input.
    """
    total = groups.agg(F.coalesce(F.sum(size), F.lit(0)).alias("n")).first()["n"]
    is_hot = F.col(size) * HOT_SHARE > total
    hot = groups.where(is_hot).select(*[F.col(k).alias(f"_hot_{k}") for k in keys], F.lit(True).alias("_hot"))
    same = functools.reduce(lambda a, b: a & b, [F.col(k) == F.col(f"_hot_{k}") for k in keys])
    dealt = rows.join(F.broadcast(hot), same, "left").withColumn("_salt", F.when(F.col("_hot"), F.pmod(F.xxhash64(*rows.columns), F.lit(SALTS)).cast("int")).otherwise(0)).select(*rows.columns, "_salt")
    salts = F.when(is_hot, F.sequence(F.lit(0), F.lit(SALTS - 1))).otherwise(F.array(F.lit(0)))
    return dealt.join(groups.withColumn("_salt", F.explode(salts)), [*keys, "_salt"], how).drop("_salt")


# ---------------------------------------------------------------------------------------------------------
# numpy kernels


_ODD = 0x9E3779B97F4A7C15
_ODD_INV = pow(_ODD, -1, 1 << 64)
_MASK = (1 << 64) - 1
_powers: dict[int, np.ndarray] = {}


def powers(base: int, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64."""
    have = _powers.get(base)
    if have is None or len(have) < n:
        size = 1 << max(12, int(n - 1).bit_length())
        have = np.empty(size, np.uint64)
        have[0] = 1
        filled = 1
        while filled < size:
            step = np.uint64(pow(base, filled, 1 << 64))
            have[filled : 2 * filled] = have[:filled] * step
            filled *= 2
        _powers[base] = have
    return have[:n]


def mix(h: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser; polynomial sums modulo 2**64 have weak low bits."""
    h = h ^ (h >> np.uint64(30))
    h *= np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x94D049BB133111EB)
    h ^= h >> np.uint64(31)
    return h


def prefix_sums(values: np.ndarray) -> np.ndarray:
    """Rabin-Karp prefix polynomial over ``values`` (uint64), length n + 1."""
    out = np.empty(len(values) + 1, np.uint64)
    out[0] = 0
    np.cumsum(values * powers(_ODD, len(values)), out=out[1:])
    return out


def range_hashes(prefix: np.ndarray, start: np.ndarray | slice, end: np.ndarray | slice, at: np.ndarray | slice) -> np.ndarray:
    """Hashes of the ranges [start, end), moved back to offset zero so that equal content hashes equally."""
    return mix((prefix[end] - prefix[start]) * powers(_ODD_INV, len(prefix))[at])


def windows(values: np.ndarray, size: int) -> np.ndarray:
    """Rolling hash of every run of ``size`` consecutive values."""
    n = len(values) - size + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    p = prefix_sums(values)
    return range_hashes(p, slice(0, n), slice(size, size + n), slice(0, n))


#: A byte is part of a word if its entry is True.
NON_SPACE = np.ones(256, bool)
NON_SPACE[[9, 10, 11, 12, 13, 32]] = False
WORD_CHARS = np.zeros(256, bool)
WORD_CHARS[[*range(0x30, 0x3A), *range(0x41, 0x5B), *range(0x61, 0x7B), *range(0x80, 0x100)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[0x41:0x5B] += 32


class Words:
    """Words of consecutive texts that lie in one byte buffer.

    ``start``/``end`` are byte positions in ``buf``, ``doc`` the index of the text, ``first`` the index of each
    text's first word (one more entry than texts), ``hash`` a 64-bit hash of each word's bytes.
    """

    __slots__ = ("buf", "start", "end", "doc", "first", "hash")

    def __init__(self, buf: np.ndarray, bounds: np.ndarray, is_word: np.ndarray, lower: bool = False):
        self.buf = LOWER[buf] if lower else buf
        n = len(buf)
        if n == 0:
            self.start = self.end = self.doc = np.empty(0, np.int64)
            self.first = np.zeros(len(bounds), np.int64)
            self.hash = np.empty(0, np.uint64)
            return
        inside = is_word[buf]
        begins = inside.copy()
        begins[1:] &= ~inside[:-1]
        ends = inside.copy()
        ends[:-1] &= ~inside[1:]
        cut = bounds[(bounds > 0) & (bounds < n)]  # texts lie back to back: a word never crosses from one to the next
        begins[cut] = inside[cut]
        ends[cut - 1] = inside[cut - 1]
        self.start = np.flatnonzero(begins)
        self.end = np.flatnonzero(ends) + 1
        self.first = np.searchsorted(self.start, bounds)
        self.doc = np.repeat(np.arange(len(bounds) - 1), np.diff(self.first))
        self.hash = self._hashes()

    def _hashes(self, chunk: int = 1 << 20) -> np.ndarray:
        out = np.empty(len(self.start), np.uint64)
        at = 0
        while at < len(self.start):
            base = self.start[at]
            to = max(at + 1, int(np.searchsorted(self.end, base + chunk, "right")))
            last = self.end[to - 1]
            p = prefix_sums(self.buf[base:last].astype(np.uint64) + np.uint64(1))
            s, e = self.start[at:to] - base, self.end[at:to] - base
            out[at:to] = range_hashes(p, s, e, s)
            at = to
        return out


_calm = False


def return_freed_memory() -> None:
    """Let glibc map arrays over nine megabytes on their own, so that freeing them gives the memory back.

    By default it raises that size as arrays are freed, and a worker that serves many groups keeps their peaks.
    """
    global _calm
    if not _calm:
        _calm = True
        import ctypes

        try:
            ctypes.CDLL("libc.so.6").mallopt(-3, 9 << 20)  # M_MMAP_THRESHOLD
        except (OSError, AttributeError):
            pass  # another C library: nothing to set


def blocks(batch, text_at: int, limit: int = 1 << 20):
    """Cut an Arrow batch into runs of rows of about ``limit`` text bytes.

    Yields (first row, row after the last, bytes, bounds): bounds[i] is where the i-th text of the run begins. Null texts
    are empty. A single text over the limit makes a run of its own.
    """
    import pyarrow as pa
    import pyarrow.compute as pc

    return_freed_memory()
    col = batch.column(text_at)
    if isinstance(col, pa.ChunkedArray):
        col = pa.concat_arrays(col.chunks) if col.num_chunks != 1 else col.chunk(0)
    if pa.types.is_string(col.type) or pa.types.is_large_string(col.type):
        col = col.cast(pa.large_string())
    else:
        col = col.cast(pa.large_binary())
    if col.null_count:
        col = pc.fill_null(col, "" if pa.types.is_large_string(col.type) else b"")
    n = len(col)
    if not n:
        return
    offsets = np.frombuffer(col.buffers()[1], np.int64, n + 1, col.offset * 8)
    data = np.frombuffer(col.buffers()[2], np.uint8) if col.buffers()[2] is not None else np.empty(0, np.uint8)
    i = 0
    while i < n:
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + limit, "right")) - 1)
        j = min(j, n)
        yield i, j, data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i]
        i = j


def pack(*arrays: np.ndarray) -> bytes:
    """Arrays of one length as compressed byte planes: sorted or small integers shrink to a few bits each."""
    n = len(arrays[0]) if arrays else 0
    parts = [np.array([n], np.int64).tobytes()]
    for a in arrays:
        a = np.ascontiguousarray(a)
        parts.append(a.view(np.uint8).reshape(n, a.dtype.itemsize).T.tobytes())
    return zstandard.ZstdCompressor(level=1).compress(b"".join(parts))


def unpack(data: bytes, *kinds) -> list[np.ndarray]:
    return_freed_memory()
    raw = np.frombuffer(zstandard.ZstdDecompressor().decompress(data), np.uint8)
    n = int(raw[:8].view(np.int64)[0])
    at, out = 8, []
    for kind in kinds:
        size = np.dtype(kind).itemsize
        out.append(np.ascontiguousarray(raw[at : at + n * size].reshape(size, n).T).view(kind).reshape(n))
        at += n * size
    return out


def group_starts(sorted_values: np.ndarray) -> np.ndarray:
    """Index of the first entry of each run of equal values."""
    if not len(sorted_values):
        return np.empty(0, np.int64)
    return np.flatnonzero(np.concatenate(([True], sorted_values[1:] != sorted_values[:-1])))


def spread(keys: np.ndarray, parts: int) -> np.ndarray:
    """A bucket number for each integer key."""
    return (mix(keys.astype(np.int64).view(np.uint64) + np.uint64(_ODD)) >> np.uint64(16)).astype(np.int64) % parts


def by_bucket(bucket: np.ndarray, parts: int):
    """(bucket, indices) for each bucket that occurs, indices in their first order."""
    order = np.argsort(bucket, kind="stable")
    cuts = np.searchsorted(bucket[order], np.arange(parts + 1)) if parts <= 4096 else None
    if cuts is not None:
        for b in np.flatnonzero(np.diff(cuts)):
            yield int(b), order[cuts[b] : cuts[b + 1]]
    else:
        firsts = group_starts(bucket[order])
        for s, e in zip(firsts, np.append(firsts[1:], len(order))):
            yield int(bucket[order[s]]), order[s:e]
