"""What the text operators share: table access, shared storage, hashing of words in Arrow batches.

The word code works on the UTF-8 bytes of a whole slice of documents at once. A slice holds at most
``SLICE_BYTES`` of text (one longer document makes a slice of its own), so the memory of a task does
not depend on the size of a partition.
"""

from __future__ import annotations

import re
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SLICE_BYTES = 2_000_000

# ---------------------------------------------------------------- tables and storage


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share. Where none is set, only a local session may take a temporary one."""
    sc = spark.sparkContext
    found = sc.getConf().get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not found:
        if not re.fullmatch(r"local(\[[^]]*\])?", sc.master):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        found = tempfile.mkdtemp(prefix="attachagg-")
        sc.setCheckpointDir(found)
    return found


def _new_path(spark: SparkSession) -> str:
    """A new path in the shared folder; Spark deletes its files when the session ends."""
    path = f"{shared_dir(spark)}/t-{uuid.uuid4().hex}"
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(where)
    return path


class Scratch:
    """Tables that an operator needs only until it has stored what it made from them."""

    def __init__(self, spark: SparkSession) -> None:
        self.spark, self.paths = spark, []

    def free(self) -> None:
        """Deletes the tables; no DataFrame that is still to run may read one of them."""
        for path in self.paths:
            where = self.spark._jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(where, True)
        self.paths = []


def stored(df: DataFrame, scratch: Scratch | None = None) -> DataFrame:
    """``df`` written once as a table in the shared folder, and read from there.

    Cuts the lineage; lost executors cost nothing that was finished. The table stays until the
    session ends, or until ``scratch`` is freed.
    """
    spark = df.sparkSession
    path = _new_path(spark)
    df.write.parquet(path)
    if scratch is not None:
        scratch.paths.append(path)
    return spark.read.schema(df.schema).parquet(path)


@contextmanager
def shuffles_freed(spark: SparkSession) -> Iterator[None]:
    """Inside, a query's shuffle files go when it has ended, not only when the driver's garbage collection meets them."""
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(key, "false")
    spark.conf.set(key, "true")
    try:
        yield
    finally:
        spark.conf.set(key, before)


class Pile:
    """Rows written piece by piece to one folder and read at once, so that the plan doesn't grow with the pieces."""

    def __init__(self, first: DataFrame):
        self.schema, self.spark = first.schema, first.sparkSession
        self.path = _new_path(self.spark)
        self.add(first)

    def add(self, df: DataFrame) -> None:
        df.select(*self.schema.names).write.mode("append").parquet(self.path)

    def read(self) -> DataFrame:
        return self.spark.read.schema(self.schema).parquet(self.path)


def keyed(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, th, text): th tells apart rows that repeat an id with another text."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.xxhash64(text).alias("th"), text.alias("text"))


# ---------------------------------------------------------------- slices of Arrow batches


def buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes and n + 1 offsets of a string column; a null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    column = column.cast(pa.large_string())
    _, offs, data = column.buffers()
    n = len(column)
    if n == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    off = np.frombuffer(offs, np.int64)[column.offset : column.offset + n + 1]
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[off[0] : off[-1]], off - off[0]


def slices(batches: Iterator[pa.RecordBatch], text_col: str = "text") -> Iterator[pa.RecordBatch]:
    """The rows of ``batches`` in pieces of at most SLICE_BYTES of text, or one row."""
    for batch in batches:
        if batch.num_rows == 0:
            continue
        _, off = buffers(batch.column(batch.schema.get_field_index(text_col)))
        at = 0
        while at < batch.num_rows:
            to = int(np.searchsorted(off, off[at] + SLICE_BYTES, "right")) - 1
            to = min(max(to, at + 1), batch.num_rows)
            yield batch.slice(at, to - at)
            at = to


# ---------------------------------------------------------------- words

_M64 = (1 << 64) - 1
_P = np.uint64(0x9E3779B97F4A7C15 | 1)
_P_INV = np.uint64(pow(int(_P), -1, 1 << 64))
_Q = np.uint64(0xD1342543DE82EF95 | 1)
_Q_INV = np.uint64(pow(int(_Q), -1, 1 << 64))


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads every bit."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_BYTE = mix(np.arange(1, 257, dtype=np.uint64) * _P)
_LOWER = _BYTE.copy()
_LOWER[65:91] = _BYTE[97:123]
#: White space of the contracts: space and \t \n \v \f \r.
SPACE_BREAKS = np.zeros(256, bool)
SPACE_BREAKS[[0x20, *range(0x09, 0x0E)]] = True
#: All that is neither an ASCII letter, an ASCII digit nor outside ASCII.
ALNUM_BREAKS = np.zeros(256, bool)
ALNUM_BREAKS[[*range(0x00, 0x30), *range(0x3A, 0x41), *range(0x5B, 0x61), *range(0x7B, 0x80)]] = True

_powers: dict[int, tuple[np.ndarray, int]] = {}


def powers(base: np.uint64, n: int) -> np.ndarray:
    """base ** 0 .. base ** (n - 1), wrapped to 64 bits; kept by the worker up to the longest asked."""
    got = _powers.get(int(base))
    if got is None or got[1] < n:
        size = max(n, 1 << 16)
        p = np.full(size, base, np.uint64)
        p[0] = 1
        got = (np.cumprod(p, dtype=np.uint64), size)
        _powers[int(base)] = got
    return got[0][:n]


class Words:
    """The words of a slice: byte ``start`` and ``end``, row ``doc``, ``first`` word of each row, ``hash``."""

    def __init__(self, data: np.ndarray, off: np.ndarray, breaks: np.ndarray, lower: bool, hashed: bool = True):
        n = len(data)
        word = ~breaks[data]
        before = np.empty(n, bool)
        after = np.empty(n, bool)
        if n:
            before[0] = False
            before[1:] = word[:-1]
            after[-1] = False
            after[:-1] = word[1:]
            edges = off[(off > 0) & (off < n)]
            before[edges] = False
            after[edges - 1] = False
        self.data, self.off = data, off
        self.start = np.flatnonzero(word & ~before)
        self.end = np.flatnonzero(word & ~after) + 1
        self.first = np.searchsorted(self.start, off)
        self.count = np.diff(self.first)
        self.doc = np.repeat(np.arange(len(off) - 1), self.count)
        if hashed:
            self.hash = self._hash(_LOWER if lower else _BYTE)

    def _hash(self, letters: np.ndarray) -> np.ndarray:
        n = len(self.data)
        if not n:
            return np.zeros(0, np.uint64)
        sums = np.zeros(n + 1, np.uint64)
        np.cumsum(letters[self.data] * powers(_P, n), dtype=np.uint64, out=sums[1:])
        own = (sums[self.end] - sums[self.start]) * powers(_P_INV, n)[self.start]
        return mix(own + (self.end - self.start).astype(np.uint64))

    def windows(self, size: int) -> tuple[np.ndarray, np.ndarray]:
        """First word and hash of every run of ``size`` words inside one row."""
        return windows(self.hash, self.first, size)


def windows(hashes: np.ndarray, first: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    n = len(hashes)
    if n < size:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    sums = np.zeros(n + 1, np.uint64)
    np.cumsum(hashes * powers(_Q, n), dtype=np.uint64, out=sums[1:])
    all_ = mix((sums[size:] - sums[:-size]) * powers(_Q_INV, n)[: n - size + 1])
    # A window that starts in the last size - 1 words of a row runs into the next one.
    good = np.ones(n - size + 1, bool)
    for at in first[1:-1]:
        good[max(0, at - size + 1) : at] = False
    at = np.flatnonzero(good)
    return at, all_[at]


def spans_hash(hashes: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """A hash of the word sequence [start, end) for each pair."""
    n = len(hashes)
    if n == 0:
        return np.zeros(len(start), np.uint64)
    sums = np.zeros(n + 1, np.uint64)
    np.cumsum(hashes * powers(_Q, n), dtype=np.uint64, out=sums[1:])
    return mix((sums[end] - sums[start]) * powers(_Q_INV, n)[start] + (end - start).astype(np.uint64))


def shingle_sets(words: Words, size: int = 5) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct ``size``-word shingles of each row: (row, hash), sorted by both, and the count per row.

    A row with fewer words, but not none, has its whole sequence as one shingle.
    """
    at, h = words.windows(size)
    rows = words.doc[at] if len(at) else np.zeros(0, np.int64)
    short = np.flatnonzero((words.count > 0) & (words.count < size))
    if len(short):
        hs = spans_hash(words.hash, words.first[short], words.first[short + 1]) ^ np.uint64(0x5DEECE66D)
        rows, h = np.concatenate([rows, short]), np.concatenate([h, hs])
    order = np.lexsort((h, rows))
    rows, h = rows[order], h[order]
    if len(h):
        keep = np.ones(len(h), bool)
        keep[1:] = (rows[1:] != rows[:-1]) | (h[1:] != h[:-1])
        rows, h = rows[keep], h[keep]
    return rows, h, np.bincount(rows, minlength=len(words.count)).astype(np.int64)


def signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)
