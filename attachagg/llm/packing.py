"""Best-two-fit packing of tokenised documents into sequences of a fixed length.

Documents are tokenised where they lie; only (id, piece, length, checksum) goes further. Packing
needs no more than how many pieces there are of each length, so the plan is made from a histogram of
at most ``capacity`` counts, whatever the number of documents:

* fill a sequence greedily with the longest piece that fits, until none does;
* then take out its smallest piece and look for two unpacked pieces that fill the larger gap more
  tightly; repeat while that helps;
* use the same pattern for as many sequences as the counts allow, and go on.

Pieces then find their place by their rank among the pieces of their length. Ranks come from counts by
(length, bucket) and a numbering inside each bucket; buckets grow in number with the table, so no
task numbers an unbounded group even if a third of all pieces have one length.

Defined cases: a null text is empty and yields one piece with the end id alone; repeated rows are
packed once each; an empty table yields no rows; extra columns are ignored.
"""

from __future__ import annotations

import functools
import re
import zlib
from array import array
from bisect import bisect_right
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import slices, stored, table

CAPACITY = 2048
CACHE_ROWS = 600_000
BUCKET_ROWS = 2_000
#: Lower-case Latin letters up to U+024F whose lower case is themselves; the tokenizer's published split.
LETTER = "a-zß-öø-ÿ"
SPLIT = re.compile(rf"'(?:[sdtm]|re|ve|ll)|[{LETTER}]+|[0-9]|[^{LETTER}0-9]+")
#: Parts of these letters and signs, without the opening of a special string.
PLAIN = re.compile("(?!.*<\\|)[!-~À-ÖØ-öø-ÿ]+")
OTHER_SPACE = re.compile("[\x1c-\x1f]")


def _byte_letters() -> dict[int, int]:
    """The published letters that stand for bytes in byte-level vocabularies."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in shown]
    return {b: 256 + k for k, b in enumerate(hidden)}


BYTE_LETTERS = _byte_letters()


def default_path() -> str:
    from attachagg import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


class Encoding:
    """Token ids of texts as little-endian bytes, through caches of space-delimited parts and words."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.model = self.tokenizer.model
        self.parts: dict[str, bytes] = {}
        self.words: dict[str, bytes] = {}

    def _library(self, texts: list[str]) -> list[bytes]:
        return [np.array(e.ids, "<u4").tobytes() for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def _word(self, word: str) -> bytes:
        if not word.isascii():
            word = word.encode().decode("latin-1").translate(BYTE_LETTERS)
        return array("I", [t.id for t in self.model.tokenize(word)]).tobytes()

    def learn(self, parts: set[str]) -> None:
        """Parts of plain Latin are put together from words; any other goes to the library as it is."""
        words, find, plain = self.words, SPLIT.findall, PLAIN.fullmatch
        rest = []
        for p in parts:
            if not plain(p):
                rest.append(p)
                continue
            ids = b""
            for w in find(p.lower()):
                got = words.get(w)
                if got is None:
                    got = words[w] = self._word(w)
                ids += got
            self.parts[p] = ids
        self.parts.update(zip(rest, self._library(rest), strict=True))

    def ids(self, texts: list[str]) -> list[bytes]:
        split = [None if OTHER_SPACE.search(t) else t.split() for t in texts]
        if len(self.parts) > CACHE_ROWS:
            self.parts = {}
        if len(self.words) > CACHE_ROWS:
            self.words = {}
        new = set(chain.from_iterable(s for s in split if s)) - self.parts.keys()
        if new:
            self.learn(new)
        part = self.parts.__getitem__
        return [self._library([t])[0] if s is None else b"".join(map(part, s)) for t, s in zip(texts, split, strict=True)]


@functools.lru_cache(maxsize=1)
def encoding_of(path: str) -> Encoding:
    """A worker's encoder: what one task has learnt, its next ones know."""
    return Encoding(path)


def tokenised(docs: DataFrame, path: str | None = None, capacity: int = CAPACITY, end_id: int = 0) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32: every document with its end id, cut where too long."""
    path = path or default_path()
    end = int(end_id).to_bytes(4, "little")

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoding_of(path)
        for b in slices(batches):
            rows: list[list] = [[], [], [], [], []]
            texts = [t or "" for t in b.column(1).to_pylist()]
            for doc, ids in zip(b.column(0).to_pylist(), enc.ids(texts), strict=True):
                ids = memoryview(ids + end)
                for k, at in enumerate(range(0, len(ids), 4 * capacity)):
                    own = ids[at : at + 4 * capacity]
                    for to, x in zip(rows, (doc, k, at // 4, len(own) // 4, zlib.crc32(own)), strict=True):
                        to.append(x)
            kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(rows, kinds, strict=True)], ["doc_id", "piece", "start", "length", "ids_crc32"])

    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    return own.mapInArrow(cut, "doc_id long, piece int, start long, length long, ids_crc32 long")


@dataclass
class Plan:
    """Where the pieces of a length go: by length and rank from ``at`` on, ``each`` per sequence."""

    length: np.ndarray
    at: np.ndarray
    each: np.ndarray
    sequence: np.ndarray
    offset: np.ndarray
    n_sequences: int

    def place(self, length: np.ndarray, rank: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        out_s, out_o = np.zeros(len(length), np.int64), np.zeros(len(length), np.int64)
        for size in np.unique(length):
            own = np.flatnonzero(length == size)
            lo, hi = np.searchsorted(self.length, [size, size + 1])
            k = lo + np.searchsorted(self.at[lo:hi], rank[own], "right") - 1
            n = rank[own] - self.at[k]
            out_s[own] = self.sequence[k] + n // self.each[k]
            out_o[own] = self.offset[k] + n % self.each[k] * size
        return out_s, out_o


def best_two_fit(counts: dict[int, int], capacity: int = CAPACITY) -> Plan:
    """A plan for ``counts[length]`` pieces of each length."""
    left = {k: v for k, v in counts.items() if v > 0}
    lengths = sorted(left)
    taken = dict.fromkeys(left, 0)
    slots: list[tuple[int, int, int, int, int]] = []
    base = 0
    while lengths:
        used: dict[int, int] = {}
        gap = capacity

        def longest(limit: int, used: dict[int, int]) -> int:
            k = bisect_right(lengths, limit) - 1
            while k >= 0 and used.get(lengths[k], 0) >= left[lengths[k]]:
                k -= 1
            return lengths[k] if k >= 0 else 0

        while gap and (x := longest(gap, used)):
            n = min(gap // x, left[x] - used.get(x, 0))
            used[x] = used.get(x, 0) + n
            gap -= n * x
        while gap:
            small = min(used)
            room, best = gap + small, (small, 0, 0)
            for a in lengths[: bisect_right(lengths, room - 1)][::-1]:
                if 2 * a <= best[0]:
                    break
                if used.get(a, 0) >= left[a]:
                    continue
                with_a = {**used, a: used.get(a, 0) + 1}
                b = longest(min(room - a, a), with_a)
                if b and a + b > best[0]:
                    best = (a + b, a, b)
                    if a + b == room:
                        break
            if not best[1]:
                break
            used[small] -= 1
            if not used[small]:
                del used[small]
            for x in best[1:]:
                used[x] = used.get(x, 0) + 1
            gap = room - best[0]
        many = min(left[x] // n for x, n in used.items())
        offset = 0
        for x, n in sorted(used.items(), reverse=True):
            slots.append((x, taken[x], n, base, offset))
            taken[x] += n * many
            left[x] -= n * many
            offset += n * x
            if not left[x]:
                lengths.remove(x)
        base += many
    arrays = np.array(sorted(slots), np.int64).reshape(-1, 5).T
    return Plan(*arrays, base)


def pack(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """``pieces`` with sequence_id and offset. It is read twice, so it should be a stored table."""
    counts = {r[0]: r[1] for r in pieces.groupBy("length").count().collect()}  # at most ``capacity`` rows
    plan = best_two_fit(counts, capacity)
    buckets = max(1, sum(counts.values()) // BUCKET_ROWS)
    own = pieces.withColumn("_bucket", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(buckets)))
    before = own.groupBy("length", "_bucket").count()
    w = Window.partitionBy("length").orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    before = before.select("length", "_bucket", F.coalesce(F.sum("count").over(w), F.lit(0)).alias("_before"))
    inside = Window.partitionBy("length", "_bucket").orderBy("doc_id", "piece", "ids_crc32")
    ranked = own.withColumn("_n", F.row_number().over(inside)).join(before, ["length", "_bucket"])
    ranked = ranked.select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("_before") + F.col("_n") - 1).alias("rank"))
    sent = pieces.sparkSession.sparkContext.broadcast(plan)

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                s, o = sent.value.place(b.column(3).to_numpy(), b.column(5).to_numpy())
                yield pa.RecordBatch.from_arrays([*b.columns[:5], pa.array(s), pa.array(o)], [*b.schema.names[:5], "sequence_id", "offset"])

    return ranked.mapInArrow(place, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")


def op7_best_two_fit(spark, sf_dir: str) -> DataFrame:
    return pack(stored(tokenised(table(spark, sf_dir, "documents"))))


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pack(stored(tokenised(docs)))
