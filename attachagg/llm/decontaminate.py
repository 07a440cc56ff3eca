"""Benchmark decontamination with a positional inverted index.

The index is partitioned by document, as distributed search engines do it: each slice of documents
gets the postings (term, position) of the terms that occur in the benchmark, sorted by both. A test
window is answered from its rarest term in the slice outwards: the postings of that term are shifted
to the window's start, then intersected with the shifted postings of the next rarest term, and so on.
With ``slop`` > 0 a term may stand up to so many words from its place (proximity match).

Test items travel to the documents in blocks of at most ``BLOCK_BYTES`` of text, one pass a block, so
the broadcast is bounded whatever the benchmark's size; documents are never shuffled in one pass.

Defined cases: a null or wordless text has no hits; an item without words or with a null id matches
nothing; items that share a window all count; repeated rows are each answered; other columns are
ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ALNUM_BREAKS, Words, buffers, keyed, slices, table

BLOCK_BYTES = 16_000_000
SPANS = "array<struct<start:long,end:long>>"
_SPAN_TYPE = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))


class TestWindows:
    """Distinct windows of a block of items, by length: term ids, and the items that hold each."""

    def __init__(self, item_ids: list[int], texts: list[str], window: int):
        data, off = buffers(pa.array(texts, pa.string()))
        w = Words(data, off, ALNUM_BREAKS, lower=True)
        self.terms, ids = np.unique(w.hash, return_inverse=True)
        found: dict[tuple[int, ...], set[int]] = {}
        for k, item in enumerate(item_ids):
            own = ids[w.first[k] : w.first[k + 1]].tolist()
            size = min(window, len(own))
            for i in range(len(own) - size + 1 if own else 0):
                found.setdefault(tuple(own[i : i + size]), set()).add(item)
        self.groups = []
        for size in sorted({len(x) for x in found}):
            rows = [x for x in found if len(x) == size]
            self.groups.append((size, np.array(rows, np.int64), [sorted(found[x]) for x in rows]))

    def search(self, w: Words, slop: int = 0) -> tuple[np.ndarray, np.ndarray, list[set[int]]]:
        """Starts and ends (word positions) of the occurrences in a slice, and the items of each row."""
        items: list[set[int]] = [set() for _ in w.count]
        n = len(w.hash)
        if not n or not len(self.terms):
            return np.zeros(0, np.int64), np.zeros(0, np.int64), items
        place = np.minimum(np.searchsorted(self.terms, w.hash), len(self.terms) - 1)
        pos = np.flatnonzero(self.terms[place] == w.hash)
        term = place[pos]
        postings = np.sort(term * n + pos)  # by term, then position
        df = np.bincount(term, minlength=len(self.terms))
        at = np.concatenate([[0], np.cumsum(df)])
        starts, ends = [], []
        for size, rows, holders in self.groups:
            some = np.flatnonzero((df[rows] > 0).all(1))
            if not len(some):
                continue
            wins = rows[some]
            rarest = np.argsort(df[wins], axis=1, kind="stable")
            lead = wins[np.arange(len(wins)), rarest[:, 0]]
            count = df[lead]
            which = np.repeat(np.arange(len(wins)), count)
            inner = np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)
            start = postings[at[lead[which]] + inner] - lead[which] * n - rarest[which, 0]
            low, high = w.first[:-1], w.first[1:]
            doc = w.doc[postings[at[lead[which]] + inner] - lead[which] * n]
            ok = (start >= low[doc] - slop) & (start + size <= high[doc] + slop)
            which, start, doc = which[ok], start[ok], doc[ok]
            first, last = start + rarest[which, 0], start + rarest[which, 0]
            for k in range(1, size):
                offset = rarest[which, k]
                t = wins[which, offset]
                lo = np.maximum(start + offset - slop, low[doc])
                hi = np.minimum(start + offset + slop, high[doc] - 1)
                i = np.searchsorted(postings, t * n + lo)
                got = postings[np.minimum(i, len(postings) - 1)]
                ok = (i < len(postings)) & (got <= t * n + hi) & (lo <= hi)
                first, last = np.minimum(first, got - t * n)[ok], np.maximum(last, got - t * n)[ok]
                which, start, doc = which[ok], start[ok], doc[ok]
                if not len(which):
                    break
            starts.append(first)
            ends.append(last + 1)
            for d, x in set(zip(doc.tolist(), some[which].tolist(), strict=True)):
                items[d].update(holders[x])
        if not starts:
            return np.zeros(0, np.int64), np.zeros(0, np.int64), items
        return np.concatenate(starts), np.concatenate(ends), items


def covered(n: int, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Which of n positions lie in one of the spans [start, end)."""
    steps = np.bincount(start, minlength=n + 1)[: n + 1] - np.bincount(end, minlength=n + 1)[: n + 1]
    return np.cumsum(steps[:n]) > 0


def runs(flags: np.ndarray, first: np.ndarray) -> list[list[dict[str, int]]]:
    """The maximal runs of true flags inside each row, as positions from the row's start."""
    out: list[list[dict[str, int]]] = [[] for _ in range(len(first) - 1)]
    if not flags.any():
        return out
    edge = np.zeros(len(flags) + 1, bool)
    edge[first[first <= len(flags)]] = True
    before = np.concatenate([[False], flags[:-1]])
    after = np.concatenate([flags[1:], [False]])
    start = np.flatnonzero(flags & (~before | edge[:-1]))
    end = np.flatnonzero(flags & (~after | edge[1:])) + 1
    doc = np.searchsorted(first, start, "right") - 1
    for d, s, e in zip(doc.tolist(), (start - first[doc]).tolist(), (end - first[doc]).tolist(), strict=True):
        out[d].append({"start": s, "end": e})
    return out


def _pass(docs: DataFrame, block: list, window: int, slop: int) -> DataFrame:
    sent = docs.sparkSession.sparkContext.broadcast(([r[0] for r in block], [r[1] for r in block]))

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tests = TestWindows(*sent.value, window)
        for b in slices(batches):
            w = Words(*buffers(b.column(2)), ALNUM_BREAKS, lower=True)
            start, end, items = tests.search(w, slop)
            hit = covered(len(w.hash), start, end)
            yield pa.RecordBatch.from_arrays(
                [
                    b.column(0),
                    b.column(1),
                    pa.array(w.count, pa.int64()),
                    pa.array(runs(hit, w.first), _SPAN_TYPE),
                    pa.array([sorted(x) for x in items], pa.list_(pa.int64())),
                ],
                ["doc_id", "th", "n_words", "spans", "item_ids"],
            )

    return docs.mapInArrow(search, f"doc_id long, th long, n_words long, spans {SPANS}, item_ids array<long>")


def find_contamination(
    docs: DataFrame, benchmark: DataFrame, window: int = 10, slop: int = 0, block_bytes: int = BLOCK_BYTES
) -> DataFrame:
    """One row per document: doc_id, th, n_words, spans of hit words, item_ids with an occurrence."""
    own = keyed(docs)
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), "text").where("item_id IS NOT NULL AND text IS NOT NULL")
    size = items.agg(F.coalesce(F.sum(F.octet_length("text") + 64), F.lit(0))).first()[0]
    blocks = max(1, -(-int(size) // block_bytes))
    part = F.pmod(F.xxhash64("item_id"), F.lit(blocks))
    if blocks == 1:
        return _pass(own, items.collect(), window, slop)
    out = None
    for b in range(blocks):
        one = _pass(own, items.where(part == b).collect(), window, slop)
        out = one if out is None else out.unionByName(one)
    merged = out.groupBy("doc_id", "th").agg(
        F.max("n_words").alias("n_words"),
        F.array_sort(F.flatten(F.collect_set("spans"))).alias("spans"),
        F.array_sort(F.array_distinct(F.flatten(F.collect_set("item_ids")))).alias("item_ids"),
    )
    # Spans of other blocks may overlap: fold them into disjoint ones.
    last = "element_at(acc, -1)"
    folded = F.expr(
        "aggregate(spans, cast(array() as array<struct<start:bigint,end:bigint>>), (acc, s) -> "
        f"case when size(acc) > 0 and {last}.end >= s.start then concat(slice(acc, 1, size(acc) - 1), "
        f"array(named_struct('start', {last}.start, 'end', greatest({last}.end, s.end)))) "
        "else concat(acc, array(named_struct('start', s.start, 'end', s.end))) end)"
    )
    merged = merged.withColumn("spans", folded).withColumnsRenamed({"doc_id": "i", "th": "h"})
    return (
        own.select("doc_id", "th")
        .join(merged, F.col("doc_id").eqNullSafe(F.col("i")) & (F.col("th") == F.col("h")), "left")
        .select("doc_id", "th", "n_words", "spans", "item_ids")
    )


def digest(found: DataFrame) -> DataFrame:
    hit = F.aggregate("spans", F.lit(0).cast("long"), lambda n, s: n + s["end"] - s["start"])
    return found.select(
        "doc_id",
        "n_words",
        hit.alias("n_hit"),
        F.size("item_ids").cast("long").alias("n_items"),
        F.sha2(F.array_join(F.array_sort(F.transform("item_ids", lambda x: x.cast("string"))), ","), 256).alias("items_sha256"),
        (hit > 0).alias("contaminated"),
    )


def op8_decontaminate(spark, sf_dir: str) -> DataFrame:
    return digest(find_contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")))


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without any occurrence of a benchmark window."""
    found = find_contamination(docs.select("doc_id", "text"), table(spark, sf_dir, "benchmark"))
    bad = found.where(F.size("item_ids") > 0).select(F.col("doc_id").alias("bad_id"), F.col("th").alias("bad_th")).distinct()
    th = F.xxhash64(F.coalesce(F.col("text"), F.lit("")))
    return docs.join(bad, F.col("doc_id").eqNullSafe(F.col("bad_id")) & (th == F.col("bad_th")), "left_anti")
