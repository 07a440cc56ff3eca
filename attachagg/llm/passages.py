"""Removal of repeated passages with sharded Aho-Corasick automata.

A window is ``WINDOW`` consecutive words of a document. Every word goes that is covered by a window
whose word sequence also starts in a document with a smaller id.

1. *Sift.* Each window is filed under its smallest ``GRAM``-word hash (equal windows choose equally).
   Consecutive windows under one gram make a context: one row instead of some twenty.
2. *Confirm.* A context met in an earlier document repeats as a whole. Of grams with several
   contexts, only the first holder of each context is compared window by window, at every place
   where it has the context; all this works
   on (gram, hash) pairs of 128 bits, aggregated before they are shuffled, so no group is gathered.
3. *Locate.* Documents come together with what was confirmed in them, in slices of bounded size.
   The maximal confirmed passages of a slice become one shard: an Aho-Corasick automaton over words,
   each pattern with the id below which it isn't repeated. All documents of the slice stream
   through it, and every occurrence found covers its words.

Defined cases: a null text has no words; a null id is never the smaller one and its row stays whole;
rows that repeat an id are one document each, and don't make each other repeated; ties don't matter;
extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import compress

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import SPACE_BREAKS, Scratch, Words, buffers, keyed, signed, slices, spans_hash, stored, table, windows
from .decontaminate import _SPAN_TYPE, SPANS, covered, runs

WINDOW, GRAM = 50, 8


def smallest(h: np.ndarray, size: int) -> np.ndarray:
    """Place of the first smallest of each ``size`` consecutive hashes."""
    at = np.arange(len(h))
    span = 1
    while span * 2 <= size:
        a, b = at[:-span], at[span:]
        at = np.where(h[a] <= h[b], a, b)
        span *= 2
    if span < size:
        d = size - span
        a, b = at[: len(h) - size + 1], at[d : d + len(h) - size + 1]
        at = np.where(h[a] <= h[b], a, b)
    return at


def contexts(w: Words, window: int, gram: int) -> tuple[np.ndarray, ...]:
    """(row, gram hash, context hash, first window, number of windows) of each context of a slice."""
    n = len(w.hash)
    empty = np.zeros(0, np.int64)
    if n < window:
        return empty, empty.view(np.uint64), empty.view(np.uint64), empty, empty
    _, g = windows(w.hash, np.array([0, n]), gram)
    chosen = smallest(g, window - gram + 1)
    starts = np.arange(n - window + 1)
    row = w.doc[: n - window + 1]
    good = starts + window <= w.first[1:][row]
    starts, row, chosen = starts[good], row[good], chosen[: n - window + 1][good]
    if not len(starts):
        return empty, empty.view(np.uint64), empty.view(np.uint64), empty, empty
    new = np.flatnonzero(np.concatenate([[True], (chosen[1:] != chosen[:-1]) | (row[1:] != row[:-1])]))
    first, last = starts[new], starts[np.concatenate([new[1:] - 1, [len(starts) - 1]])]
    return row[new], g[chosen[new]], spans_hash(w.hash, first, last + window), first - w.first[row[new]], last - first + 1


def _sift(docs: DataFrame, window: int, gram: int) -> DataFrame:
    def sift(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            row, g, c, first, n = contexts(Words(*buffers(b.column(2)), SPACE_BREAKS, lower=False), window, gram)
            take = pa.array(row)
            yield pa.RecordBatch.from_arrays(
                [b.column(0).take(take), b.column(1).take(take), pa.array(signed(g)), pa.array(signed(c)), pa.array(first.astype(np.int32)), pa.array(n.astype(np.int32))],
                ["doc_id", "th", "g", "c", "s", "n"],
            )

    return docs.where("doc_id IS NOT NULL").mapInArrow(sift, "doc_id long, th long, g long, c long, s int, n int")


def _window_rows(joined: DataFrame, window: int) -> DataFrame:
    """(g, w, doc_id, th, s) of every window of the contexts in ``held``."""

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            w = Words(*buffers(b.column(2)), SPACE_BREAKS, lower=False)
            held = b.column(3)
            row = np.repeat(np.arange(b.num_rows), held.value_lengths().to_numpy())
            flat = held.flatten()
            g, s, n = (flat.field(k).to_numpy() for k in range(3))
            n = n.astype(np.int64)
            row, g, base = np.repeat(row, n), np.repeat(g, n), np.repeat(s, n)
            s = base + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
            at = w.first[row] + s
            h = spans_hash(w.hash, at, at + window)
            take = pa.array(row)
            yield pa.RecordBatch.from_arrays(
                [pa.array(g), pa.array(signed(h)), b.column(0).take(take), b.column(1).take(take), pa.array(s.astype(np.int32))], ["g", "w", "doc_id", "th", "s"]
            )

    return joined.mapInArrow(emit, "g long, w long, doc_id long, th long, s int")


def confirmed(docs: DataFrame, scratch: Scratch, window: int = WINDOW, gram: int = GRAM) -> DataFrame:
    """(doc_id, th, s, n, bound): n windows from word s on that also start in a document <= bound < doc_id."""
    found = stored(_sift(docs, window, gram), scratch)
    ctx = stored(found.groupBy("g", "c", "n").agg(F.min("doc_id").alias("bound"), F.max("doc_id").alias("last")), scratch)
    whole = found.join(ctx.where("bound < last").select("g", "c", "n", "bound"), ["g", "c", "n"]).where("bound < doc_id")
    several = ctx.groupBy("g").agg(F.count(F.lit(1)).alias("k"), F.min("bound").alias("a"), F.max("bound").alias("b")).where("k > 1 AND a < b").select("g")
    # Every place of a context in its first holder: the text may go on differently at each.
    places = found.join(ctx.join(several, "g").select("g", "c", "n", F.col("bound").alias("doc_id")), ["g", "c", "n", "doc_id"])
    held = places.groupBy("doc_id", "th").agg(F.collect_set(F.struct("g", "s", "n")).alias("held"))
    rows = stored(_window_rows(docs.join(held.hint("shuffle_hash"), ["doc_id", "th"]).select("doc_id", "th", "text", "held"), window), scratch)
    first = rows.groupBy("g", "w").agg(F.min("doc_id").alias("bound"), F.max("doc_id").alias("last")).where("bound < last").select("g", "w", "bound")
    part = rows.join(first, ["g", "w"]).where("bound < doc_id")
    cols = ["doc_id", "th", "s", "n", "bound"]
    return whole.select(cols).unionByName(part.withColumn("n", F.lit(1)).select(cols))


class Shard:
    """One automaton of passages over the words of a slice."""

    def __init__(self) -> None:
        self.bounds: dict[tuple[int, ...], int] = {}

    def add(self, passage: tuple[int, ...], bound: int) -> None:
        self.bounds[passage] = min(bound, self.bounds.get(passage, bound))

    def compile(self) -> None:
        self.automaton = ahocorasick.Automaton(ahocorasick.STORE_ANY, ahocorasick.KEY_SEQUENCE)
        for passage, bound in self.bounds.items():
            self.automaton.add_word(passage, (len(passage), bound))
        self.automaton.make_automaton()

    def occurrences(self, words: tuple[int, ...], doc_id: int) -> list[tuple[int, int]]:
        """[start, end) of each passage in a document that repeats an earlier one."""
        return [(end + 1 - n, end + 1) for end, (n, bound) in self.automaton.iter(words) if bound < doc_id]


def locate(w: Words, ids: list[int | None], held: list[list[dict] | None], window: int) -> np.ndarray:
    """Which words of a slice the automaton of its confirmed passages covers."""
    shard = Shard()
    letters = np.unique(w.hash, return_inverse=True)[1].astype(np.int64) + 1
    for k, ranges in enumerate(held):
        if not ranges:
            continue
        own = tuple(letters[w.first[k] : w.first[k + 1]].tolist())
        spans = sorted((r["s"], r["s"] + r["n"], r["bound"]) for r in ranges)
        start, end, bound = spans[0]
        for s, e, b in [*spans[1:], (1 << 60, 0, 0)]:
            if s <= end:
                end, bound = max(end, e), max(bound, b)
            else:
                shard.add(own[start : end + window - 1], bound)
                start, end, bound = s, e, b
    if not shard.bounds:
        return np.zeros(len(w.hash), bool)
    shard.compile()
    starts, ends = [], []
    for k, doc_id in enumerate(ids):
        if doc_id is not None and w.count[k] >= window:
            for s, e in shard.occurrences(tuple(letters[w.first[k] : w.first[k + 1]].tolist()), doc_id):
                starts.append(w.first[k] + s)
                ends.append(w.first[k] + e)
    return covered(len(w.hash), np.array(starts, np.int64), np.array(ends, np.int64))


def remove_repeated(docs: DataFrame, window: int = WINDOW, gram: int = GRAM) -> DataFrame:
    """doc_id, n_words, n_removed, removed (word spans) and kept (text) for every row of ``docs``."""
    own = keyed(docs)
    scratch = Scratch(docs.sparkSession)
    # Stored, so that the far larger tables behind it can go.
    held = stored(confirmed(own, scratch, window, gram).groupBy("doc_id", "th").agg(F.collect_list(F.struct("s", "n", "bound")).alias("held")))
    scratch.free()
    joined = own.join(held.hint("shuffle_hash"), ["doc_id", "th"], "left").select("doc_id", "text", "held")

    def remove(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            data, off = buffers(b.column(1))
            w = Words(data, off, SPACE_BREAKS, lower=False)
            hit = locate(w, b.column(0).to_pylist(), b.column(2).to_pylist(), window)
            raw, keep = data.tobytes(), ~hit
            kept = []
            for k in range(b.num_rows):
                words = raw[off[k] : off[k + 1]].split()
                own = keep[w.first[k] : w.first[k + 1]]
                kept.append(b" ".join(words if own.all() else compress(words, own)))
            gone = np.concatenate([[0], np.cumsum(hit)])
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array(w.count, pa.int64()), pa.array(gone[w.first[1:]] - gone[w.first[:-1]], pa.int64()), pa.array(runs(hit, w.first), _SPAN_TYPE), pa.array(kept, pa.binary()).cast(pa.string())],
                ["doc_id", "n_words", "n_removed", "removed", "kept"],
            )

    return joined.mapInArrow(remove, f"doc_id long, n_words long, n_removed long, removed {SPANS}, kept string")


def op2_repeated_passages(spark, sf_dir: str) -> DataFrame:
    out = remove_repeated(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_words", "n_removed", F.sha2(F.col("kept").cast("binary"), 256).alias("kept_sha256"))
