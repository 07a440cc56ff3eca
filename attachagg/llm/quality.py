"""Quality rules by distribution divergence.

Each document's character classes and common words are counted, and both histograms are compared
with those of its language by the Jensen-Shannon distance (base 2, 0 to 1). A language's common words
are the ``TOP_WORDS`` most frequent of all its documents (by a 64-bit hash; ties by the hash); all
further words are one bin. The references are the summed counts of all documents of that language which
pass the base rules, those that are judged included, and no outliers are removed; the ``MAX_LANGS``
most frequent languages have words and sums of their own, documents of any other language share one
list and one sum. A histogram of few words says little, so words are compared from ``MIN_WORDS`` words on and
classes from ``MIN_CHARS`` characters on; below, the base rules decide alone.

Defined cases: a null text has no words and fails the base rules; a null language counts as one
language; an empty table yields no rows; repeated rows are each answered; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import _BYTE, _LOWER, _P, _P_INV, SPACE_BREAKS, Words, buffers, mix, powers, slices, stored, table
from .decontaminate import covered

MIN_WORDS, MIN_CHARS, MAX_LANGS = 50, 100, 256
MAX_CLASS_DISTANCE = 0.3
#: Common words of a language; OTHER stands for all languages beyond the most frequent.
TOP_WORDS, OTHER = 32, "\uffff"
#: The limit is the first plus the second over sqrt(n) for n words: what a histogram of TOP_WORDS + 1 bins strays from
#: its source by chance, sqrt(TOP_WORDS / (8 ln 2)).
MAX_WORD_DISTANCE = (0.17, 2.4)
SYMBOLS = "#*$%&|<>"

_CLASS = np.full(256, 5, np.int64)  # 5: punctuation and other signs of ASCII
_CLASS[[*range(97, 123)]] = 0
_CLASS[[*range(65, 91)]] = 1
_CLASS[[*range(48, 58)]] = 2
_CLASS[SPACE_BREAKS] = 3
_CLASS[[ord(c) for c in SYMBOLS]] = 4
_CLASS[192:] = 6  # lead bytes: one for each code point outside ASCII
_CLASS[128:192] = 7  # continuation bytes, not counted
N_CLASSES = 7
_SYMBOL = np.isin(np.arange(256), [ord(c) for c in SYMBOLS])
_LEAD = (np.arange(256) & 0xC0) != 0x80


def languages(own: DataFrame, max_langs: int) -> list[str]:
    """The most frequent languages of all documents; at most ``max_langs`` rows go to the driver."""
    return [r["lang"] for r in own.groupBy("lang").count().orderBy(F.desc("count"), "lang").limit(max_langs).collect()]


def common_words(own: DataFrame, top: int = TOP_WORDS) -> dict[str, np.ndarray]:
    """The most frequent words of each language by their hashes, sorted; few languages, ``top`` numbers each.

    Batches send the counts of their different words; the choice by rank is cut in each partition before it is dealt.
    """

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            langs, code = np.unique(np.array(b.column(1).to_pylist(), object), return_inverse=True)
            w = Words(*buffers(b.column(2)), SPACE_BREAKS, lower=True)
            for k, lang in enumerate(langs):
                h, n = np.unique(w.hash[code[w.doc] == k], return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array([lang] * len(h), pa.string()), pa.array(h.view(np.int64)), pa.array(n.astype(np.int64))], ["lang", "h", "n"])

    words = own.mapInArrow(count, "lang string, h long, n long").groupBy("lang", "h").agg(F.sum("n").alias("n"))
    ranked = words.withColumn("r", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "h"))).where(F.col("r") <= top)
    lists = ranked.groupBy("lang").agg(F.collect_list("h").alias("hs")).collect()
    return {r["lang"]: np.sort(np.array(r["hs"], np.int64).view(np.uint64)) for r in lists}


def per_row(flags: np.ndarray, off: np.ndarray) -> np.ndarray:
    sums = np.concatenate([[0], np.cumsum(flags)])
    return sums[off[1:]] - sums[off[:-1]]


def repeated(row: np.ndarray, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each element: whether its row has its hash earlier, and whether at all once more."""
    order = np.lexsort((np.arange(len(h)), h, row))
    same = np.zeros(len(h), bool)
    same[1:] = (row[order][1:] == row[order][:-1]) & (h[order][1:] == h[order][:-1])
    earlier, again = np.zeros(len(h), bool), np.zeros(len(h), bool)
    earlier[order] = same
    again[order] = same | np.concatenate([same[1:], [False]]) if len(h) else same
    return earlier, again


def duplicate_lines(data: np.ndarray, off: np.ndarray, w: Words) -> np.ndarray:
    """Lines with a word that equal an earlier line, per row."""
    n = len(data)
    rows = len(off) - 1
    if not n:
        return np.zeros(rows, np.int64)
    breaks = np.flatnonzero(data == 10)
    start = np.unique(np.concatenate([off[:-1][off[:-1] < off[1:]], breaks + 1]))
    start = start[start < n]
    row = np.searchsorted(off, start, "right") - 1
    end = off[row + 1]
    k = np.searchsorted(breaks, start)
    has = k < len(breaks)
    end[has] = np.minimum(end[has], breaks[k[has]])
    some = np.searchsorted(w.start, end) > np.searchsorted(w.start, start)
    start, end, row = start[some], end[some], row[some]
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(_BYTE[data] * powers(_P, n), dtype=np.uint64)])
    h = mix((sums[end] - sums[start]) * powers(_P_INV, n)[start] + (end - start).astype(np.uint64))
    earlier, _ = repeated(row, h)
    return np.bincount(row[earlier], minlength=rows).astype(np.int64)


def measures(data: np.ndarray, off: np.ndarray, langs: np.ndarray, common: dict[str, np.ndarray], top: int) -> dict[str, np.ndarray]:
    w = Words(data, off, SPACE_BREAKS, lower=False)
    rows = len(off) - 1
    at, h = w.windows(8)
    _, again = repeated(w.doc[at], h) if len(at) else (None, np.zeros(0, bool))
    hit = covered(len(w.hash), at[again], at[again] + 8)
    words = np.concatenate([[0], np.cumsum(hit)])
    row = np.repeat(np.arange(rows), np.diff(off))
    classes = np.bincount(row * 8 + _CLASS[data], minlength=rows * 8).reshape(rows, 8)[:, :N_CLASSES]
    lower = w._hash(_LOWER)
    place = np.full(len(lower), top)
    names, code = np.unique(langs, return_inverse=True)
    for k, lang in enumerate(names):
        own = np.flatnonzero(code[w.doc] == k)
        if len(own) and len(words_of := common.get(lang, ())):
            at = np.minimum(np.searchsorted(words_of, lower[own]), len(words_of) - 1)
            place[own] = np.where(words_of[at] == lower[own], at, top)
    counts = np.bincount(w.doc * (top + 1) + place, minlength=rows * (top + 1)).reshape(rows, -1)
    return {
        "n_words": w.count,
        "word_chars": per_row(_LEAD[data] & ~SPACE_BREAKS[data], off),
        "n_symbols": per_row(_SYMBOL[data], off),
        "n_dup_lines": duplicate_lines(data, off, w),
        "n_repeat_words": words[w.first[1:]] - words[w.first[:-1]],
        "classes": classes,
        "common": counts,
    }


BASE = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]


def measured(docs: DataFrame, max_langs: int = MAX_LANGS, top: int = TOP_WORDS) -> DataFrame:
    """doc_id, lang (OTHER for rare ones), the base measures, base_failed, and both histograms of every row."""
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("lang", F.lit("")).alias("lang"), F.coalesce("text", F.lit("")).alias("text"))
    frequent = languages(own, max_langs)
    if len(frequent) == max_langs:
        own = own.withColumn("lang", F.when(F.col("lang").isin(frequent), F.col("lang")).otherwise(F.lit(OTHER)))
    sent = docs.sparkSession.sparkContext.broadcast(common_words(own, top))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            m = measures(*buffers(b.column(2)), np.array(b.column(1).to_pylist(), object), sent.value, top)
            hists = [pa.array(list(m[k].astype(np.int32)), pa.list_(pa.int32())) for k in ("classes", "common")]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), *(pa.array(m[k], pa.int64()) for k in BASE), *hists], ["doc_id", "lang", *BASE, "classes", "common"])

    out = own.mapInArrow(count, f"doc_id long, lang string, {', '.join(f'{k} long' for k in BASE)}, classes array<int>, common array<int>")
    return out.withColumn("base_failed", (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words")))


def references(found: DataFrame) -> dict[str, tuple[np.ndarray, np.ndarray]]:
    """Summed histograms by language, of which ``measured`` has left a bounded number."""

    def sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            langs = np.array(b.column(0).to_pylist(), object)
            for lang in set(langs):
                own = np.flatnonzero(langs == lang)
                both = [np.array(b.column(k).take(pa.array(own)).to_pylist(), np.int64).sum(0).tolist() for k in (1, 2)]
                yield pa.RecordBatch.from_arrays([pa.array([lang]), pa.array([len(own)], pa.int64()), pa.array([both[0] + both[1]], pa.list_(pa.int64()))], ["lang", "n", "h"])

    part = found.where(~F.col("base_failed")).select("lang", "classes", "common").mapInArrow(sums, "lang string, n long, h array<long>")
    # One row a language and batch comes in; bins are summed by Spark, and few languages go to the driver.
    bins = part.select("lang", "n", F.posexplode("h").alias("bin", "v")).groupBy("lang", "bin").agg(F.sum("n").alias("n"), F.sum("v").alias("v"))
    by = bins.groupBy("lang").agg(F.first("n").alias("n"), F.array_sort(F.collect_list(F.struct("bin", "v"))).alias("h"))
    out: dict[str, tuple[np.ndarray, np.ndarray]] = {}
    for r in by.collect():
        v = np.array([x["v"] for x in r["h"]], float)
        out[r["lang"]] = (v[:N_CLASSES], v[N_CLASSES:])
    return out


def js_distance(p: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Of each row of counts ``p`` from the counts ``q``; 0 where a row is empty."""
    total = p.sum(1, keepdims=True)
    p = p / np.maximum(total, 1)
    q = np.broadcast_to(q / max(q.sum(), 1), p.shape)
    m = (p + q) / 2

    def half(a: np.ndarray) -> np.ndarray:
        with np.errstate(divide="ignore", invalid="ignore"):
            return np.where(a > 0, a * np.log2(a / m), 0).sum(1)

    return np.where(total[:, 0] > 0, np.sqrt(np.maximum(0, (half(p) + half(q)) / 2)), 0)


def judged(
    found: DataFrame, max_class: float = MAX_CLASS_DISTANCE, max_word: tuple[float, float] = MAX_WORD_DISTANCE, min_words: int = MIN_WORDS, min_chars: int = MIN_CHARS
) -> DataFrame:
    """``found`` with class_distance, word_distance and kept. ``found`` is read twice: store it first."""
    sent = found.sparkSession.sparkContext.broadcast(references(found))

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            col = {k: b.column(i) for i, k in enumerate(b.schema.names)}
            langs = np.array(col["lang"].to_pylist(), object)
            dist = np.zeros((2, b.num_rows))
            for lang in set(langs):
                ref = sent.value.get(lang)
                own = np.flatnonzero(langs == lang)
                for k, name in enumerate(("classes", "common")) if ref else ():
                    dist[k, own] = js_distance(np.array(col[name].take(pa.array(own)).to_pylist(), float), ref[k])
            yield pa.RecordBatch.from_arrays([*(col[k] for k in ("doc_id", *BASE, "base_failed")), pa.array(dist[0]), pa.array(dist[1])], ["doc_id", *BASE, "base_failed", "class_distance", "word_distance"])

    out = found.mapInArrow(judge, f"doc_id long, {', '.join(f'{k} long' for k in BASE)}, base_failed boolean, class_distance double, word_distance double")
    far = ((F.col("class_distance") > max_class) & (F.col("word_chars") >= min_chars)) | ((F.col("word_distance") > max_word[0] + max_word[1] / F.sqrt("n_words")) & (F.col("n_words") >= min_words))
    return out.withColumn("kept", ~F.col("base_failed") & ~far)


def op5_divergence(spark, sf_dir: str) -> DataFrame:
    return judged(stored(measured(table(spark, sf_dir, "documents"))))
