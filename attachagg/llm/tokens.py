"""Token counts by a two-tier lookup: a broadcast table of frequent pre-tokens, then worker caches.

Tier 1 is a table pre-token -> number of tokens, of at most ``TABLE_ROWS`` rows, broadcast once. It is
filled from a bounded sample of the documents (those with the smallest hashes, ``SAMPLE_DOCS`` of them, none
longer than ``SAMPLE_CHARS``) and only saves time: whatever it
lacks is encoded by the worker that meets it and kept in tier 2, a cache that starts anew beyond
``CACHE_ROWS`` entries. No pre-token is ever shuffled.

A pre-token here is what stands between two single spaces, with the space (or newline) before it: the
library's own split never looks across such a place, so the counts of the parts add up to the count
of the text. Texts with other runs of white space go whole to the library.

Defined cases: a null text is empty (0 bytes, 0 tokens); special strings inside a text count as the
library counts them by default; repeated rows are each answered; extra columns are ignored.
"""

from __future__ import annotations

import functools
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import slices, table

TABLE_ROWS = 50_000
SAMPLE_DOCS, SAMPLE_CHARS = 2_000, 20_000
CACHE_ROWS = 500_000
#: Next to a space or newline, more white space (of either regular expression dialect).
UNSURE = re.compile(r"[ \n]\s|\s[ \n]")


def default_path() -> str:
    from attachagg import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


@functools.lru_cache(maxsize=2)
def tokenizer_of(path: str):
    """The library's tokenizer, read once in each worker and not again by its every task."""
    from tokenizers import Tokenizer

    return Tokenizer.from_file(path)


class Counting:
    """Token counts of texts. ``misses`` counts the encoder calls for pre-tokens."""

    def __init__(self, path: str, table: dict[str, int] | None = None):
        self.tokenizer = tokenizer_of(path)
        self.table = table or {}
        self.cache: dict[str, int] = dict(self.table)
        self.misses = 0

    def learn(self, words: list[str]) -> None:
        self.misses += len(words)
        asked = [w if w[:1] == "\n" else f" {w}" for w in words]
        for w, e in zip(words, self.tokenizer.encode_batch_fast(asked, add_special_tokens=False), strict=True):
            self.cache[w] = len(e)

    @staticmethod
    def split(text: str) -> list[str] | None:
        """The pre-tokens without their space, or None where only the library should judge."""
        led = f"\n{text}"
        return None if UNSURE.search(led) else led.replace("\n", " \n").split(" ")[1:]

    def counts(self, texts: list[str]) -> list[int]:
        parts = [self.split(t) for t in texts]
        if len(self.cache) > CACHE_ROWS:
            self.cache = dict(self.table)
        new = set().union(*(p for p in parts if p)) - self.cache.keys()
        if new:
            self.learn(list(new))
        get = self.cache.__getitem__
        return [
            len(self.tokenizer.encode(t, add_special_tokens=False)) if p is None else sum(map(get, p)) - 1  # its first newline
            for t, p in zip(texts, parts, strict=True)
        ]


def frequent(docs: DataFrame, path: str, rows: int = TABLE_ROWS, sample: int = SAMPLE_DOCS) -> dict[str, int]:
    """Tier 1: the pre-tokens met most often in ``sample`` documents, with their counts."""
    # Ids and hashes alone are ranked; a share of hashes that holds some more than the sample bounds what is read again.
    h = F.xxhash64("doc_id", F.lit("sample"))
    own = docs.where("text IS NOT NULL").select(h.alias("h"), "text")
    total = own.count()
    if total > 2 * sample:
        own = own.where(F.col("h") < F.lit(int(-(1 << 63) + (1 << 64) * 2 * sample / total)))
    own = own.where(F.length("text") < SAMPLE_CHARS)
    last = own.select("h").orderBy("h").limit(sample).agg(F.max("h")).first()[0]
    texts = [r[0] for r in own.where(F.col("h") <= F.lit(last)).select("text").limit(2 * sample).toLocalIterator()] if last is not None else []
    c = Counting(path)
    seen: Counter[str] = Counter()
    for t in texts:
        seen.update(c.split(t) or ())
    words = [w for w, n in seen.most_common(rows) if n > 1]
    c.learn(words)
    return {w: c.cache[w] for w in words}


def count_tokens(docs: DataFrame, path: str | None = None, limit: int = 512, rows: int = TABLE_ROWS) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit for every row of ``docs``."""
    path = path or default_path()
    sent = docs.sparkSession.sparkContext.broadcast(frequent(docs, path, rows))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = Counting(path, sent.value)
        for b in slices(batches):
            n = c.counts([t or "" for t in b.column(1).to_pylist()])
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(n, pa.int64())], ["doc_id", "n_bytes", "n_tokens"])

    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    own = own.withColumn("n_bytes", F.octet_length("text").cast("long"))
    return own.mapInArrow(count, "doc_id long, n_bytes long, n_tokens long").withColumn("over_limit", F.col("n_tokens") > limit)


def op6_token_counts(spark, sf_dir: str) -> DataFrame:
    return count_tokens(table(spark, sf_dir, "documents"))
