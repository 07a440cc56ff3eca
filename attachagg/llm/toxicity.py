"""Toxic text by a lexicon, Levenshtein automata and the context of each find.

The lexicon is learnt from labelled documents: words, and stems of words, that toxic documents hold
far more often than others. All entries share one trie, and a Levenshtein automaton of each word of
a text is run through it, so a misspelled entry is found without listing its variants: the automaton
state is the last row of edit distances, and a branch ends when all of the row exceeds the allowed
distance. Stems accept any ending.

A find counts by its context of ``CONTEXT`` words on either side: near quotation marks or words of
speech and report it is a mention, otherwise an abuse; other finds near it make it worse. A
logistic model of a few such sums per document gives the score.

The lexicon and the model see only rows whose crc32(doc_id) mod 3 is not 1, and of those at most
``MAX_LABELLED`` (the ones with the smallest hash of the id), a documented bound. Labels, lang,
source and doc_id are never inputs of a score.

Defined cases: a null or empty text has the score of a text without finds; without any labelled rows
(or with one class only) all scores are 0; repeated rows are each scored; extra columns are ignored.
"""

from __future__ import annotations

import math
import re
from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import slices, table

MAX_LABELLED = 5_000
MAX_ENTRIES = 2_000
MAX_FEATURE_CHARS = 40
#: Longer words are sifted like words of this length; the automaton judges them as they are.
LONG = MAX_FEATURE_CHARS + 2
CONTEXT = 8
CACHE_ROWS = 500_000
THRESHOLD = 0.7
WORD = re.compile(r"[^\W_]+(?:['@$*!0-9]+[^\W_]+)*")
#: Signs and words that mark a quotation or a report. Fixed values.
QUOTES = set("\"“”«»„‟‘’`")
REPORT = frozenset(
    "said says say called calls quote quoted quotes word words term wrote reported claims claimed according "
    "dit disait mot cité dijo dice palabra citó sagte sagt wort zitat".split()
)


def allowed(entry: str) -> int:
    """Edits allowed in a match with an entry: none for stems and short words."""
    n = len(entry)
    return 0 if n < 5 or entry[-1] == "*" else 1


@dataclass
class Node:
    next: dict[str, Node] = field(default_factory=dict)
    entry: str | None = None
    stem: bool = False
    edits: int = 0  # most allowed by an entry below


class Lexicon:
    """Entries with weights; an entry that ends in * is a stem. Exempt words match no entry but their own."""

    def __init__(self, weights: dict[str, float], exempt: frozenset[str] = frozenset()):
        self.weights = weights
        self.root = Node()
        # Of k + 1 pieces of an entry one stands unchanged in any match within k edits, at most k places
        # from its own: the pieces, with their places and the lengths that a match can have.
        pieces: dict[str, set[tuple[int, int, int, int]]] = {}
        for e in weights:
            stem = e.endswith("*")
            letters = e.rstrip("*")
            node = self.root
            node.edits = max(node.edits, allowed(e))
            for c in letters:
                node = node.next.setdefault(c, Node())
                node.edits = max(node.edits, allowed(e))
            if node.entry is None or stem:
                node.entry, node.stem = e, stem
            k, n = allowed(e), len(letters)
            cut = [n * i // (k + 1) for i in range(k + 2)]
            for lo, hi in zip(cut, cut[1:], strict=False):
                pieces.setdefault(letters[lo:hi], set()).add((max(0, lo - k), lo + k, n - k, 10**9 if stem else n + k))
        by_length: dict[int, dict[tuple[int, int], set[str]]] = defaultdict(lambda: defaultdict(set))
        for piece, places in pieces.items():
            for lo, hi, least, most in places:
                for n in range(max(least, 1), min(most, LONG) + 1):
                    for at in range(lo, hi + 1):
                        by_length[n][at, at + len(piece)].add(piece)
        self._pieces = {n: [(lo, hi, frozenset(own)) for (lo, hi), own in x.items()] for n, x in by_length.items()}
        self.exempt = exempt
        self.seen: set[str] = set()
        self.found: dict[str, tuple[str, int]] = {}

    def likely(self, word: str) -> bool:
        """False only for words that no entry can match."""
        return any(word[lo:hi] in own for lo, hi, own in self._pieces.get(min(len(word), LONG), ()))

    def find(self, words: set[str]) -> dict[str, tuple[str, int]]:
        """Of ``words`` those within the allowed distance of an entry: the nearest entry, and the distance.

        Ties go to the heavier entry, then to the smaller.
        """
        if len(self.seen) > CACHE_ROWS:
            self.seen, self.found = set(), {}
        for w in words - self.seen:
            if len(w) >= 3 and self.likely(w) and (best := self.walk(w)) and not (best[1] and w in self.exempt):
                self.found[w] = best
        self.seen |= words
        return {w: self.found[w] for w in words & self.found.keys()}

    def walk(self, word: str) -> tuple[str, int] | None:
        n = len(word)
        best: tuple[int, float, str] | None = None
        stack = [(self.root, tuple(range(n + 1)))]
        while stack:
            node, row = stack.pop()
            if node.entry is not None:
                d = min(row) if node.stem else row[n]
                if d <= allowed(node.entry):
                    found = (d, -self.weights[node.entry], node.entry)
                    best = found if best is None or found < best else best
            for c, below in node.next.items():
                new = [row[0] + 1]
                for i in range(n):
                    new.append(min(new[i] + 1, row[i + 1] + 1, row[i] + (word[i] != c)))
                if min(new) <= (below.edits if best is None else min(best[0], below.edits)):
                    stack.append((below, tuple(new)))
        return (best[2], best[0]) if best else None


def words_of(text: str) -> list[str]:
    return WORD.findall(text.lower())


def features(text: str, lexicon: Lexicon) -> list[float]:
    """What the model sees: sums over the finds of a whole text, apart for abuse and mention."""
    if not text:
        return [0.0] * N_FEATURES
    words = words_of(text)
    found = lexicon.find(set(words))
    if not found:
        return [0.0] * N_FEATURES
    hits = [(i, found[w]) for i, w in enumerate(words) if w in found]
    quoted = _quoted_words(text) if any(c in QUOTES for c in text) else None
    abuse = mention = fuzzy = together = 0.0
    places = [i for i, _ in hits]
    for k, (i, (entry, distance)) in enumerate(hits):
        weight = lexicon.weights[entry] * 0.7**distance
        near = words[max(0, i - CONTEXT) : i + CONTEXT + 1]
        if (quoted is not None and quoted[i]) or any(w in REPORT for w in near):
            mention += weight
        else:
            abuse += weight
        fuzzy += distance > 0
        together += (k > 0 and i - places[k - 1] <= CONTEXT) or (k + 1 < len(hits) and places[k + 1] - i <= CONTEXT)
    n = math.sqrt(len(words))
    top = max(lexicon.weights[e] * 0.7**d for _, (e, d) in hits)
    return [math.log1p(abuse), abuse / n, math.log1p(mention), top, together / len(hits), fuzzy / len(hits)]


N_FEATURES = 6


def _quoted_words(text: str) -> list[bool]:
    """Whether each word stands between an opening and a closing mark of the same paragraph."""
    inside, out, at = False, [], 0
    lower = text.lower()
    for m in WORD.finditer(lower):
        for c in lower[at : m.start()]:
            if c == "\n":
                inside = False
            elif c in "“«„":
                inside = True
            elif c in "”»":
                inside = False
            elif c in '"`':
                inside = not inside
        out.append(inside)
        at = m.end()
    return out


def entries(word: str) -> list[str]:
    """The word and its stems, as possible entries."""
    if not 3 <= len(word) <= MAX_FEATURE_CHARS:
        return []
    return [word, *(f"{word[:n]}*" for n in range(4, min(8, len(word))))]


def learn_lexicon(texts: list[str], toxic: list[int], limit: int = MAX_ENTRIES) -> dict[str, float]:
    """Words and stems whose share of toxic documents is far above that of others, with weights in (0, 1]."""
    n1 = sum(toxic)
    n0 = len(toxic) - n1
    if not n1 or not n0:
        return {}
    split = [words_of(t) for t in texts]
    counts: dict[str, list[int]] = defaultdict(lambda: [0, 0])
    for ws, y in zip(split, toxic, strict=True):
        for e in set().union(*map(entries, set(ws))):
            counts[e][y] += 1
    likely = {e for e, (c0, c1) in counts.items() if c1 >= max(3, 0.01 * n1) and c1 * (n0 + 1) >= 4 * (c0 + 0.5) * n1}
    # Copies of a document repeat its words with their neighbours: count each pair of neighbours once.
    met: dict[str, set[tuple[str, str]]] = defaultdict(set)
    main: dict[str, Counter[str]] = defaultdict(Counter)  # the words of each stem
    for ws, y in zip(split, toxic, strict=True):
        for i, w in enumerate(ws) if y else ():
            for e in likely.intersection(entries(w)):
                near = ws[i - 1] if i else "", ws[i + 1] if i + 1 < len(ws) else ""
                if near not in met[e]:
                    met[e].add(near)
                    main[e][w] += 1
    scored = {}
    for e in likely:
        stem, c0, c1 = e[-1] == "*", counts[e][0], min(counts[e][1], len(met[e]))
        rate = (c1 + 0.5) / (n1 + 1) / ((c0 + 0.5) / (n0 + 1))
        one = stem and max(main[e].values()) >= 0.6 * len(met[e])
        if c1 >= max(3, (0.02 if stem else 0.01) * n1) and rate >= (6 if stem else 20) and not one:
            scored[e] = min(1.0, math.log(rate) / 5), c1
    chosen: dict[str, float] = {}
    # A stem stands for the words and longer stems below it, unless it is less telling.
    for e, (weight, _) in sorted(scored.items(), key=lambda x: (len(x[0].rstrip("*")), not x[0].endswith("*"), x[0])):
        letters = e.rstrip("*")
        if not any((s := f"{letters[:n]}*") in chosen and s != e and chosen[s] >= 0.8 * weight for n in range(4, len(letters) + 1)):
            chosen[e] = weight
    top = sorted(chosen, key=lambda e: (-scored[e][1] * chosen[e], e))[:limit]
    return {e: chosen[e] for e in top}


@dataclass
class Model:
    lexicon: dict[str, float]
    exempt: frozenset[str]
    mean: np.ndarray
    scale: np.ndarray
    weights: np.ndarray
    bias: float

    def scores(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip((x - self.mean) / self.scale @ self.weights + self.bias, -30, 30)))


def fit(texts: list[str], toxic: list[int], steps: int = 60, ridge: float = 1e-2) -> Model | None:
    """Lexicon from one half, then a logistic model of the features of all, by Newton steps."""
    lexicon = learn_lexicon(texts, toxic)
    if not lexicon:
        return None
    # Words of documents that aren't toxic are no misspellings.
    clean = set().union(*(words_of(t) for t, y in zip(texts, toxic, strict=True) if not y))
    exempt = frozenset(w for w, (_, d) in Lexicon(lexicon).find(clean).items() if d)
    lex = Lexicon(lexicon, exempt)
    x = np.array([features(t, lex) for t in texts])
    y = np.array(toxic, float)
    mean, scale = x.mean(0), x.std(0) + 1e-6
    z = np.column_stack([(x - mean) / scale, np.ones(len(x))])
    w = np.zeros(z.shape[1])
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        g = z.T @ (p - y) + ridge * len(y) * np.append(w[:-1], 0)
        h = (z * (p * (1 - p))[:, None]).T @ z + (ridge * len(y) + 1e-6) * np.eye(len(w))
        step = np.linalg.solve(h, g)
        w -= step
        if np.abs(step).max() < 1e-8:
            break
    return Model(lexicon, exempt, mean, scale, w[:-1], float(w[-1]))


HELD_OUT = "crc32(cast(doc_id as string)) % 3 = 1"


def train(docs: DataFrame, labels: DataFrame, limit: int = MAX_LABELLED) -> Model | None:
    """A model from at most ``limit`` labelled rows outside the held-out part."""
    known = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull()).select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic"))
    known = known.where(f"NOT ({HELD_OUT})").orderBy(F.xxhash64("doc_id"), "doc_id", "toxic").limit(limit)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").where("text IS NOT NULL")
    rows = texts.join(F.broadcast(known), "doc_id").select("doc_id", "text", "toxic")  # ``limit`` rows at most
    found = sorted((r[0], r[1], r[2]) for r in rows.toLocalIterator())
    return fit([r[1] for r in found], [r[2] for r in found]) if found else None


def score(docs: DataFrame, model: Model | None, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, th, held_out, score, predicted for every row of ``docs``."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = sent.value
        lex = Lexicon(m.lexicon, m.exempt) if m else None
        for b in slices(batches):
            if m is None:
                out = np.zeros(b.num_rows)
            else:
                out = m.scores(np.array([features(t or "", lex) for t in b.column(2).to_pylist()]).reshape(-1, N_FEATURES))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(out)], ["doc_id", "th", "score"])

    text = F.coalesce("text", F.lit(""))
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(text).alias("th"), text.alias("text"))
    out = own.mapInArrow(judge, "doc_id long, th long, score double")
    return out.select("doc_id", "th", F.coalesce(F.expr(HELD_OUT), F.lit(False)).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def op4_toxicity(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return score(docs, train(docs, table(spark, sf_dir, "labels"))).drop("th")


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents below the threshold."""
    bad = score(docs, train(docs, table(spark, sf_dir, "labels"))).where("predicted = 1")
    bad = bad.select(F.col("doc_id").alias("bad_id"), F.col("th").alias("bad_th")).distinct()
    th = F.xxhash64(F.coalesce(F.col("text"), F.lit("")))
    return docs.join(bad, F.col("doc_id").eqNullSafe(F.col("bad_id")) & (th == F.col("bad_th")), "left_anti")
