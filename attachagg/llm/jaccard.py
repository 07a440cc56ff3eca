"""Exact self-join of shingle sets at a Jaccard threshold, with prefix trees.

A document's set holds its distinct five-word shingles as 64-bit hashes, in the order of the hashes: one
global order. Links are found by trees of such sets alone (``trie``); keys only decide which sets come
into one tree.

* Sets of up to ``WHOLE`` shingles: the shingles are dealt into parts by their hash, more parts than two
  sets at the threshold can differ in. One part that isn't empty is then the same in both, and each part
  is a key (pigeonhole principle: no such pair is lost). The number of parts depends on the size class; a set
  has keys for its own class and for the one below, where its smaller partners are.
* Longer sets: each three neighbours among the ``SMALLEST`` smallest hashes are a key. Of that many shingles
  of the union three neighbours would have to be in both sets nowhere, which has a probability of at most
  0.7 ** 94 < 1e-14 a link, whatever the texts are: hashes choose, not frequencies.
* Sets near that size have both kinds.

No frequency decides on a key, so texts of frequent phrases meet as others do.

1. Documents with equal sets form a class; only its smallest document goes on.
2. Stars: the sets with a common key are stored in trees, which the smallest document of the key walks.
   Most of a large family becomes one component at once, by links and not by pairs.
3. Families: keys whose other members are still in different components join these into families. A block of
   a family's sets is stored in a tree, and all members outside the family's largest component walk it
   together. A family of more than ``WHOLE_FAMILY`` blocks falls into one for each key and size class.
4. Links form components by distributed star contraction.

A tree holds about ``BLOCK`` shingles, or one set, and a walk ``CHUNK``. A star or family of more is dealt
over several tasks; only a star's head, visitors and members outside the largest component of a family
visit other blocks than their own.

Defined cases: texts without words have an empty set and are linked with nothing; with fewer than
five words the whole sequence is the one shingle; rows that repeat an id are one document; a null id
is linked with nothing and has no component; extra columns are ignored.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from itertools import chain, groupby

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import SPACE_BREAKS, Words, buffers, keyed, mix, shingle_sets, signed, slices, stored, table
from .graph import components
from .trie import DEN, NUM, Queries, build, links, ranked

SHINGLE = 5
#: Sets of up to WHOLE shingles have keys of parts; longer ones of neighbours among their SMALLEST.
WHOLE, SMALLEST = 96, 96
#: Shingles in a tree, and in a chunk of queries; a family of up to so many blocks is searched whole.
BLOCK, CHUNK = 200_000, 100_000
WHOLE_FAMILY = 2


def _sets(b: pa.RecordBatch, column: int, size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    return shingle_sets(Words(*buffers(b.column(column)), SPACE_BREAKS, lower=True), size)


# ---------------------------------------------------------------- keys


def size_classes(largest: int) -> list[tuple[int, int]]:
    """(first size, parts) of each class: partners of a set are in its class and the two beside it.

    Two sets at the threshold, the smaller one in a class, differ in at most a ninth of their sizes' sum;
    some parts more make up for those that stay empty.
    """
    out, first = [], 1
    while first <= largest:
        after = -(-first * DEN // NUM)
        after = max(after, first + 1)
        small = after - 1
        differ = (DEN - NUM) * (small + small * DEN // NUM) // (DEN + NUM)
        out.append((first, differ + 1 + -(-15 * (differ + 1) // 100) if differ else 1))
        first = after
    return out


_CLASSES = size_classes(WHOLE * DEN // NUM)
_FIRST = np.array([f for f, _ in _CLASSES])


def part_keys(rows: np.ndarray, h: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(row, key) of the parts of sets (``rows``, ``h``) of sizes ``n``."""
    out_row, out_key = [], []
    own = np.searchsorted(_FIRST, n, "right") - 1
    for below in (0, 1):
        kind = own - below
        # The class's largest partner decides how far a set reaches down.
        some = (n > 0) & (kind >= 0) & (n <= WHOLE * DEN // NUM)
        if below:
            some &= NUM * n <= DEN * (_FIRST[np.minimum(np.maximum(own, 0), len(_FIRST) - 1)] - 1)
        parts = np.array([p for _, p in _CLASSES])[np.clip(kind, 0, len(_CLASSES) - 1)]
        take = some[rows]
        r, x = rows[take], h[take]
        if not len(r):
            continue
        part = mix(x ^ np.uint64(0x452821E638D01377)) % parts[r].astype(np.uint64)
        slot = np.concatenate([[0], np.cumsum(np.where(some, parts, 0))])
        at = slot[r] + part.astype(np.int64)
        sums = np.zeros(slot[-1], np.uint64)
        np.add.at(sums, at, mix(x))
        held = np.bincount(at, minlength=slot[-1])
        row = np.repeat(np.arange(len(n)), np.where(some, parts, 0))
        idx = (np.arange(slot[-1]) - slot[row]).astype(np.uint64)
        names = mix(sums + mix(idx + (kind[row].astype(np.uint64) << np.uint64(32)) + np.uint64(0x9E3779B97F4A7C15)))
        # With too few parts that hold anything, empty ones may be all that two sets share.
        filled = np.bincount(row, held > 0, minlength=len(n))
        differ = (DEN - NUM) * (_last(kind) + _last(kind) * DEN // NUM) // (DEN + NUM)
        good = (held > 0) | (filled <= differ)[row]
        out_row.append(row[good])
        out_key.append(names[good])
    if not out_row:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    return np.concatenate(out_row), np.concatenate(out_key)


def _last(kind: np.ndarray) -> np.ndarray:
    """The largest size of each class."""
    ends = np.array([f - 1 for f, _ in _CLASSES[1:]] + [-(-_CLASSES[-1][0] * DEN // NUM) - 1])
    return ends[np.clip(kind, 0, len(ends) - 1)]


def neighbour_keys(rows: np.ndarray, h: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(row, key) of neighbours among the smallest hashes of long sets, sorted by row and hash."""
    first = np.concatenate([[0], np.cumsum(n)])
    rank = np.arange(len(h)) - first[rows]
    last = np.flatnonzero((rank > 1) & (rank < SMALLEST) & (n[rows] * DEN > NUM * WHOLE))
    return rows[last], mix(mix(h[last - 2] * np.uint64(0x9E3779B97F4A7C15) + mix(h[last - 1])) + mix(h[last]))


def described(docs: DataFrame, size: int = SHINGLE) -> DataFrame:
    """(doc_id, th, n, h1, h2, keys): set size, 128 bits that name the set, where its partners meet it."""

    def describe(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            rows, h, n = _sets(b, 2, size)
            first = np.concatenate([[0], np.cumsum(n)])
            sums = []
            for salt in (0x243F6A8885A308D3, 0x13198A2E03707344):
                total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(mix(h ^ np.uint64(salt)), dtype=np.uint64)])
                sums.append(total[first[1:]] - total[first[:-1]])
            both = [part_keys(rows, h, n), neighbour_keys(rows, h, n)]
            row, key = np.concatenate([x[0] for x in both]), np.concatenate([x[1] for x in both])
            order = np.argsort(row, kind="stable")
            off = np.concatenate([[0], np.cumsum(np.bincount(row, minlength=len(n)))]).astype(np.int32)
            yield pa.RecordBatch.from_arrays(
                [b.column(0), b.column(1), pa.array(n), *(pa.array(signed(x)) for x in sums), pa.ListArray.from_arrays(off, pa.array(signed(key[order])))],
                ["doc_id", "th", "n", "h1", "h2", "keys"],
            )

    return docs.mapInArrow(describe, "doc_id long, th long, n long, h1 long, h2 long, keys array<long>")


# ---------------------------------------------------------------- trees

Row = tuple[int, int, np.ndarray]  # node, component, set


def chunks(rows: Iterator[Row], size: int) -> Iterator[list[Row]]:
    """Rows in lists of at most ``size`` shingles, or one row."""
    out, held = [], 0
    for r in rows:
        if out and held + len(r[2]) > size:
            yield out
            out, held = [], 0
        out.append(r)
        held += len(r[2])
    if out:
        yield out


class Joined:
    """Components that links have joined so far: each has a root."""

    def __init__(self) -> None:
        self.above: dict[int, int] = {}

    def root(self, c: int) -> int:
        top = c
        while (up := self.above.get(top)) is not None:
            top = up
        while c != top:
            self.above[c], c = top, self.above[c]
        return top

    def join(self, a: int, b: int) -> bool:
        """Whether ``a`` and ``b`` were apart."""
        a, b = self.root(a), self.root(b)
        if a != b:
            self.above[max(a, b)] = min(a, b)
        return a != b


def tree_links(members: list[Row], asking: Iterator[Row], chunk: int = CHUNK, joined: Joined | None = None) -> Iterator[tuple[int, int]]:
    """Links of ``asking`` with the ``members`` of a tree that join components, so fewer than there are of these.

    What a chunk has joined is one component for the next, which doesn't walk to it.
    """
    joined = joined or Joined()
    for queries in chunks(asking, chunk):
        (stored_, asked), width = ranked([r[2] for r in members], [r[2] for r in queries])
        tree = build(stored_, [joined.root(r[1]) for r in members])
        for m, found, _ in links(tree, Queries(asked, [joined.root(r[1]) for r in queries], width)):
            node, c, _ = members[m]
            for k in found.tolist():
                if queries[k][0] != node and joined.join(queries[k][1], c):
                    yield min(node, queries[k][0]), max(node, queries[k][0])


def block_links(members: list[Row], visitors: Iterator[Row]) -> Iterator[tuple[int, int]]:
    """Links of one block: its members with each other, and visitors with its members."""
    # Those of the commonest component only stay: they needn't meet each other.
    most = Counter(c for _, c, _ in members).most_common(1)
    main = most[0][0] if most else None
    return tree_links(members, chain((r for r in members if r[1] != main), visitors))


def star_links(head: Row, members: Iterator[Row], block: int = BLOCK) -> Iterator[tuple[int, int]]:
    """Links of ``head`` with the members of its keys, a tree of at most ``block`` shingles at a time."""
    joined = Joined()
    for some in chunks(members, block):
        yield from tree_links(some, iter([head]), joined=joined)


def in_groups(dealt: DataFrame, cut, find) -> DataFrame:
    """(a, b) that ``find`` gives for the rows of each (family, block), fewer than rows: first those that aren't visitors.

    ``dealt``: family, block, visitor, node, c, text. ``cut`` makes of a batch the sets' numbers, sorted, and their sizes.
    """

    def join(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def rows() -> Iterator[tuple[tuple[int, int], bool, Row]]:
            for b in slices(batches):
                h, n = cut(b)
                first = np.concatenate([[0], np.cumsum(n)])
                for k, (family, block, visitor, node, c) in enumerate(zip(*(b.column(i).to_pylist() for i in range(5)), strict=True)):
                    yield (family, block), visitor, (node, c, h[first[k] : first[k + 1]])

        for _, own in groupby(rows(), key=lambda r: r[0]):
            stays, late = [], []
            for _, visitor, r in own:
                if visitor:
                    late = [r]
                    break
                stays.append(r)
            found = list(find(stays, chain(late, (r for _, _, r in own))))
            if found:
                a, b = zip(*found, strict=True)
                yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    # A fixed number of parts: by their bytes alone Spark would put these long tasks together.
    parts = int(dealt.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = dealt.repartition(parts, F.col("family"), F.col("block")).sortWithinPartitions("family", "block", "visitor")
    return dealt.mapInArrow(join, "a long, b long")


def _head_first(stays: list[Row], others: Iterator[Row]) -> Iterator[tuple[int, int]]:
    return star_links(stays[0], others)


# ---------------------------------------------------------------- the join


def families(rest: DataFrame, block: int, whole: int = WHOLE_FAMILY) -> DataFrame:
    """(family, block, visitor, node, c) of nodes that have yet to meet, of ``rest`` (key, node, n, c).

    Keys that share nodes make one family if it fills up to ``whole`` blocks. In a larger one each key is a
    family for each size class: partners are of one class, or the larger one visits the class below.
    """
    several = rest.groupBy("key").agg(F.min("node").alias("first"), F.min("c").alias("lo"), F.max("c").alias("hi")).where("lo < hi").select("key", "first")
    rest = stored(rest.join(several, "key"))
    joined = components(rest.select(F.col("node").alias("a"), F.col("first").alias("b")).distinct()).withColumnRenamed("component", "family")
    nodes = stored(rest.select("node", "n", "c").distinct().join(joined, "node").withColumn("late", F.lit(False)))
    large = nodes.groupBy("family").agg(F.sum("n").alias("n")).where(F.col("n") > whole * block).select("family")
    few = nodes.join(large, "family", "left_anti").select("family", "late", "node", "n", "c")
    # Nodes of large families, by key and size class.
    kind = F.floor(F.log("n") / F.log(F.lit(DEN / NUM)))
    both = F.explode(F.array(F.struct(kind.alias("kind"), F.lit(False).alias("late")), F.struct((kind - 1).alias("kind"), F.lit(True).alias("late")))).alias("at")
    many = stored(rest.join(nodes.join(large, "family").select("node"), "node").select("key", "node", "n", "c", both).select("key", "at.kind", "at.late", "node", "n", "c"))
    mark = (F.sum(F.xxhash64("node", "late").cast("decimal(20,0)")).alias("m1"), F.sum(F.hash("late", "node").cast("long")).alias("m2"))
    groups = many.groupBy("key", "kind").agg(F.min("late").alias("only"), F.min("c").alias("lo"), F.max("c").alias("hi"), *mark).where("NOT only AND lo < hi")
    groups = groups.groupBy("kind", "m1", "m2").agg(F.min("key").alias("key")).select("key", "kind")  # keys with the same sets are one
    dealt = stored(few.unionByName(many.join(groups, ["key", "kind"]).select(F.xxhash64("key", "kind").alias("family"), "late", "node", "n", "c")))

    by_c = dealt.groupBy("family", "c").agg(F.count(F.lit(1)).alias("k"), F.sum(F.when(~F.col("late"), F.col("n"))).alias("n"))
    sizes = by_c.groupBy("family").agg(F.max_by("c", F.struct("k", "c")).alias("main"), F.ceil(F.sum("n") / F.lit(block)).cast("int").alias("blocks"))
    own = F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int")
    visits = F.when((F.col("c") == F.col("main")) & ~F.col("late"), F.array(F.col("own"))).otherwise(F.sequence(F.lit(0), F.col("blocks") - 1))
    dealt = dealt.join(sizes, "family").withColumn("own", own).withColumn("block", F.explode(visits))
    return dealt.select("family", "block", (F.col("late") | (F.col("block") != F.col("own"))).alias("visitor"), "node", "c")


def find_links(docs: DataFrame, sets: DataFrame, size: int = SHINGLE, block: int = BLOCK) -> tuple[DataFrame, DataFrame]:
    """Classes (n, h1, h2, node) of equal sets, and links (a, b) that join what is similar.

    Links whose ends are already joined by others may be left out. ``block``: shingles in a block.
    """
    some = sets.where("n > 0 AND doc_id IS NOT NULL")
    classes = some.groupBy("n", "h1", "h2").agg(F.min(F.struct("doc_id", "th")).alias("at"), F.first("keys").alias("keys"))
    nodes = stored(classes.select(F.col("at.doc_id").alias("node"), F.col("at.th").alias("th"), "n", "keys", "h1", "h2"))
    # Dealt by key once, for the aggregate and the join.
    rows = nodes.select("node", "n", F.explode(F.array_distinct("keys")).alias("key")).repartition(F.col("key"))
    shared = rows.groupBy("key").agg(F.count(F.lit(1)).alias("k"), F.min(F.struct("node", "n")).alias("head"), F.max("node").alias("last"))
    shared = shared.where("k > 1 AND head.node < last").select("key", "k", F.col("head.node").alias("head"), F.col("head.n").alias("head_n"))
    members = stored(rows.join(shared, "key"))
    near = (F.least("n", "head_n") * DEN) >= (F.greatest("n", "head_n") * NUM)
    stars = stored(members.where((F.col("node") != F.col("head")) & near).select("head", "head_n", "node", "n").distinct())

    met = members.select("node").distinct().join(nodes.select("node", "th"), "node")
    texts = stored(docs.withColumnRenamed("doc_id", "node").join(met.hint("shuffle_hash"), ["node", "th"]).dropDuplicates(["node", "th"]).select("node", "text"))

    # A star is dealt over as many blocks as its members fill, and its head visits each.
    dealt = stars.groupBy("head").agg(F.ceil(F.sum("n") / F.lit(block)).cast("int").alias("blocks"))
    one, zero = F.lit(True), F.lit(False)

    def cut(b: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
        return _sets(b, 5, size)[1:]

    heads = dealt.select(F.col("head").alias("family"), F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("block"), zero.alias("visitor"), F.col("head").alias("node"))
    others = stars.join(dealt, "head").select(F.col("head").alias("family"), F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int").alias("block"), one.alias("visitor"), "node")
    both = heads.unionByName(others).join(texts, "node").select("family", "block", "visitor", "node", F.col("node").alias("c"), "text")
    found = stored(in_groups(both, cut, _head_first))

    # Keys of two are decided now, and the smallest node of a key has met all others.
    rest = stored(members.where("k > 2 AND node <> head").join(components(found), "node", "left").select("key", "node", "n", F.coalesce("component", "node").alias("c")))
    rest = families(rest, block).join(texts, "node").select("family", "block", "visitor", "node", "c", "text")
    return nodes.select("n", "h1", "h2", "node"), found.unionByName(stored(in_groups(rest, cut, block_links)))


def similar_components(docs: DataFrame, size: int = SHINGLE, block: int = BLOCK) -> DataFrame:
    """doc_id, th, n_shingles, component_id for every row of ``docs``."""
    own = keyed(docs)
    sets = stored(described(own, size))
    classes, found = find_links(own, sets, size, block)
    named = classes.join(components(found), "node", "left").select("n", "h1", "h2", F.coalesce("component", "node").alias("component_id"))
    out = sets.select("doc_id", "th", "n", "h1", "h2").join(named, ["n", "h1", "h2"], "left")
    return out.select("doc_id", "th", F.col("n").alias("n_shingles"), F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id")).alias("component_id"))


def op3_prefix_tree_join(spark, sf_dir: str) -> DataFrame:
    return similar_components(table(spark, sf_dir, "documents")).drop("th")


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The smallest document of each component."""
    found = similar_components(docs.select("doc_id", "text")).where("component_id < doc_id")
    bad = found.select(F.col("doc_id").alias("bad_id"), F.col("th").alias("bad_th")).distinct()
    th = F.xxhash64(F.coalesce(F.col("text"), F.lit("")))
    return docs.join(bad, F.col("doc_id").eqNullSafe(F.col("bad_id")) & (th == F.col("bad_th")), "left_anti")
