"""Fuzzy line deduplication by MinHash: signatures, bands, exact comparison, union-find.

Lines of at least ``MIN_CHARS`` characters (lower-cased, without spaces around) are one node for each
distinct text.

1. Signature: runs of ``SAMPLED`` bytes of a line's UTF-8 are dealt into ``BINS`` bins by their hash; the
   smallest hash of each bin counts.
2. Banding: each two neighbours among a line's filled bins are a band. Lines of a band are compared with its
   smallest and its largest node. All others of a band that are then still in different components are
   compared too: with the nodes of the band's largest component, up to the first similar one, then with those
   of the next, and what a few rounds leave each two of them. No candidate is left out.
3. Verification: exact Jaccard similarity of all ``SHINGLE``-character shingles of both lines. Before it,
   pairs go whose sizes or ``parities`` already rule the threshold out; no similar pair is among these.
4. Union-find: links become components by distributed star contraction; of each component the first
   line (by document id, then place) stays, and so does only the first of equal lines.

All of it is DataFrame functions. Runs and shingles are rows of generated code and not lambdas over arrays,
which are interpreted and several times slower.

A line's text is known by 128 bits. Its node is the first 64 of them, or other ones where two lines
have the same, so no two lines are mixed up however many there are.

Defined cases: null texts and documents with a null id have no lines to compare and stay whole; short
lines stay; rows that repeat a document entirely are one document; extra columns are ignored. A document
that loses all its text is dropped by the stage.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch, keyed, shuffles_freed, stored, table
from .graph import components

MIN_CHARS = 10
SHINGLE, SAMPLED = 5, 10
BINS = 14
#: So many hashes of a line are looked at for its bins, on average; all, if that fills too few bins. So many such lines are broadcast.
LOOKED_AT, FILLED, FEW_LINES = 64, 11, 20_000
NUM, DEN = 80, 100
#: 64-bit words of a line's parities, and of those that heads leave undecided; powers of two. By so many words these are tested.
WORDS, LATE_WORDS, LATE_TESTS = 8, 16, (4, 16)
#: Members of a band that meet all others of it in one task; rounds with a band's main component, and how many pairs a member may have without them.
LATE_BLOCK, LATE_ROUNDS, LATE_PAIRS = 1000, 3, 8


# ---------------------------------------------------------------- lines


def lines_of(own: DataFrame, min_chars: int = MIN_CHARS) -> DataFrame:
    """(doc_id, th, ln, line, h1, h2) of the lines that are compared; ``own`` as ``keyed`` gives it."""
    rows = own.where("doc_id IS NOT NULL").select("doc_id", "th", F.posexplode(F.split(F.lower("text"), "\n", -1)).alias("ln", "line"))
    rows = rows.withColumn("line", F.trim("line")).where(F.length("line") >= min_chars)
    return rows.withColumn("h1", F.xxhash64("line")).withColumn("h2", F.xxhash64(F.lit("second"), F.col("line")))


def nodes_of(lines: DataFrame, scratch: Scratch | None = None) -> DataFrame:
    """(node, h1, h2, doc_id, th, ln, line, several): each distinct line at its first place, and whether it has others.

    Aggregated before it is dealt, so a line that is met very often is no large group anywhere.
    """
    place = F.struct("doc_id", "ln", "th")
    texts = stored(lines.groupBy("h1", "h2").agg(F.min(F.struct("doc_id", "ln", "th", "line")).alias("at"), F.max(place).alias("last")), scratch)
    # Two texts hardly ever have the same 64 bits: not once in a thousand tables of a hundred million lines.
    twice = stored(texts.groupBy("h1").agg(F.count(F.lit(1)).alias("k"), F.min("h2").alias("kept")).where("k > 1").select("h1", "kept"), scratch)
    node = F.when(F.col("kept").isNull() | (F.col("kept") == F.col("h2")), F.col("h1")).otherwise(F.xxhash64("h1", "h2"))
    several = F.struct("at.doc_id", "at.ln", "at.th") != F.col("last")
    return texts.join(F.broadcast(twice), "h1", "left").select(node.alias("node"), "h1", "h2", "at.doc_id", "at.th", "at.ln", "at.line", several.alias("several"))


# ---------------------------------------------------------------- bands


def least_hashes(lines: DataFrame, looked_at: int | None = None) -> DataFrame:
    """(node, runs, bins): the number of a line's runs, and the smallest hash of each filled bin, in the order of the bins.

    ``looked_at``: so many hashes of a line are looked at, on average; those below a limit that its length sets.
    """
    runs = F.octet_length("line") - (SAMPLED - 1)
    limit = F.lit((1 << 63) - 1)
    if looked_at is not None:
        limit = F.when(runs > looked_at, (F.lit(-(2.0**63)) + F.lit(looked_at * 2.0**64) / runs).cast("long")).otherwise(limit)
    # The bytes are made below the explosion, not for each of its rows.
    own = lines.select("node", F.col("line").cast("binary").alias("bytes"), runs.alias("runs"), limit.alias("lim"), F.sequence(F.lit(1), runs).alias("places"))
    own = own.select("node", "bytes", "runs", "lim", F.explode("places").alias("at"))
    hashed = own.select("node", "runs", "lim", "at", F.expr(f"xxhash64(substring(bytes, at, {SAMPLED}))").alias("h")).where("h <= lim OR at = 1")
    hashed = hashed.select("node", "runs", F.when(F.col("h") <= F.col("lim"), F.col("h")).alias("h"))  # no line is without a row
    least = hashed.groupBy("node").agg(F.max("runs").alias("runs"), *(F.min(F.when(F.pmod("h", F.lit(BINS)) == k, F.col("h"))).alias(f"m{k}") for k in range(BINS)))
    return least.select("node", "runs", F.array_compact(F.array(*(f"m{k}" for k in range(BINS)))).alias("bins"))


def bands_of(nodes: DataFrame, scratch: Scratch | None = None) -> DataFrame:
    """(node, band) of all lines with two runs or more."""
    lines = nodes.where(F.octet_length("line") > SAMPLED).select("node", "line")
    found = stored(least_hashes(lines, LOOKED_AT), scratch)
    # Lines that repeat themselves have too few hashes below the limit: all of theirs.
    poor = (F.size("bins") < FILLED) & (F.col("runs") > LOOKED_AT)
    few = found.where(poor).select("node")
    some = few.count()
    if some:
        few = F.broadcast(few) if some <= FEW_LINES else few
        found = found.where(~poor).unionByName(stored(least_hashes(lines.join(few, "node")), scratch))
    bands = F.expr("transform(slice(bins, 1, size(bins) - 1), (h, k) -> xxhash64(h, get(bins, k + 1)))")
    return found.where(F.size("bins") > 1).select("node", F.explode(bands).alias("band"))


def band_members(nodes: DataFrame, scratch: Scratch | None = None) -> DataFrame:
    """(band, node, k, lo, hi) of bands with several nodes: their number, the smallest and the largest."""
    # Dealt by band once, for the aggregate and the join.
    rows = bands_of(nodes, scratch).repartition(F.col("band"))
    ends = rows.groupBy("band").agg(F.count(F.lit(1)).alias("k"), F.min("node").alias("lo"), F.max("node").alias("hi")).where("k > 1")
    return rows.join(ends.hint("shuffle_hash"), "band").select("band", "node", "k", "lo", "hi")


def head_pairs(members: DataFrame) -> DataFrame:
    """(a, b) of nodes and the band's smallest or largest node."""
    met = members.select("node", F.explode(F.array_distinct(F.array("lo", "hi"))).alias("head")).where("node <> head")
    return met.select(F.least("node", "head").alias("a"), F.greatest("node", "head").alias("b")).distinct()


# ---------------------------------------------------------------- comparison


def shingles(line: str) -> Column:
    """All shingles of a line; a look-ahead, so that they overlap."""
    return F.regexp_extract_all(line, F.lit(f"(?s)(?=(.{{{SHINGLE}}}))."), F.lit(1))


def marked(texts: DataFrame, words: int = WORDS) -> DataFrame:
    """(node, n, p0, p1, ...): how many distinct shingles a line has, and their parities, in so many words.

    Each shingle turns one bit around. Two lines differ in no more bits than shingles, so a pair with too many
    differing bits isn't similar.
    """
    h = texts.select("node", F.explode(F.array_distinct(shingles("line"))).alias("s")).select("node", F.xxhash64("s").alias("h"))
    bit = F.expr("shiftleft(1L, CAST(shiftrightunsigned(h, 58) AS INT))")
    return h.groupBy("node").agg(F.count(F.lit(1)).alias("n"), *(F.bit_xor(F.when(F.col("h").bitwiseAND(words - 1) == w, bit).otherwise(F.lit(0).cast("long"))).alias(f"p{w}") for w in range(words)))


def _mark(side: str, words: int = WORDS) -> list[Column]:
    return [F.col(c).alias(f"{c}_{side}") for c in ("n", *(f"p{w}" for w in range(words)))]


def may_be_similar(*words: int) -> Column:
    """Whether the marks of both sides leave the threshold open, by the first so many words, then by so many."""
    na, nb = F.col("n_a"), F.col("n_b")
    bits = [F.bit_count(F.col(f"p{w}_a").bitwiseXOR(F.col(f"p{w}_b"))) for w in range(max(words))]
    few = [reduce(lambda x, y: x + y, bits[:k]) * (DEN + NUM) <= (na + nb) * (DEN - NUM) for k in words]
    return reduce(lambda x, y: x & y, few, (na * DEN >= nb * NUM) & (nb * DEN >= na * NUM))


def similar(n: Column) -> Column:
    """Whether line_a and line_b are similar, by all their shingles; ``n`` is the sum of their sizes."""
    common = F.size(F.array_intersect(shingles("line_a"), shingles("line_b")))
    return common * (DEN + NUM) >= n * NUM


def possible(pairs: DataFrame, marks: DataFrame) -> DataFrame:
    """(a, b, n): those of the pairs (a, b) that may be similar, with the sum of their sizes."""
    a, b = (marks.select(F.col("node").alias(s), *_mark(s)) for s in "ab")
    return pairs.join(a, "a").join(b, "b").where(may_be_similar(WORDS)).select("a", "b", (F.col("n_a") + F.col("n_b")).alias("n"))


def compared(pairs: DataFrame, texts: DataFrame) -> DataFrame:
    """(a, b) of the pairs (a, b, n) whose lines are similar: exact, by the shingles themselves."""
    a, b = (texts.select(F.col("node").alias(s), F.col("line").alias(f"line_{s}")) for s in "ab")
    return stored(pairs.join(a, "a").join(b, "b").where(similar(F.col("n"))).select("a", "b"))


# ---------------------------------------------------------------- what heads leave undecided


def undecided(late: DataFrame) -> DataFrame:
    """(key, node, c, k, main) of the nodes ``late`` (key, node, c) of a band, of bands in which they are in several components.

    ``c`` is a node's component, ``k`` the number of nodes, ``main`` the component that most of them are in.
    """
    by_c = late.groupBy("key", "c").agg(F.count(F.lit(1)).alias("k"))
    several = by_c.groupBy("key").agg(F.max_by("c", F.struct("k", "c")).alias("main"), F.sum("k").alias("k"), F.count(F.lit(1)).alias("kinds"))
    return late.join(several.where("kinds > 1").select("key", "k", "main"), "key")


def _meeting(rest: DataFrame, own: DataFrame) -> tuple[DataFrame, DataFrame, Column]:
    """Nodes outside a band's main component, all nodes of it, and when two of them meet in a band.

    A band of very many is dealt over several tasks. ``out_a`` and ``in_b`` are the bands in which a node is outside
    the main component and in it; ``own`` has the marks of LATE_WORDS and the line.
    """
    bands = rest.groupBy("node").agg(F.collect_list(F.when(F.col("c") != F.col("main"), F.col("key"))).alias("out"), F.collect_list(F.when(F.col("c") == F.col("main"), F.col("key"))).alias("in"))
    both = rest.join(own.join(bands, "node"), "node").withColumn("blocks", F.ceil(F.col("k") / LATE_BLOCK).cast("int"))
    block_a = F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int").alias("block_a")
    block_b = F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("block_b")
    a = both.where("c <> main").select(F.col("key").alias("key_a"), block_a, F.col("node").alias("a"), F.col("c").alias("c_a"), F.col("main").alias("main_a"), *_mark("a", LATE_WORDS), F.col("out").alias("out_a"), F.col("line").alias("line_a"))
    b = both.select(F.col("key").alias("key_b"), block_b, F.col("node").alias("b"), F.col("c").alias("c_b"), (F.col("c") == F.col("main")).alias("led"), *_mark("b", LATE_WORDS), F.col("in").alias("in_b"), F.col("out").alias("out_b"), F.col("line").alias("line_b"))
    return a, b, (F.col("key_a") == F.col("key_b")) & (F.col("block_a") == F.col("block_b")) & (F.col("c_a") != F.col("c_b"))


def _alike(bands_b: Column) -> Column:
    """Whether a and b are similar, tested in the first of the bands where they meet; ``bands_b`` are those where b meets an a outside.

    The lines themselves are compared last, where sizes and parities leave a pair open.
    """
    first = F.array_min(F.array_intersect("out_a", bands_b)) == F.col("key_a")
    return may_be_similar(*LATE_TESTS) & first & similar(F.col("n_a") + F.col("n_b"))


def near_main(rest: DataFrame, own: DataFrame) -> DataFrame:
    """(a, b) of the components of nodes outside a band's main component that are similar to one of its nodes, and that component.

    All nodes meet, but a node's search ends at the first similar one: no more rows than nodes in bands.
    """
    a, b, here = _meeting(rest, own)
    met = a.join(b.where("led"), here & _alike(F.col("in_b")), "left_semi")
    return met.select(F.least("c_a", "main_a").alias("a"), F.greatest("c_a", "main_a").alias("b")).distinct()


def each_two(rest: DataFrame, own: DataFrame) -> DataFrame:
    """(a, b) of the components of any two similar nodes of a band in different ones, compared inside the join."""
    a, b, here = _meeting(rest, own)
    once = F.col("led") | (F.col("a") < F.col("b"))
    bands_b = F.when(F.col("a") < F.col("b"), F.concat("in_b", "out_b")).otherwise(F.col("in_b"))
    return a.join(b, here & once & _alike(bands_b)).select(F.least("c_a", "c_b").alias("a"), F.greatest("c_a", "c_b").alias("b")).distinct()


def _led(rows: DataFrame, name: str, found: DataFrame) -> DataFrame:
    """``rows`` with the nodes of a column replaced by their components, if ``found`` has them."""
    of = found.select(F.col("node").alias(name), F.col("component").alias("_to"))
    return rows.join(of, name, "left").withColumn(name, F.coalesce("_to", name)).drop("_to")


def late_links(members: DataFrame, links: DataFrame, texts: DataFrame, scratch: Scratch) -> tuple[DataFrame, DataFrame]:
    """All links, and their components (node, component), from ``links`` of heads with the others of their bands.

    A round lets all others of a band meet its main component, whose nodes need no more then: each of the others
    was compared with them, or is in their component. The few that are left after the rounds meet each other.
    Rounds link components, so only these links, and not those of the heads again, are united after a round.
    """
    found, own, joined = components(links), None, None
    late = members.where("k > 3 AND node <> lo AND node <> hi").select(F.col("band").alias("key"), "node", F.col("node").alias("c"))
    late = _led(late, "c", found)
    for number in range(LATE_ROUNDS + 1):
        rest = stored(undecided(late), scratch)
        rows, pairs = rest.agg(F.count(F.lit(1)), F.sum(F.when(F.col("c") != F.col("main"), F.col("k")))).first()
        if not rows:
            break
        if own is None:
            lines = stored(texts.join(rest.select("node").distinct(), "node"), scratch)
            own = stored(marked(lines, LATE_WORDS).join(lines, "node"), scratch)
        last = number == LATE_ROUNDS or pairs <= LATE_PAIRS * rows
        more = stored(each_two(rest, own) if last else near_main(rest, own))
        joined = more if joined is None else joined.unionByName(more)
        united = components(joined)
        if last:
            break
        late = _led(rest.where("c <> main").select("key", "node", "c"), "c", united)
    if joined is None:
        return links, found
    return links.unionByName(joined), united.unionByName(_led(found, "component", united)).distinct()


# ---------------------------------------------------------------- the operator


def repeated_lines(docs: DataFrame, min_chars: int = MIN_CHARS) -> DataFrame:
    """(doc_id, th, ln) of every line that an earlier one of its component makes superfluous."""
    spark = docs.sparkSession
    scratch, repeats, banded, hashes = Scratch(spark), Scratch(spark), Scratch(spark), Scratch(spark)
    with shuffles_freed(spark):
        lines = lines_of(keyed(docs), min_chars)
        nodes = nodes_of(lines, scratch)
        # Gone is what repeats a text, and the first line of a text whose component another one leads.
        first = nodes.where("several").select("h1", "h2", F.struct("doc_id", "ln", "th").alias("at"))
        again = lines.select("doc_id", "th", "ln", "h1", "h2").join(first, ["h1", "h2"]).where(F.struct("doc_id", "ln", "th") > F.col("at"))
        again = stored(again.select("doc_id", "th", "ln").distinct(), repeats)
        members = stored(band_members(nodes, hashes), banded)
        hashes.free()
        # Lines without a band have no more to do: the table of all lines goes before others are made.
        met = stored(nodes.join(members.select("node").distinct(), "node").select("node", "line", "doc_id", "th", "ln"), banded)
        scratch.free()
        texts = met.select("node", "line")
        marks = stored(marked(texts), banded)
        links = compared(stored(possible(head_pairs(members), marks), banded), texts)
        _, found = late_links(members, links, texts, banded)
        led = met.join(found, "node").select("component", F.struct("doc_id", "ln", "th").alias("at"))
        led = led.join(led.groupBy("component").agg(F.min("at").alias("keep")), "component").where("at > keep")
        gone = stored(again.unionByName(led.select("at.doc_id", "at.th", "at.ln")))
        banded.free()
        repeats.free()
    return gone


def without_lines(docs: DataFrame, gone: DataFrame) -> DataFrame:
    """``docs`` with the lines ``gone`` taken out of their text, n_removed, and the lines' numbers."""
    by_doc = gone.groupBy(F.col("doc_id").alias("_id"), F.col("th").alias("_th")).agg(F.sort_array(F.collect_set("ln")).alias("removed"))
    th = F.xxhash64(F.coalesce(F.col("text"), F.lit("")))
    out = docs.join(by_doc.hint("shuffle_hash"), (F.col("doc_id") == F.col("_id")) & (th == F.col("_th")), "left").drop("_id", "_th")
    kept = F.array_join(F.filter(F.split("text", "\n", -1), lambda _, i: ~F.array_contains("removed", i)), "\n")
    return out.withColumn("text", F.when(F.col("removed").isNull(), F.col("text")).otherwise(kept))


def op9_fuzzy_lines(spark, sf_dir: str) -> DataFrame:
    """Per document: doc_id, n_lines, n_removed, and the numbers of the removed lines (from 0)."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    gone = repeated_lines(docs).groupBy(F.col("doc_id").alias("_id"), F.col("th").alias("_th")).agg(F.sort_array(F.collect_set("ln")).alias("lines"))
    text = F.coalesce(F.col("text"), F.lit(""))
    base = docs.select("doc_id", F.xxhash64(text).alias("th"), (F.length(text) - F.length(F.replace(text, F.lit("\n"))) + 1).cast("long").alias("n_lines"))
    out = base.join(gone, (F.col("doc_id") == F.col("_id")) & (F.col("th") == F.col("_th")), "left")
    return out.select("doc_id", "n_lines", F.coalesce(F.size("lines"), F.lit(0)).cast("long").alias("n_removed"), F.coalesce(F.array_join(F.col("lines").cast("array<string>"), ","), F.lit("")).alias("removed_lines"))


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without superfluous lines; a document that is left without text goes."""
    out = without_lines(docs, repeated_lines(docs.select("doc_id", "text")))
    out = out.where(F.col("removed").isNull() | (F.length(F.trim("text")) > 0))
    n_chars = F.when(F.col("removed").isNull(), F.col("n_chars")).otherwise(F.length("text").cast("long"))
    return out.withColumn("n_chars", n_chars).select(docs.columns)
