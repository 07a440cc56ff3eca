"""Each text operator against brute force, on small tables with every corner case."""

import collections
import hashlib
import itertools
import json
import math
import os
import random
import re
import time
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from attachagg.llm import common, decontaminate, graph, jaccard, lines, packing, passages, quality, tokens, toolcalls, toxicity, trie, urlfilter
from attachagg.llm.queries import queries

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, th string, n long"


def vocabulary(seed, n=400):
    rnd = random.Random(seed)
    return ["".join(rnd.choice("abcdefghilmnoprstuéß") for _ in range(rnd.randint(2, 9))) for _ in range(n)]


def corpus():
    """Nulls, empty, white space, very long, exact and near copies, shared passages, repeated rows."""
    rnd = random.Random(5)
    words = vocabulary(1)
    text = lambda n: " ".join(rnd.choice(words) for _ in range(n))
    shared, base = text(60), text(120)
    out = [None, "", " \n\t ", "one", "two words", "a\x0bb\x0cc d\r\ne", text(49), text(50), shared]
    out += [f"{text(rnd.randint(0, 30))} {shared}\n{text(rnd.randint(0, 30))}" for _ in range(6)]
    out += [base] * 4
    for _ in range(8):
        ws = base.split()
        for k in rnd.sample(range(len(ws)), rnd.choice([1, 1, 2, 4])):
            ws[k] = rnd.choice(words)
        out.append(" ".join(ws))
    out += [base.upper(), "x " * 120, "na na\n" * 30, text(5000), text(5000) + " " + base, "word with spaces " + text(20), "é" * 300, "ß " * 60]
    out += [text(rnd.randint(1, 90)) for _ in range(20)]
    rows = [(7 + 3 * i, t, "en", "s", None, "clash", 1) for i, t in enumerate(out)]
    rows += [rows[8], rows[20], (None, shared, None, None, None, None, None), (None, None, None, None, None, None, None)]
    rnd.shuffle(rows)
    return rows


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(corpus(), SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def lower(t):
    return t.translate({c: c + 32 for c in range(65, 91)})


# ---------------------------------------------------------------- 2: passages


def test_repeated_passages(docs, none):
    rows = [(r[0], r[1]) for r in corpus()]
    holders = collections.defaultdict(set)
    for i, t in rows:
        ws = WORD.findall(t or "")
        for k in range(len(ws) - 49):
            if i is not None:
                holders[tuple(ws[k : k + 50])].add(i)
    want = []
    for i, t in rows:
        ws = WORD.findall(t or "")
        hit = [False] * len(ws)
        for k in range(len(ws) - 49):
            if i is not None and min(holders[tuple(ws[k : k + 50])]) < i:
                hit[k : k + 50] = [True] * 50
        kept = " ".join(w for w, h in zip(ws, hit, strict=True) if not h)
        want.append((i, len(ws), sum(hit), kept))
    got = passages.remove_repeated(docs).select("doc_id", "n_words", "n_removed", "kept").collect()
    assert sorted(map(tuple, got), key=str) == sorted(want, key=str)
    assert sum(w[2] for w in want) > 500
    assert passages.remove_repeated(none).count() == 0


def test_repeated_passages_at_several_places_of_the_first_holder(spark):
    """Document 7 has one context twice, and goes on differently; another row of its id has it once more."""
    rnd = random.Random(21)
    words = vocabulary(22, 3000)
    text = lambda n: [rnd.choice(words) for _ in range(n)]
    rows = []
    for k in range(0, 100, 10):
        p, x = text(160), text(80)
        rows.append((k + 5, " ".join(p)))
        rows.append((k + 7, " ".join([*x, *p[:120], *text(30), *x, *p[:90], *text(20)])))
        rows.append((k + 7, " ".join([*x, *p[:70], *text(20)])))
    holders = collections.defaultdict(set)
    for i, t in rows:
        ws = t.split()
        for k in range(len(ws) - 49):
            holders[tuple(ws[k : k + 50])].add(i)
    want = []
    for i, t in rows:
        ws = t.split()
        hit = set()
        for k in range(len(ws) - 49):
            if min(holders[tuple(ws[k : k + 50])]) < i:
                hit.update(range(k, k + 50))
        want.append((i, len(ws), len(hit)))
    got = passages.remove_repeated(spark.createDataFrame(rows, "doc_id long, text string")).select("doc_id", "n_words", "n_removed").collect()
    assert sorted(map(tuple, got)) == sorted(want)


def test_automaton_finds_every_occurrence():
    shard = passages.Shard()
    shard.add((1, 2, 3), 5)
    shard.add((2, 3), 9)
    shard.add((1, 2, 3), 3)
    shard.compile()
    assert sorted(shard.occurrences((0, 1, 2, 3, 1, 2, 3), 4)) == [(1, 4), (4, 7)]
    assert shard.occurrences((1, 2, 3), 3) == [] and (1, 3) in shard.occurrences((1, 2, 3), 10)


def test_smallest_of_each_window():
    rnd = np.random.default_rng(0)
    h = rnd.integers(0, 50, 200).astype(np.uint64)
    for size in (1, 2, 3, 8, 43):
        got = passages.smallest(h, size)
        assert [int(x) for x in got] == [k + int(np.argmin(h[k : k + size])) for k in range(len(h) - size + 1)]


# ---------------------------------------------------------------- 3: similarity join, graph


def shingles(t):
    ws = WORD.findall(lower(t or ""))
    return {tuple(ws[i : i + 5]) for i in range(len(ws) - 4)} if len(ws) >= 5 else {tuple(ws)} if ws else set()


def brute_components(rows):
    parent = {i: i for i, _ in rows if i is not None}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    sets = [(i, shingles(t)) for i, t in rows if i is not None]
    for (i, a), (j, b) in itertools.combinations(sets, 2):
        if a and b and 100 * len(a & b) >= 80 * len(a | b):
            x, y = find(i), find(j)
            parent[max(x, y)] = min(x, y)
    return {i: find(i) for i in parent}


@pytest.mark.parametrize("block", [jaccard.BLOCK, 150])
def test_similarity_join(docs, none, block):
    rows = [(r[0], r[1]) for r in corpus()]
    comp = brute_components(rows)
    want = sorted(((i, len(shingles(t)), comp.get(i)) for i, t in rows), key=str)
    got = jaccard.similar_components(docs, block=block).select("doc_id", "n_shingles", "component_id").collect()
    assert sorted(map(tuple, got), key=str) == want
    assert len(set(comp.values())) < len(comp) - 8
    if block > 150:
        assert jaccard.similar_components(none).count() == 0


def test_similarity_join_of_a_family_with_edits(spark):
    """Copies with growing edits link in chains; some of them only through others. Long and short sets."""
    rnd = random.Random(3)
    words = vocabulary(2, 3000)
    rows = []
    for size in (30, 110, 260):
        now = [rnd.choice(words) for _ in range(size)]
        for _ in range(25):
            now = list(now)
            for k in rnd.sample(range(size), rnd.choice([1, 1, 2])):
                now[k] = rnd.choice(words)
            rows.append((len(rows), " ".join(now)))
    rnd.shuffle(rows)
    got = {r["doc_id"]: r["component_id"] for r in jaccard.similar_components(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == brute_components(rows)


def test_similarity_join_of_long_sets_frequent_in_short_ones(spark):
    """All shingles of a long family are met often in short excerpts; only the edits are infrequent."""
    rnd = random.Random(31)
    words = vocabulary(32, 3000)
    base = [rnd.choice(words) for _ in range(220)]
    rows = []
    for k in range(len(base) - 39):
        for _ in range(70 if k in (0, len(base) - 40) else 2):
            rows.append((1000 + len(rows), " ".join([*base[k : k + 40], rnd.choice(words)])))
    for k in range(12):
        now = list(base)
        for at in rnd.sample(range(20, 200), 1 + k % 3):
            now[at] = rnd.choice(words)
        rows.append((k + 1, " ".join(now)))
    got = {r["doc_id"]: r["component_id"] for r in jaccard.similar_components(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    want = brute_components(rows)
    assert {want[k] for k in range(1, 13)} == {1}
    assert got == want


def test_similarity_join_of_two_copies_of_quoted_fragments(spark):
    """Two long near copies; 800 short documents quote fragments of all they have in common."""
    rnd = random.Random(77)
    words = vocabulary(78, 3000)
    base = [rnd.choice(words) for _ in range(300)]
    other = list(base)
    other[150] = "changed"
    rows = [(1, " ".join(base)), (2, " ".join(other))]
    for k in range(800):
        at = rnd.randrange(0, 264)
        rows.append((10 + k, " ".join([*rnd.choice([base, other])[at : at + 36], *(rnd.choice(words) for _ in range(4 + k % 9))])))
    got = {r["doc_id"]: r["component_id"] for r in jaccard.similar_components(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got[2] == 1 and got == brute_components(rows)


def test_trie_prunes_but_loses_nothing():
    rnd = random.Random(1)
    for span, least, most in ((12, 1, 10), (30, 3, 12), (400, 20, 90)):
        base = [sorted(rnd.sample(range(span), rnd.randint(least, most))) for _ in range(40)]
        sets = base + [sorted({*b, rnd.randrange(span)} - {rnd.choice(b)} or {0}) for b in base] + base[:5]
        arrays = [np.array(s, np.int64) for s in sets]
        kinds = [k % 4 for k in range(len(sets))]
        asked = trie.Queries(arrays, [1] * len(sets), span)
        got = [(m, int(q), int(n)) for m, found, common in trie.links(trie.build(arrays, kinds), asked) for q, n in zip(found, common, strict=True) if kinds[m] != 1]
        want = [(m, q, len(set(x) & set(s))) for q, s in enumerate(sets) for m, x in enumerate(sets) if 100 * len(set(x) & set(s)) >= 80 * len(set(x) | set(s)) and kinds[m] != 1]
        assert sorted(got) == sorted(want) and len(want) > 80


def test_links_of_near_copies_grow_with_their_number():
    """Near copies that are all linked with each other: links that join them, not all pairs; also over several chunks and visitors."""
    rnd = np.random.default_rng(11)
    rows = []
    for family in range(3):
        base = np.unique(rnd.integers(0, 1 << 63, 60).astype(np.uint64))
        for k in range(150):
            rows.append((1000 * family + k, 1000 * family + k, np.unique(np.append(np.delete(base, k % 60), np.uint64(7000 * family + k)))))
    for stays, late, chunk in ((rows, [], 100_000), (rows[::2], rows[1::2], 100_000), (rows, [], 2_000)):
        found = list(jaccard.tree_links(stays, itertools.chain(stays, late), chunk))
        parent = {n: n for n, _, _ in rows}

        def root(x, parent=parent):
            while parent[x] != x:
                x = parent[x]
            return x

        for a, b in found:
            parent[root(max(a, b))] = root(min(a, b))
        assert len(found) == len(rows) - 3 and len({root(n) for n in parent}) == 3
    assert len(list(jaccard.block_links(rows, iter([])))) == len(rows) - 3


def test_trie_memory_grows_with_the_sets_only():
    import tracemalloc

    rnd = np.random.default_rng(7)
    peak = {}
    for n in (7_500, 30_000):
        rows = [(k, k, np.sort(rnd.integers(0, 1 << 63, 6).astype(np.uint64))) for k in range(n)]
        rows += [(n + k, n + k, rows[k][2]) for k in range(5)]
        tracemalloc.start()
        assert len(set(jaccard.block_links(rows, iter([])))) == 5
        peak[n] = tracemalloc.get_traced_memory()[1]
        tracemalloc.stop()
    assert peak[30_000] < 5 * peak[7_500] and peak[30_000] < 120_000_000


def test_parts_lose_no_pair_of_short_sets():
    """Every two short sets at the threshold share a key, whatever their sizes and the place of the edits."""
    rnd = np.random.default_rng(17)
    for _ in range(1500):
        n = int(rnd.integers(1, jaccard.WHOLE + 1))
        a = rnd.integers(0, 1 << 63, n).astype(np.uint64)
        most = (n + n * 5 // 4) // 9
        out, extra = int(rnd.integers(0, most + 1)), int(rnd.integers(0, most + 1))
        b = np.concatenate([a[out:], rnd.integers(0, 1 << 63, extra).astype(np.uint64)])
        common = len(a) - min(out, n)
        if not len(b) or 100 * common < 80 * (n + len(b) - common):
            continue
        h = np.concatenate([np.sort(a), np.sort(b)])
        rows = np.repeat([0, 1], [n, len(b)])
        sizes = np.array([n, len(b)])
        both = [jaccard.part_keys(rows, h, sizes), jaccard.neighbour_keys(rows, h, sizes)]
        keys = [set(np.concatenate([k[r == i] for r, k in both]).tolist()) for i in (0, 1)]
        assert keys[0] & keys[1], (n, len(b), common)


def test_components_of_paths_stars_and_loops(spark):
    links = [(i, i + 1) for i in range(1, 30)] + [(100, 101 + i) for i in range(20)] + [(200, 200), (301, 300), (300, 302), (301, 302), (301, 300)]
    got = {r["node"]: r["component"] for r in graph.components(spark.createDataFrame(links, "a long, b long")).collect()}
    want = {i: 1 for i in range(1, 31)} | {100 + i: 100 for i in range(21)} | {300: 300, 301: 300, 302: 300}
    assert got == want
    assert graph.components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_components_of_few_links_are_one_task_a_round(spark, monkeypatch):
    """With 40 shuffle partitions and no broadcasts, a round has no exchange and its table one file."""
    files, plans = [], []

    def seen(df, *scratch):
        out = common.stored(df, *scratch)
        files.append(len(out.inputFiles()))
        plans.append(df._jdf.queryExecution().executedPlan().toString())
        return out

    monkeypatch.setattr(graph, "stored", seen)
    links = spark.createDataFrame([(i, i + 1) for i in range(1, 30)] + [(100, 101 + i) for i in range(20)], "a long, b long").localCheckpoint()
    want = {i: 1 for i in range(1, 31)} | {100 + i: 100 for i in range(21)}
    held = {k: spark.conf.get(k) for k in ("spark.sql.shuffle.partitions", "spark.sql.autoBroadcastJoinThreshold")}
    try:
        for k, v in zip(held, ("40", "-1"), strict=True):
            spark.conf.set(k, v)
        assert dict(graph.components(links).collect()) == want
        assert len(files) > 2 and set(files[1:]) == {1} and not [p for p in plans[1:] if "Exchange" in p]
        monkeypatch.setattr(graph, "FEW_LINKS", 0)
        assert dict(graph.components(links).collect()) == want
        assert "Exchange" in plans[-1]
    finally:
        for k, v in held.items():
            spark.conf.set(k, v)


# ---------------------------------------------------------------- 4: toxicity


def toxic_corpus(n=900):
    rnd = random.Random(9)
    words = vocabulary(4, 800)
    bad = ["zorgwit", "plunkhead", "smerdous"]
    rows, labels = [], []
    for i in range(n):
        ws = [rnd.choice(words) for _ in range(rnd.randint(20, 80))]
        y = rnd.random() < 0.25
        if y:
            for _ in range(rnd.randint(2, 5)):
                w = rnd.choice(bad)
                if rnd.random() < 0.4:  # misspelt
                    k = rnd.randrange(1, len(w) - 1)
                    w = rnd.choice([w[:k] + w[k + 1 :], w[:k] + rnd.choice("xq") + w[k + 1 :], w[:k] + w[k] + w[k:]])
                ws.insert(rnd.randrange(len(ws)), rnd.choice([w, w.upper(), w.title()]))
        rows.append((i, " ".join(ws)))
        labels.append((i, 1, int(y)))
    return rows, labels


def test_toxicity_held_out(spark, none):
    rows, labels = toxic_corpus()
    docs, marks = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    model = toxicity.train(docs, marks)
    got = {r["doc_id"]: r for r in toxicity.score(docs, model).collect()}
    truth = {i: y for i, _, y in labels}
    assert all(r["held_out"] == (zlib.crc32(str(i).encode()) % 3 == 1) and r["predicted"] == int(r["score"] >= 0.7) and 0 <= r["score"] <= 1 for i, r in got.items())
    held = [i for i, r in got.items() if r["held_out"]]
    right = [got[i]["predicted"] == truth[i] for i in held]
    assert len(held) > 200 and sum(right) / len(right) > 0.97
    odd = spark.createDataFrame([(1, None), (2, ""), (None, "zorgwit plunkhead"), (3, "x" * 100_000)], "doc_id long, text string")
    out = {r["doc_id"]: r["score"] for r in toxicity.score(odd, model).collect()}
    assert out[1] == out[2] == out[3] < 0.2 and out[None] > 0.7
    assert toxicity.score(none, model).count() == 0
    assert toxicity.train(docs, marks.where("false")) is None and {r["score"] for r in toxicity.score(odd, None).collect()} == {0.0}


def test_held_out_labels_are_never_read(spark):
    rows, labels = toxic_corpus(300)
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    flipped = [(i, q, 1 - y if zlib.crc32(str(i).encode()) % 3 == 1 else y) for i, q, y in labels]
    one, two = (toxicity.train(docs, spark.createDataFrame(x, "doc_id long, quality int, toxic int")) for x in (labels, flipped))
    assert one.lexicon == two.lexicon and np.allclose(one.weights, two.weights)


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a):
        new = [i + 1]
        for j, y in enumerate(b):
            new.append(min(new[j] + 1, row[j + 1] + 1, row[j] + (x != y)))
        row = new
    return row[-1]


def test_automaton_equals_edit_distance():
    entries = {"idiot": 1.0, "worthless": 0.9, "scum": 1.0, "lowei*": 0.8, "pathetic": 1.0}
    lex = toxicity.Lexicon(entries)
    rnd = random.Random(2)
    words = ["idiot", "scum", "lowei", "loweisch", "lowe", "scums"]
    for e in entries:
        w = e.rstrip("*")
        words += [w[:k] + w[k + 1 :] for k in range(len(w))] + [w[:k] + rnd.choice("abz") + w[k:] for k in range(len(w) + 1)] + [w[:k] + "q" + w[k + 1 :] for k in range(len(w))]
    words += ["".join(rnd.choice("idotscumwrhles") for _ in range(rnd.randint(3, 10))) for _ in range(3000)]
    got = lex.find(set(words))
    for w in set(words):
        near = []
        for e in entries:
            letters = e.rstrip("*")
            d = min(distance(letters, w[:n]) for n in range(len(w) + 1)) if e[-1] == "*" else distance(letters, w)
            if d <= toxicity.allowed(e):
                near.append((d, -entries[e], e))
        assert got.get(w) == ((min(near)[2], min(near)[0]) if near and len(w) >= 3 else None), w


def test_quotation_is_told_from_abuse():
    lex = toxicity.Lexicon({"idiot": 1.0})
    abuse, quoted = toxicity.features("you are an idiot my friend", lex), toxicity.features('the film "an idiot abroad" is long', lex)
    report = toxicity.features("they called him an idiot there", lex)
    assert abuse[0] > 0 == abuse[2] and quoted[0] == 0 < quoted[2] and report[0] == 0 < report[2]


# ---------------------------------------------------------------- 5: quality


def quality_brute(t):
    t = t or ""
    ws = WORD.findall(t)
    count = collections.Counter(tuple(ws[i : i + 8]) for i in range(len(ws) - 7))
    hit = set()
    for i in range(len(ws) - 7):
        if count[tuple(ws[i : i + 8])] > 1:
            hit.update(range(i, i + 8))
    seen, dup = set(), 0
    for line in t.split("\n"):
        if WORD.search(line):
            dup += line in seen
            seen.add(line)
    return len(ws), sum(map(len, ws)), sum(c in "#*$%&|<>" for c in t), dup, len(hit), len(ws) < 20 or 100 * len(hit) > 30 * len(ws)


def test_quality_base_and_verdict(spark, docs, none):
    from attachagg.llm.common import stored

    got = quality.judged(stored(quality.measured(docs))).select("doc_id", *quality.BASE, "base_failed", "kept").collect()
    assert sorted((tuple(r)[:7] for r in got), key=str) == sorted(((r[0], *quality_brute(r[1])) for r in corpus()), key=str)
    assert not any(r["kept"] and r["base_failed"] for r in got)
    assert quality.judged(stored(quality.measured(none))).count() == 0
    rnd = random.Random(1)
    plain = [" ".join(rnd.choice(["the", "of", "and", "to", *vocabulary(3)]) for _ in range(200)) for _ in range(30)]
    junk = [" ".join(f"{w.upper()}$$$###" for w in t.split()) for t in plain[:3]]
    rows = [(i, t, "en") for i, t in enumerate(plain + junk)]
    out = {r["doc_id"]: r["kept"] for r in quality.judged(stored(quality.measured(spark.createDataFrame(rows, "doc_id long, text string, lang string")))).collect()}
    assert all(out[i] for i in range(30)) and not any(out[i] for i in range(30, 33))


def distance_brute(p, q):
    p, q = [x / max(sum(p), 1) for x in p], [x / max(sum(q), 1) for x in q]
    m = [(x + y) / 2 for x, y in zip(p, q)]
    half = [sum(x * math.log2(x / y) for x, y in zip(side, m) if x > 0) for side in (p, q)]
    return math.sqrt(max(0.0, sum(half) / 2))


def test_quality_learns_the_words_of_each_language(spark):
    from attachagg.llm.common import stored

    rnd, top = random.Random(4), 5
    rows = []
    for lang, words in (("aa", [f"a{i}" for i in range(12)]), (None, [f"b{i}" for i in range(12)]), ("cc", ["x", "y"]), ("dd", ["y", "z"])):
        weights = [2.0**-i for i in range(len(words))]
        for k in range(40 if lang != "dd" else 9):
            own = words if k % 10 else [f"{w}q" for w in words]
            rows.append((len(rows), " ".join(f"{w.upper() if k % 3 else w}" + ("" if k % 7 else "9") for w in rnd.choices(own, weights, k=60 + k)), lang))
    rows += [(900, None, "aa"), (901, "", None), (902, "too short", "zz")]
    found = stored(quality.measured(spark.createDataFrame(rows, "doc_id long, text string, lang string"), max_langs=3, top=top))
    got = {r["doc_id"]: r for r in quality.judged(found).collect()}
    # Languages beyond the three most frequent share one list and one sum.
    sizes = collections.Counter(lang or "" for _, _, lang in rows)
    own = {x for x, _ in sorted(sizes.items(), key=lambda x: (-x[1], x[0]))[:3]}
    group = {i: (lang or "") if (lang or "") in own else quality.OTHER for i, _, lang in rows}
    counted = collections.defaultdict(collections.Counter)
    for i, t, _ in rows:
        counted[group[i]].update((t or "").lower().split())
    lists = {}
    for g, c in counted.items():
        ranked = c.most_common()
        assert len(ranked) <= top or ranked[top - 1][1] > ranked[top][1]
        lists[g] = [w for w, _ in ranked[:top]]
    hist = {}
    for i, t, _ in rows:
        ws = (t or "").lower().split()
        hist[i] = [sum(w == x for w in ws) for x in lists[group[i]]] + [sum(w not in lists[group[i]] for w in ws)]
    for i, t, _ in rows:
        refs = [hist[j] for j, _, _ in rows if group[j] == group[i] and not got[j]["base_failed"]]
        total = [sum(r[k] for r in refs) for k in range(len(hist[i]))] if refs else hist[i]
        want = distance_brute(hist[i], total) if sum(hist[i]) and refs else 0.0
        assert got[i]["word_distance"] == pytest.approx(want, abs=1e-9)
        far = (want > quality.MAX_WORD_DISTANCE[0] + quality.MAX_WORD_DISTANCE[1] / math.sqrt(len((t or "").split()) or 1) and len((t or "").split()) >= quality.MIN_WORDS) or (
            got[i]["class_distance"] > quality.MAX_CLASS_DISTANCE and got[i]["word_chars"] >= quality.MIN_CHARS
        )
        assert got[i]["kept"] == (not got[i]["base_failed"] and not far)
    assert {got[i]["kept"] for i, t, _ in rows if not got[i]["base_failed"]} == {True, False}


def test_js_distance():
    p = np.array([[1.0, 0.0], [0.0, 1.0], [1.0, 1.0], [0.0, 0.0]])
    assert np.allclose(quality.js_distance(p, np.array([1.0, 0.0])), [0, 1, 0.5579230452841438, 0])


# ---------------------------------------------------------------- 6, 7: tokens


ODD = ["a\x1cb  c", "x<|endoftext|>y z", "I'm  don't\n\n a b", "²½ 3٣", "中文 字", "   ", " \n x", "é́ a", "a\u0085 b", "don'T'S 's", "ǅ İ ΑΣ ÀÉß", "a<|startoftext|> b", "x y\tz", "trail \n", "\n", "a b  c"]


def test_token_counts_equal_the_library(spark, docs, none):
    from tokenizers import Tokenizer

    rows = [(r[0], r[1]) for r in corpus()] + [(1000 + i, t) for i, t in enumerate(ODD)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    lib = Tokenizer.from_file(tokens.default_path())
    want = [(i, len((t or "").encode()), n := len(lib.encode(t or "", add_special_tokens=False)), n > 512) for i, t in rows]
    assert sorted(map(tuple, tokens.count_tokens(df).collect()), key=str) == sorted(want, key=str)
    assert sorted(map(tuple, tokens.count_tokens(df, rows=0).collect()), key=str) == sorted(want, key=str)
    assert tokens.count_tokens(none).count() == 0 and tokens.count_tokens(docs).count() == docs.count()


def test_packing_round_trip(spark, none):
    from tokenizers import Tokenizer

    from attachagg.llm.common import stored

    rows = [(r[0], r[1]) for r in corpus()] + [(1000 + i, t) for i, t in enumerate(ODD)]
    lib = Tokenizer.from_file(packing.default_path())
    pieces = stored(packing.tokenised(spark.createDataFrame(rows, "doc_id long, text string")))
    want = []
    for i, t in rows:
        ids = [*lib.encode(t or "", add_special_tokens=False).ids, 0]
        for k, at in enumerate(range(0, len(ids), 2048)):
            own = ids[at : at + 2048]
            want.append((i, k, at, len(own), zlib.crc32(np.array(own, "<u4").tobytes())))
    got = packing.pack(pieces).collect()
    assert sorted((tuple(r)[:5] for r in got), key=str) == sorted(want, key=str)
    by = collections.defaultdict(list)
    for r in got:
        by[r["sequence_id"]].append((r["offset"], r["length"]))
    for places in by.values():
        end = 0
        for offset, length in sorted(places):
            assert offset == end
            end += length
        assert end <= 2048
    total = sum(w[3] for w in want)
    assert len(by) <= -(-total // 2048) + 1
    assert packing.pack(stored(packing.tokenised(none))).count() == 0


@pytest.mark.parametrize("seed", range(4))
def test_plan_places_every_piece_once(seed):
    rnd = np.random.default_rng(seed)
    sizes = np.minimum(100, rnd.geometric(0.05, 500))
    counts = collections.Counter(sizes.tolist())
    plan = packing.best_two_fit(counts, 100)
    length = np.repeat(list(counts), list(counts.values()))
    rank = np.concatenate([np.arange(n) for n in counts.values()])
    s, o = plan.place(length, rank)
    room = np.zeros((plan.n_sequences, 100), int)
    for a, b, n in zip(s, o, length, strict=True):
        room[a, b : b + n] += 1
    assert room.max() == 1 and (np.diff(room, axis=1) <= 0).all()
    assert plan.n_sequences <= -(-int(sizes.sum()) // 100) + 3


def test_two_replace_the_smallest():
    """60 + 30 leaves 10; 22 + 18 fill the 40 left by taking out the 30."""
    plan = packing.best_two_fit({60: 1, 30: 1, 22: 1, 18: 1}, 100)
    s, _ = plan.place(np.array([60, 22, 18, 30]), np.zeros(4, int))
    assert s.tolist() == [0, 0, 0, 1]


# ---------------------------------------------------------------- 8: decontamination


BENCH_WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def contamination_brute(docs, items):
    wins = {}
    for i, t in items:
        if i is None:
            continue
        ws = BENCH_WORD.findall(lower(t or ""))
        n = min(10, len(ws))
        for k in range(len(ws) - n + 1 if ws else 0):
            wins.setdefault(tuple(ws[k : k + n]), set()).add(i)
    out = []
    for d, t in docs:
        ws = BENCH_WORD.findall(lower(t or ""))
        hit, found = set(), set()
        for n in {len(w) for w in wins}:
            for k in range(len(ws) - n + 1):
                if own := wins.get(tuple(ws[k : k + n])):
                    hit.update(range(k, k + n))
                    found |= own
        out.append((d, len(ws), len(hit), len(found), hashlib.sha256(",".join(sorted(map(str, found))).encode()).hexdigest(), bool(hit)))
    return sorted(out, key=str)


@pytest.mark.parametrize("block_bytes", [decontaminate.BLOCK_BYTES, 700])
def test_decontamination(spark, docs, none, block_bytes):
    rows = [(r[0], r[1]) for r in corpus()]
    rnd = random.Random(4)
    long_ = [t for _, t in rows if t and len(t.split()) > 40]
    items = [(1, None), (2, ""), (None, long_[0]), (10, "two-WORDS"), (3, "absent phrase of words that no text has at all really none"), (9, "one"), (11, "one")]
    items += [(20 + i, " ".join(rnd.choice(long_).split()[5:23]).upper() + ".") for i in range(8)]
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = decontaminate.digest(decontaminate.find_contamination(docs, bench, block_bytes=block_bytes)).collect()
    assert sorted(map(tuple, got), key=str) == contamination_brute(rows, items)
    if block_bytes > 700:
        assert decontaminate.find_contamination(none, bench).count() == 0
        assert {r["n_hit"] for r in decontaminate.digest(decontaminate.find_contamination(docs, bench.where("false"))).collect()} == {0}


def test_proximity_matches(spark):
    docs = spark.createDataFrame([(1, "alpha beta gamma delta"), (2, "alpha beta so gamma delta"), (3, "alpha x x x x beta gamma delta"), (4, "delta gamma beta alpha")], "doc_id long, text string")
    bench = spark.createDataFrame([(5, "alpha beta gamma delta")], "item_id long, text string")
    for slop, want in ((0, {1}), (1, {1, 2})):
        got = decontaminate.find_contamination(docs, bench, slop=slop).where(F.size("item_ids") > 0)
        assert {r["doc_id"] for r in got.collect()} == want


# ---------------------------------------------------------------- 9: lines


def test_fuzzy_lines(spark, none):
    rnd = random.Random(8)
    words = vocabulary(6)
    line = lambda n: " ".join(rnd.choice(words) for _ in range(n))
    a, b, c = line(40), line(30).replace("ß", "s"), line(9)  # upper case of ß is two letters
    near = a.split()
    near[7] = "changed"
    rows = [
        (3, f"{a}\n{line(20)}\nshort"), (5, f"{line(20)}\n{' '.join(near)}\nshort"), (9, f"{b}\n{b}\n  {b.upper()} "), (11, c), (12, c), (13, None), (14, ""), (None, a), (15, "\n\n"), (12, c),
        (16, line(3000)), (17, b[::-1]),
    ]
    docs = spark.createDataFrame([(*r, "clash") for r in rows], "doc_id long, text string, ln string")
    got = sorted((r["doc_id"], r["ln"]) for r in lines.repeated_lines(docs).collect())
    assert got == [(5, 1), (9, 1), (9, 2), (12, 0)]
    out = {(r["doc_id"], r["text"]) for r in lines.without_lines(docs, lines.repeated_lines(docs)).collect()}
    assert (9, b) in out and (12, "") in out and (None, a) in out and (14, "") in out and (13, None) in out
    assert lines.repeated_lines(none).count() == 0


def test_fuzzy_lines_recall_against_brute_force(spark):
    rnd = random.Random(12)
    words = vocabulary(7, 2000)
    base = [" ".join(rnd.choice(words) for _ in range(30)) for _ in range(60)]
    rows = []
    for t in base:
        for _ in range(3):
            ws = t.split()
            for k in rnd.sample(range(30), rnd.choice([0, 1, 2, 3])):
                ws[k] = rnd.choice(words)
            rows.append((len(rows), " ".join(ws)))
    grams = [{t[i : i + 5] for i in range(len(t) - 4)} for _, t in rows]
    want = {(i, j) for i, j in itertools.combinations(range(len(rows)), 2) if 100 * len(grams[i] & grams[j]) >= 80 * len(grams[i] | grams[j])}
    parent = list(range(len(rows)))
    for i, j in sorted(want):
        x, y = (next(k for k in iter(lambda z=z: z, None) if True) for z in (i, j))
        while parent[x] != x:
            x = parent[x]
        while parent[y] != y:
            y = parent[y]
        parent[max(x, y)] = min(x, y)
    gone = {i for i in range(len(rows)) if parent[i] != i}
    got = {r["doc_id"] for r in lines.repeated_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got <= gone and len(got) >= 0.97 * len(gone) > 50


def test_fuzzy_lines_of_one_template(spark):
    """Lines of a template differ in their values by too much; each has one near copy, which no head of a band stands for."""
    rnd = random.Random(51)
    letters = "abcdefghijklmnopqrstuvwxyz"
    value = lambda n: "".join(rnd.choice(letters) for _ in range(n))
    frame = "the records of this office show that the person named below has paid all the dues of the year in full and has no further claims "
    rows = []
    for k in range(300):
        line = frame + value(18)
        rows += [(2 * k, line), (2 * k + 1, line + value(4))]
    got = sorted(r["doc_id"] for r in lines.repeated_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    grams = [{t[i : i + 5] for i in range(len(t) - 4)} for _, t in rows]
    parent = list(range(len(rows)))
    for i, j in itertools.combinations(range(len(rows)), 2):
        if 100 * len(grams[i] & grams[j]) >= 80 * len(grams[i] | grams[j]):
            x, y = parent[i], parent[j]
            parent = [min(x, y) if p in (x, y) else p for p in parent]
    want = [i for i, p in enumerate(parent) if p != i]
    assert 250 < len(want) < 350
    assert set(got) <= set(want) and len(got) >= 0.99 * len(want)


def test_undecided_lines_of_a_large_family_make_no_square_of_links(spark):
    """Lines that heads left undecided join their family by a link each, not by one for each two of them."""
    rnd = random.Random(77)
    template = "".join(rnd.choice("abcdefghijklmnopqrstuvwxyz ") for _ in range(300)).strip()
    rows = []
    for k in range(200):
        line = list(template)
        for at in rnd.sample(range(10, len(line) - 10), 2 + k % 3):
            line[at] = rnd.choice("0123456789")
        rows.append((k, "".join(line)))
    grams = [{t[i : i + 5] for i in range(len(t) - 4)} for _, t in rows]
    alike = {(i, j) for i, j in itertools.combinations(range(200), 2) if 100 * len(grams[i] & grams[j]) >= 80 * len(grams[i] | grams[j])}
    texts = spark.createDataFrame(rows, "node long, line string").localCheckpoint()
    # One band of all; half of them are one component already.
    members = texts.select(F.lit(7).cast("long").alias("band"), "node", F.lit(202).cast("long").alias("k"), F.lit(-1).cast("long").alias("lo"), F.lit(999).cast("long").alias("hi"))
    links = spark.createDataFrame([(0, k) for k in range(1, 100)], "a long, b long")
    got, found = lines.late_links(members, links, texts, common.Scratch(spark))
    new = {frozenset(r) for r in got.collect()} - {frozenset((0, k)) for k in range(1, 100)}
    assert len({(i, j) for i, j in alike if i < 100 <= j}) > 2000 and len(new) <= 100
    leaders = dict(found.collect())
    want = {k: 0 for k in range(100)}
    while more := {k for k in range(100, 200) if k not in want and any((i, j) in alike and (i == k and j in want or j == k and i in want) for i, j in alike)}:
        want |= dict.fromkeys(more, 0)
    assert {k for k, c in leaders.items() if c == 0} == {*want} and len(want) > 150


def test_fuzzy_lines_around_eight_words(spark):
    """A space more or less makes no other kind of signature; nor does a letter."""
    rnd = random.Random(52)
    words = vocabulary(53, 2000)
    rows, want = [], []
    for n in (6, 7, 8, 9):
        for _ in range(60):
            line = " ".join(rnd.choice(words) + rnd.choice(words) for _ in range(n))
            at = rnd.randrange(1, len(line) - 1)
            other = line[:at] + rnd.choice(["  ", " ", "x"]) + line[at:]
            one, two = ({t[i : i + 5] for i in range(len(t) - 4)} for t in (line, other))
            if 100 * len(one & two) >= 80 * len(one | two):
                rows += [(len(rows), line), (len(rows) + 1, other)]
                want.append(len(rows) - 1)
    got = {r["doc_id"] for r in lines.repeated_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got <= set(want) and len(got) >= 0.98 * len(want) > 150


def test_fuzzy_lines_leave_no_tables_of_bands_and_no_shuffle_files(spark):
    sc = spark.sparkContext
    rows = [(k, "\n".join(f"line {k % 7 + j} of a document that others have too, number {j}" for j in range(5))) for k in range(40)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    folder = common.shared_dir(spark).removeprefix("file:")
    blocks = sc._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()

    def shuffled():
        files = blocks.getAllFiles()
        return {f for k in range(files.size()) if (f := files.apply(k).getName()).startswith("shuffle_")}

    before, old = set(os.listdir(folder)), shuffled()
    gone = lines.repeated_lines(docs)
    new = [t for t in set(os.listdir(folder)) - before if not t.startswith(".")]
    held = [c for t in new for c in spark.read.parquet(f"{folder}/{t}").columns]
    assert held and not {"h1", "bands", "band", "line"} & set(held)
    for _ in range(50):  # Spark deletes them a little later
        if shuffled() <= old:
            break
        time.sleep(0.2)
    assert shuffled() <= old
    assert gone.count() > 100 and spark.conf.get("spark.sql.classic.shuffleDependency.fileCleanup.enabled") == "false"


def test_fuzzy_lines_drop_the_table_of_all_lines_before_the_late_step(spark, monkeypatch):
    rows = [(k, "\n".join([f"line {k % 7} of a document that others have too", f"{k * k * 7919} stands alone {k * 104729}"])) for k in range(40)]
    folder, held, late = common.shared_dir(spark).removeprefix("file:"), [], lines.late_links
    before = set(os.listdir(folder))

    def seen(*args):
        new = [t for t in set(os.listdir(folder)) - before if not t.startswith(".")]
        held.append({c for t in new for c in spark.read.parquet(f"{folder}/{t}").columns})
        return late(*args)

    monkeypatch.setattr(lines, "late_links", seen)
    gone = {(r["doc_id"], r["ln"]) for r in lines.repeated_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert len(held) == 1 and "line" in held[0] and not {"h1", "at"} & held[0]
    assert {(k, 0) for k in range(7, 40)} <= gone


def test_short_lines_that_repeat(spark):
    rows = [(1, "released under the mit license.\nhome | about"), (2, "Released under the MIT license.\nhome | about"), (3, "short"), (4, "short")]
    got = {(r["doc_id"], r["ln"]) for r in lines.repeated_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {(2, 0), (2, 1)}


def test_fuzzy_lines_run_without_python(spark, sf, monkeypatch):
    plans = []

    def seen(df, *scratch):
        plans.append(df._jdf.queryExecution().executedPlan().toString())
        return common.stored(df, *scratch)

    for module in (lines, graph):
        monkeypatch.setattr(module, "stored", seen)
    out = lines.op9_fuzzy_lines(spark, sf)
    plans.append(out._jdf.queryExecution().executedPlan().toString())
    assert len(plans) > 10 and not [p for p in plans if re.search("Python|Pandas|InArrow", p)]


def test_fuzzy_lines_that_repeat_themselves(spark):
    """Lines with a few runs only, however long, and characters of two and four bytes."""
    rnd = random.Random(54)
    kinds = ["ab cd ef gh ", "=-", "жук и рак ", "\U0001f600\U0001f601 \U0001f602"]
    rows = []
    for k, unit in enumerate(kinds):
        line = unit * 400 + "".join(rnd.choice("xyz") for _ in range(3))
        rows += [(3 * k, line), (3 * k + 1, line[len(unit) :]), (3 * k + 2, unit[::-1] * 200 + "other than these")]
    got = {r["doc_id"] for r in lines.repeated_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    grams = [{t[i : i + 5] for i in range(len(t) - 4)} for _, t in rows]
    want = {j for i, j in itertools.combinations(range(len(rows)), 2) if 100 * len(grams[i] & grams[j]) >= 80 * len(grams[i] | grams[j])}
    assert got == want >= {1, 4, 7, 10}


def test_marks_rule_out_no_similar_pair(spark):
    rnd = random.Random(55)
    rows = []
    for k in range(300):
        line = "".join(rnd.choice("abcd \U0001f600é") for _ in range(rnd.randint(10, 300)))
        other = list(line)
        for at in rnd.sample(range(len(line)), rnd.randint(0, len(line) // 20)):
            other[at] = rnd.choice("abcdx")
        rows += [(2 * k, line), (2 * k + 1, "".join(other))]
    grams = [{t[i : i + 5] for i in range(len(t) - 4)} for _, t in rows]
    texts = spark.createDataFrame(rows, "node long, line string")
    marks = lines.marked(texts).localCheckpoint()
    assert {r["node"]: r["n"] for r in marks.collect()} == {k: len(g) for k, g in enumerate(grams)}
    pairs = spark.createDataFrame([(2 * k, 2 * k + 1) for k in range(300)] + [(2 * k, 2 * k + 2) for k in range(299)], "a long, b long")
    want = {(a, b) for a, b in pairs.collect() if 100 * len(grams[a] & grams[b]) >= 80 * len(grams[a] | grams[b])}
    some = {(r["a"], r["b"]) for r in lines.possible(pairs, marks).collect()}
    assert 50 < len(want) < 290 and want <= some and len(some) < 400
    assert {tuple(r) for r in lines.compared(lines.possible(pairs, marks), texts).collect()} == want


# ---------------------------------------------------------------- 1: tool calls


def test_tool_calls(spark):
    calls = [
        (1, "a", 1, "search", '{"query": "x", "limit": 3}', []), (1, "b", 2, "fetch", '{"source": "s"}', ["a", "zz"]), (1, "c", 3, "calculate", '{"limit": "no", "other": "1"}', ["b", "a", "a"]),
        (1, "d", 4, "unknown", None, ["e"]), (1, "e", 5, "search", "[1]", ["d"]), (1, "f", 6, "search", None, ["d"]), (2, "a", 1, "search", '{"query":"é\\"q"}', None),
        (2, "a", 1, "search", '{"query":"é\\"q"}', None), (None, "a", 1, "search", "{}", []), (1, None, 1, "search", "{}", []),
    ]
    results = [(1, "a", 2, "ok"), (1, "a", 3, "also"), (2, "a", 2, None), (3, "gone", 9, "orphan"), (None, "a", 1, "x")]
    c = spark.createDataFrame(calls, "conv_id long, call_id string, turn long, tool string, arguments string, needs array<string>")
    r = spark.createDataFrame(results, "conv_id long, call_id string, turn long, content string")
    s = spark.createDataFrame(toolcalls.SCHEMAS, toolcalls.SCHEMA_TYPE)
    got = {(x["conv_id"], x["call_id"]): x for x in toolcalls.link_calls(c, r, s).collect()}
    assert len(got) == 8
    level = {k: x["level"] for k, x in got.items()}
    assert level == {(1, "a"): 0, (1, "b"): 1, (1, "c"): 2, (1, "d"): None, (1, "e"): None, (1, "f"): None, (2, "a"): 0, (3, "gone"): None}
    assert {k[1]: x["errors"] for k, x in got.items() if k[0] == 1} == {"a": "", "b": "missing:limit", "c": "type:limit,unknown:other", "d": "unknown_tool", "e": "not_an_object", "f": "missing:query"}
    assert got[1, "b"]["n_missing"] == 1 and got[1, "a"]["n_results"] == 2 and got[2, "a"]["n_calls"] == 2 and got[3, "gone"]["tool"] is None
    assert got[1, "a"]["call_json"] == '{"arguments":{"limit":3,"query":"x"},"id":"a","name":"search","result":"also"}'
    assert json.loads(got[2, "a"]["call_json"])["arguments"] == {"query": 'é"q'}
    assert toolcalls.link_calls(c.where("false"), r.where("false"), s).count() == 0


def test_arguments_keep_their_types(spark):
    """Every JSON type against every schema type; canonical JSON is that of Python with sorted keys."""
    good = {"integer": [5, -3, 2.0], "number": [1.5, 7, 1e300], "boolean": [True], "string": ["5", "", "é"], "array": [[], [1, [2]]], "object": [{}, {"b": {"z": None, "a": [True]}, "a": 1}], "null": [None]}
    values = [v for vs in good.values() for v in vs]
    fits = {t: [v for k in ({t, "integer"} if t == "number" else {t}) for v in good[k]] for t in good}
    fits["integer"] += [7]
    schemas = [(t, "v", t, True, None) for t in good] + [("listed", "v", "string", True, ['"5"', '"é"'])]
    calls, want = [], {}
    for t in [*good, "listed"]:
        for k, v in enumerate(values):
            calls.append((1, f"{t}{k}", 1, t, json.dumps({"w": 0, "v": v} if k == 0 else {"v": v}, indent=1), []))
            ok = v in ("5", "é") and isinstance(v, str) if t == "listed" else any(v == x and type(v) is type(x) for x in fits[t])
            word = "enum" if t == "listed" and isinstance(v, str) else "type"
            want[f"{t}{k}"] = ([] if ok else [f"{word}:v"]) + (["unknown:w"] if k == 0 else []), v
    c = spark.createDataFrame(calls, "conv_id long, call_id string, turn long, tool string, arguments string, needs array<string>")
    s = spark.createDataFrame(schemas, toolcalls.SCHEMA_TYPE)
    got = {x["call_id"]: x for x in toolcalls.link_calls(c, spark.createDataFrame([], "conv_id long, call_id string, turn long, content string"), s).collect()}
    for k, (errors, v) in want.items():
        assert got[k]["errors"] == ",".join(errors), (k, v)
        told = json.loads(got[k]["call_json"])["arguments"]["v"]
        assert told == v and (isinstance(told, bool) == isinstance(v, bool)) and (isinstance(told, str) == isinstance(v, str))
    assert '"arguments":{"v":{"a":1,"b":{"a":[true],"z":null}}}' in got[f"object{values.index({'b': {'z': None, 'a': [True]}, 'a': 1})}"]["call_json"]


def brute_levels(needs):
    """Levels of calls whose needs are all met in some order; none on or behind a cycle."""
    level, waiting = {}, dict(needs)
    while ready := {c: max((level[p] + 1 for p in ps if p in needs), default=0) for c, ps in waiting.items() if all(p in level for p in ps if p in needs)}:
        level |= ready
        waiting = {c: ps for c, ps in waiting.items() if c not in ready}
    return {c: level.get(c) for c in needs}


def leveled(spark, needs, turns):
    rows = [(1, c, turns.get(c), ps) for c, ps in needs.items()]
    return {r["call_id"]: r["level"] for r in toolcalls.levels(spark.createDataFrame(rows, "conv_id long, call_id string, turn long, needs array<string>")).collect()}


def test_long_chains_of_calls_take_few_rounds(spark, monkeypatch):
    made = []

    def counted(df):
        made.append(1)
        assert len(made) < 90
        return stored(df)

    stored = toolcalls.stored
    monkeypatch.setattr(toolcalls, "stored", counted)
    rnd = random.Random(41)
    needs = {f"c{t}": [f"c{t - d}" for d in ((2, 4) if rnd.random() < 0.8 else (2,)) if t >= d] for t in range(2500)}
    turns = {f"c{t}": t for t in range(2500)}
    needs |= {"x": ["z"], "y": ["x", "c9"], "z": ["y"], "behind": ["x", "c2400"], "self": ["self"]}
    assert leveled(spark, needs, turns) == brute_levels(needs)


def test_levels_of_random_graphs(spark):
    rnd = random.Random(42)
    for cyclic in (False, True):
        needs = {f"n{k}": [f"n{j}" for j in rnd.sample(range(60 if cyclic and rnd.random() < 0.1 else k + 1), min(k + 1, rnd.randint(0, 3))) if cyclic or j != k] for k in range(60)}
        turns = {f"n{k}": rnd.choice([k, k, rnd.randrange(60), None]) for k in range(60)}
        want = brute_levels(needs)
        assert max(v for v in want.values() if v is not None) > 1
        assert leveled(spark, needs, turns) == want


# ---------------------------------------------------------------- 10: URL lists


def test_temporal_lists(spark):
    log = [("l", "bad.org", "add", "2024-01-05"), ("l", "bad.org", "remove", "2024-02-01"), ("l", "bad.org", "remove", "2024-02-01"), ("l", "BAD.org", "add", "2024-03-01"), ("m", "x.bad.org", "add", "2024-01-01"), ("m", None, "add", "2024-01-01"), ("l", "bad.org", "add", None)]
    caps = [(1, "http://x.bad.org/a", "2024-01-04"), (2, "http://bad.org", "2024-01-05"), (3, "https://u@y.Bad.org.:80/?q", "2024-01-31"), (4, "http://bad.org/", "2024-02-01"), (5, "http://bad.org/", "2024-03-01"), (6, None, "2024-01-10"), (7, "nonsense", "2024-01-10"), (8, "http://x.bad.org/", None), (9, "http://notbad.org/", "2024-01-10"), (10, "http://x.bad.org/b", "2024-01-20"), (10, "http://x.bad.org/b", "2024-01-20")]
    df = spark.createDataFrame([(*c, "clash") for c in caps], "page_id long, url string, fetched_at string, list string")
    got = {r["page_id"]: (r["blocked"], r["rule"], r["lists"], r["n_active"]) for r in urlfilter.evaluate(df, spark.createDataFrame(log, "list string, pattern string, action string, at string")).collect()}
    assert got[1] == (True, "x.bad.org", "m", 1) and got[2] == (True, "bad.org", "l", 1) and got[3] == (True, "bad.org", "l", 1)
    assert [got[i][0] for i in (4, 5, 6, 7, 8, 9)] == [False, True, False, False, False, False]
    assert got[10] == (True, "x.bad.org", "l,m", 2)
    empty = spark.createDataFrame([], "list string, pattern string, action string, at string")
    assert not any(r["blocked"] for r in urlfilter.evaluate(df, empty).collect())


def test_temporal_lists_within_a_day(spark):
    log = [("l", "bad.org", "add", "2024-01-05 08:00:00"), ("l", "bad.org", "remove", "2024-01-05 20:00:00"), ("l", "tie.org", "remove", "2024-01-05 08:00:00"), ("l", "tie.org", "add", "2024-01-05 08:00:00")]
    at = ["2024-01-05 07:59:59", "2024-01-05 08:00:00", "2024-01-05 19:59:59", "2024-01-05 20:00:00", "2024-01-06 00:00:00"]
    caps = spark.createDataFrame([(k, "http://bad.org/", t) for k, t in enumerate(at)] + [(9, "http://tie.org/", at[1])], "page_id long, url string, fetched_at string")
    marks = spark.createDataFrame(log, "list string, pattern string, action string, at string")
    for kind in ("string", "timestamp", "timestamp_ntz"):
        out = urlfilter.evaluate(caps.withColumn("fetched_at", F.col("fetched_at").cast(kind)), marks.withColumn("at", F.col("at").cast(kind)))
        assert {r["page_id"]: r["blocked"] for r in out.collect()} == {0: False, 1: True, 2: True, 3: False, 4: False, 9: True}
    days = urlfilter.evaluate(caps.withColumn("fetched_at", F.col("fetched_at").cast("date")), marks)
    assert dict(days.dtypes)["fetched_at"] == "date"


# ---------------------------------------------------------------- all queries, pipeline


@pytest.mark.parametrize("name", ["op1_tool_calls", "op10_temporal_lists"])
def test_queries_equal_sql(spark, sf, name):
    import duckdb

    from attachagg.llm.queries import oracle_sql

    con = duckdb.connect()
    for t in ("conversations", "pages"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df = queries()[name](spark, sf)
    cols = sorted(df.columns)
    made = con.execute(oracle_sql()[name])
    at = [[d[0] for d in made.description].index(c) for c in cols]
    assert sorted((tuple(r) for r in df.select(*cols).collect()), key=str) == sorted((tuple(r[i] for i in at) for r in made.fetchall()), key=str)


def test_native_plans_hold_no_python(spark, sf):
    for name in ("op1_tool_calls", "op10_temporal_lists"):  # op9 hashes and compares on Arrow batches, see the README
        text = queries()[name](spark, sf)._jdf.queryExecution().executedPlan().toString()
        assert not re.search("Python|Pandas|InArrow", text), name


def test_pipeline_stages(spark, sf, docs, none, tmp_path):
    import corpus_pipeline

    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["toxicity", "line_dedup", "ngram_jaccard", "decontamination", "packing"]
    base = spark.read.parquet(f"{sf}/documents.parquet")
    packed = corpus_pipeline.run(spark, sf)
    kept = packed.select("doc_id").distinct().count()
    assert 0 < kept < base.count()
    for given in (docs.select("doc_id", "text", "lang", "source", "n_chars"), none.select("doc_id", "text", "lang", "source", "n_chars")):
        for name, stage in corpus_pipeline.STAGES[1:]:
            out = stage(spark, given, sf)
            if name != "packing":
                assert out.columns == given.columns and out.count() <= given.count()
            else:
                assert out.count() >= given.count()


def test_jaccard_stage_keeps_one_of_a_group(spark, sf, docs):
    rows = [(r[0], r[1]) for r in corpus() if r[0] is not None]
    comp = brute_components(rows)
    kept = {r["doc_id"] for r in jaccard.stage(spark, docs.where("doc_id IS NOT NULL"), sf).collect()}
    assert kept == set(comp.values())
