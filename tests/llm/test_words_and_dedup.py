"""Substring, suffix-array, exact and near deduplication against brute force, on small tables with every odd case."""

import hashlib
import os
import random
import re
import time
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from superlevel.llm import exact, minhash, suffix_array, suffix_tree
from superlevel.llm.components import connected_components
from superlevel.llm.frames import in_blocks, only_keyed
from superlevel.llm.words import find_words, packed, unpacked

SCHEMA = "doc_id long, text string, kept string, n long"
SPLIT = "[ \t-\r]+"


def words(t):
    return [x for x in re.split(SPLIT, t or "") if x]


def table(spark, rows):
    """With columns whose names the operators use themselves."""
    return spark.createDataFrame([(i, t, "x", 1) for i, t in rows], SCHEMA)


def odd_rows(seed, letters="ab", most=30):
    rng = random.Random(seed)
    rows = [(k, " ".join(rng.choice(letters) for _ in range(rng.randint(0, most))) + rng.choice(["", " ", "\n", "\u00a0x"])) for k in range(14)]
    return rows + [(50, None), (51, ""), (52, " \t\n"), (53, rows[0][1]), (54, "é " * 40), (55, "long " * 3000)]


def occurrences(rows, w):
    out = Counter()
    for _, t in rows:
        own = words(t)
        out.update(tuple(own[s : s + w]) for s in range(len(own) - w + 1))
    return out


@pytest.mark.parametrize("w", [1, 3, 6, 35])
def test_substring_dedup(spark, w):
    rows = [*odd_rows(w), (None, "a b a b a b c"), (3, "a b a b a b c"), (3, "a b a b a b c")]
    n, expected = occurrences(rows, w), []
    for i, t in rows:
        own = words(t)
        gone = [False] * len(own)
        for s in range(len(own) - w + 1):
            if n[tuple(own[s : s + w])] > 1:
                gone[s : s + w] = [True] * w
        kept = " ".join(x for x, g in zip(own, gone) if not g)
        expected.append((i, len(own), sum(gone), hashlib.sha256(kept.encode()).hexdigest(), kept))
    got = [tuple(r) for r in suffix_tree.remove_repeats(table(spark, rows), w, block_mb=0.001, part_keys=50, group_mb=0.001, wide=w == 3, fan=3 if w < 5 else None).collect()]
    assert sorted(got, key=str) == sorted(expected, key=str)
    assert suffix_tree.remove_repeats(table(spark, rows).limit(0), w).count() == 0


@pytest.mark.parametrize("w", [1, 4, 12, 50])
def test_suffix_array_keeps_first_places(spark, w):
    rows = odd_rows(w, "aaab", 80)
    first, n = {}, occurrences(rows, w)
    order = sorted(range(len(rows)), key=lambda k: rows[k][0])
    for k in order:
        own = words(rows[k][1])
        for s in range(len(own) - w + 1):
            first.setdefault(tuple(own[s : s + w]), (k, s))
    expected = []
    for k, (i, t) in enumerate(rows):
        own = words(t)
        again, gone = [False] * len(own), [False] * len(own)
        for s in range(len(own) - w + 1):
            x = tuple(own[s : s + w])
            if n[x] > 1:
                again[s : s + w] = [True] * w
                if first[x] != (k, s):
                    gone[s : s + w] = [True] * w
        kept = " ".join(x for x, g in zip(own, gone) if not g)
        expected.append((i, len(own), sum(again), sum(gone), hashlib.sha256(kept.encode()).hexdigest()))
    got = [tuple(r)[:5] for r in suffix_array.remove_repeats(table(spark, rows), w, carry=["n"], block_mb=0.001, part_mb=0.002, fan=3).collect()]
    assert sorted(got, key=str) == sorted(expected, key=str)
    texts = {r["doc_id"]: r["kept"] for r in suffix_array.remove_repeats(table(spark, rows), w, block_mb=0.001).collect()}
    for (i, t), e in zip(rows, expected):
        assert hashlib.sha256(" ".join(words(texts[i])).encode()).hexdigest() == e[4]
        if e[3] == 0:
            assert texts[i] == (t or "")


def test_exact_groups(spark):
    base = "x" * 100
    rows = [(1, base + "a"), (2, base + "b"), (3, base + "a"), (4, None), (5, ""), (6, base), (7, base * 60 + "1"), (8, base * 60 + "1"), (9, base * 60 + "2"), (None, "z"), (None, "z"), (10, "z"), (11, "q"), (11, "q"), (None, "only")]
    got = exact.exact_groups(table(spark, rows), carry=["n", "kept", "text"]).collect()
    by = defaultdict(list)
    for i, t in rows:
        by[t or ""].append(i)
    assert len(got) == len(rows) and sum(r["kept"] for r in got) == len(by)
    for r in got:
        ids = by[r["text"] or ""]
        assert r["group_size"] == len(ids) and r["keep_id"] == max((i for i in ids if i is not None), default=None)
        assert r["text_sha256"] == hashlib.sha256((r["text"] or "").encode()).hexdigest() and r["n"] == 1
    assert exact.exact_groups(table(spark, rows).limit(0)).count() == 0


def brute_components(rows, size, percent):
    low = lambda t: "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "")
    sets = []
    for _, t in rows:
        w = words(low(t))
        sets.append(frozenset(tuple(w[k : k + size]) for k in range(len(w) - size + 1)) if len(w) >= size else frozenset([tuple(w)] if w else []))
    up = list(range(len(rows)))

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    for a in range(len(rows)):
        for b in range(a):
            if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]):
                up[top(a)] = top(b)
    least = {}
    for k, (i, _) in enumerate(rows):
        least[top(k)] = min(least.get(top(k), i), i)
    return sorted((rows[k][0], len(sets[k]), least[top(k)], least[top(k)] == rows[k][0]) for k in range(len(rows)))


def family(seed, n, size, changed):
    """Copies of one text that isn't among them, each with some words changed: many pairs on both sides of the limit."""
    rng = random.Random(seed)
    base = [f"w{rng.randint(0, 10**6)}" for _ in range(size)]
    out = []
    for _ in range(n):
        own = list(base)
        for _ in range(rng.randint(0, changed)):
            own[rng.randrange(size)] = f"v{rng.randint(0, 10**6)}"
        out.append(" ".join(own))
    return out


@pytest.mark.parametrize(("changed", "cell"), [(6, 2000), (5, 7), (9, 2000)])
def test_near_duplicates_lose_no_link(spark, changed, cell):
    texts = [t for s in range(3) for t in family(s * 10 + changed, 40, 120, changed)]
    rows = list(enumerate(texts)) + [(500, None), (501, ""), (502, "A b"), (503, "a B"), (504, texts[0]), (505, texts[0].upper()), (506, "one")]
    got = sorted(tuple(r) for r in minhash.near_duplicates(table(spark, rows), 4, cell=cell).collect())
    assert got == brute_components(rows, 4, 80)


def test_near_duplicates_of_nothing(spark):
    assert minhash.near_duplicates(table(spark, [(1, None)]).limit(0)).count() == 0
    assert [tuple(r) for r in minhash.near_duplicates(table(spark, [(1, None), (2, "")])).orderBy("doc_id").collect()] == [(1, 0, 1, True), (2, 0, 2, True)]


def test_pigeonhole_guarantee():
    """Two signatures that differ in 15 places always share a key: some chunk of 4 has at most one of them."""
    rng = np.random.default_rng(1)
    for _ in range(500):
        places = rng.choice(32, 15, replace=False)
        assert np.bincount(places // 4, minlength=8).min() <= 1


def test_intersections():
    rng = random.Random(3)
    sets = [{rng.randint(0, 60) for _ in range(rng.randint(0, 30))} for _ in range(40)]
    row = np.array([k for k, s in enumerate(sets) for _ in s], np.int64)
    item = np.array([x for s in sets for x in s], np.int64)
    out = minhash.intersections(row, item, len(sets), often=5)
    assert all(out[a, b] == len(sets[a] & sets[b]) for a in range(40) for b in range(40) if a != b)


def test_components(spark):
    rng = random.Random(5)
    links = [(rng.randint(0, 60), rng.randint(0, 60)) for _ in range(45)] + [(k, k + 1) for k in range(100, 130)] + [(7, 7)]
    up = {x: x for e in links for x in e}

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in links:
        a, b = top(a), top(b)
        up[max(a, b)] = min(a, b)
    got = {r["node"]: r["component"] for r in connected_components(spark.createDataFrame(links, "a long, b long")).collect()}
    linked = {x for a, b in links if a != b for x in (a, b)}
    assert got == {x: top(x) for x in linked}


def test_words_and_packing():
    raw = "a  b\x0bcé\u00a0d".encode() + b"" + b" x"
    w = find_words(np.frombuffer(raw, np.uint8), np.array([0, 1, 1, len(raw)]), step=3)
    assert w.counts.tolist() == [1, 0, 3]
    a, b = np.array([3, 1, 2], np.uint64), np.array([9, 8, 7], np.uint16)
    x, y = unpacked(packed(a, b), 3, np.uint64, np.uint16)
    assert x.tolist() == a.tolist() and y.tolist() == b.tolist()


def test_repeated_rows_spread_over_blocks(spark):
    """100,000 equal rows: no block gets them all, any two scans agree, and the operators treat them as different places."""
    text = " ".join(f"w{i}" for i in range(40))
    df = spark.range(100_000).select(F.lit(7).cast("long").alias("doc_id"), F.lit(text).alias("text"))
    rows = only_keyed(df)
    n = {r["block"]: r["count"] for r in in_blocks(rows, 64).groupBy("block").count().collect()}
    assert len(n) == 64 and max(n.values()) < 2 * 100_000 / 64
    assert in_blocks(rows, 64).exceptAll(in_blocks(rows.repartition(3), 64)).count() == 0
    got = suffix_tree.remove_repeats(df, 35, with_text=False).groupBy("n_words", "n_removed").count().collect()
    assert [tuple(r) for r in got] == [(40, 40, 100_000)]
    got = suffix_array.remove_repeats(df, 35, with_text=False).groupBy("n_removed").count().collect()
    assert sorted(tuple(r) for r in got) == [(0, 1), (40, 99_999)]


def shuffle_files(spark):
    """Sizes of the shuffle files that this process (driver and executor in one) holds."""
    folders = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().localDirsString()
    found = (os.path.join(at, f) for top in folders for at, _, files in os.walk(top) for f in files if f.startswith("shuffle_") and f.endswith(".data"))
    return {f: os.path.getsize(f) for f in found}


def test_substring_dedup_leaves_no_shuffles_of_its_steps(spark):
    """Blocks, questions, suffixes and trees are written to the shared folder, so what was shuffled for them goes at once and not with the next garbage collection."""
    setting = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    rng = random.Random(7)
    rows = [(k, " ".join(f"w{rng.randrange(50_000)}" for _ in range(500))) for k in range(400)]
    docs = table(spark, rows + [(k + 1000, t) for k, t in rows[:40]])
    before, was = set(shuffle_files(spark)), spark.conf.get(setting, None)
    out = suffix_tree.remove_repeats(docs, 35, with_text=False, block_mb=0.3, group_mb=0.05)
    for _ in range(20):  # executors delete in the background
        left = sum(n for f, n in shuffle_files(spark).items() if f not in before)
        if left < 20_000:
            break
        time.sleep(0.5)
    assert left < 20_000  # counts and sums; the text has a megabyte
    assert spark.conf.get(setting, None) == was
    assert out.agg(F.sum("n_removed")).first()[0] == 2 * 40 * 500


def test_near_duplicates_odd_rows(spark):
    """Null ids, repeated rows, one id with different texts, a very long text, columns with clashing names."""
    long = " ".join(f"w{i % 5003}x{i}" for i in range(60_000))
    rows = [(None, "a b c d e"), (4, "A b c d e"), (4, "A b c d e"), (None, "only here"), (None, "only here"), (9, "one text"), (9, "another one"), (2, long), (1, long + " end"), (3, None)]
    got = Counter(tuple(r) for r in minhash.near_duplicates(table(spark, rows), 4).collect())
    n = 60_000 - 3
    expected = [(None, 2, 4, False), (4, 2, 4, True), (4, 2, 4, True), (None, 1, None, True), (None, 1, None, True), (9, 1, 9, True), (9, 1, 9, True), (2, n, 1, False), (1, n + 1, 1, True), (3, 0, 3, True)]
    assert got == Counter(expected)


def test_joining_links():
    rng = np.random.default_rng(8)
    for n, m in ((30, 25), (200, 400), (5, 0)):
        x, y = rng.integers(0, n, m), rng.integers(0, n, m)
        use = minhash.joining(x, y)

        def pieces(pairs):
            up = list(range(n))
            for a, b in pairs:
                a, b = up[a], up[b]
                up = [min(a, b) if u in (a, b) else u for u in up]
            return up

        whole = pieces(zip(x.tolist(), y.tolist()))
        assert pieces(zip(x[use].tolist(), y[use].tolist())) == whole and len(use) == n - len(set(whole))
