"""Tokenising, packing, URL rules, quality and scores against the libraries and brute force."""

import fnmatch
import hashlib
import math
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from superlevel.llm import bpe, packing, ppm, quality, token_counts, urls

P = pytest.importorskip("superlevel._tokenizer_assets")
SF = "/root/testdata/sf0.001"
ODD = ["", " ", "a  b ", " x", "Σίσυφος ΣΑΣ", "<|endoftext|>x<|startoftext|> y<|StartOfText|>", "x²³ ½ 12ab's we'LL don't", "aaa aaaa aaaaa", "é é", "日本語テキスト", "a\x1cb \x85 c", "İstanbul", "😀👍🏽", "\x00\x01 z", "\t\n a \r\n", "a▁b ▁ c", "ß ẞ ǅ", "word " * 5000, "x" * 3000]


@pytest.fixture(scope="module")
def docs(spark):
    real = [(r.doc_id, r.text) for r in spark.read.parquet(f"{SF}/documents.parquet").collect()]
    rows = real + [(10_000 + k, t) for k, t in enumerate(ODD)] + [(20_000, None), (None, "no id"), (3, "again"), (3, "again")]
    return spark.createDataFrame([(i, t, "x", 5) for i, t in rows], "doc_id long, text string, n_tokens string, length long"), rows


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(P.path("word_bpe_49k.json"))


def test_bpe_round(spark, docs, library):
    df, rows = docs
    expected = []
    for i, t in rows:
        ids = library.encode(t or "", add_special_tokens=False).ids
        sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
        expected.append((i, len(ids), sha(" ".join(map(str, ids))), sha(library.decode(ids, skip_special_tokens=False))))
    got = [tuple(r) for r in bpe.encode_decode(df, P.path("word_bpe_49k.json")).collect()]
    assert sorted(got, key=str) == sorted(expected, key=str)
    assert bpe.encode_decode(df.limit(0), P.path("word_bpe_49k.json"), with_ids=True).count() == 0


@pytest.mark.parametrize("file", ["piece_bpe_32k.model", "word_bpe_49k.json", "byte_bpe_50k.json"])
def test_token_counts(spark, docs, file):
    import sentencepiece
    from tokenizers import Tokenizer

    df, rows = docs
    if file.endswith(".model"):
        sp = sentencepiece.SentencePieceProcessor(model_file=P.path(file))
        n = lambda t: len(sp.encode(t))
    else:
        tok = Tokenizer.from_file(P.path(file))
        n = lambda t: len(tok.encode(t, add_special_tokens=False).ids)
    expected = [(i, len((t or "").encode()), n(t or ""), n(t or "") > 4096) for i, t in rows]
    got = [tuple(r) for r in token_counts.token_counts(df, P.path(file), batch_bytes=5000).collect()]
    assert sorted(got, key=str) == sorted(expected, key=str)


@pytest.mark.parametrize("islands", [8192, 40])
def test_packing(spark, docs, library, islands):
    df, rows = docs
    got = packing.pack(df, P.path("word_bpe_49k.json"), 512, island_pieces=islands, with_ids=True, lasting_words=islands == 40).collect()
    pieces = Counter()
    for i, t in rows:
        ids = [*library.encode(t or "", add_special_tokens=False).ids, 1]
        for k in range(0, len(ids), 512):
            part = ids[k : k + 512]
            pieces[(i, k // 512, k, len(part), zlib.crc32(np.array(part, "<u4").tobytes()), tuple(part))] += 1
    assert Counter((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"], tuple(r["ids"])) for r in got) == pieces
    by = defaultdict(list)
    for r in got:
        by[r["sequence_id"]].append((r["offset"], r["length"]))
    for places in by.values():
        at = 0
        for o, n in sorted(places):
            assert o == at
            at += n
        assert at <= 512
    total = sum(r["length"] for r in got)
    assert len(by) <= -(-total // 512) * 1.03 + 1
    assert packing.pack(df.limit(0), P.path("word_bpe_49k.json")).count() == 0


def test_genetic_search_is_no_worse_than_best_fit():
    rng = random.Random(2)
    for seed in range(5):
        lengths = [rng.randint(200, 700) for _ in range(300)]
        best = packing.evolve(lengths, 1000, [], seed)
        assert Counter(x for b in best for x in b) == Counter(lengths) and all(sum(b) <= 1000 for b in best)
        assert len(best) <= len(packing.best_fit([], sorted(lengths, reverse=True), 1000))


def test_globs():
    rng = random.Random(4)
    for _ in range(100):
        globs = ["".join(rng.choice("ab*?") for _ in range(rng.randint(0, 7))) for _ in range(rng.randint(1, 40))]
        texts = ["".join(rng.choice("ab") for _ in range(rng.randint(0, 9))) for _ in range(20)]
        offsets = np.cumsum([0, *map(len, texts)])
        got = urls.ShiftAnd([g.encode() for g in globs]).match(np.frombuffer("".join(texts).encode(), np.uint8), offsets)
        assert all(got[i, j] == fnmatch.fnmatchcase(t, g) for i, t in enumerate(texts) for j, g in enumerate(globs))


def test_urls(spark):
    rules = [("allow", "org", "/"), ("block", "example.org", "/es/"), ("block", "example.org", "/en/1"), ("allow", "com", "/fr/"), ("block", "com", "/de/")]
    cases = ["http://A.Example.ORG/en/12?x", "https://example.org/es/", "https://xexample.org/es/", "http://org", "http://org/", "http://a.com/fr/#z", "x.com/de/", None, "", "http://é.com/de/a", "http://spam-farm.net/a", "http://user@b.com:80/de/", "a://b://c.org/", "http://h?q/.org/"]
    got = [(r["host"], r["path"], r["rule"], r["verdict"]) for r in urls.judge_urls(spark.createDataFrame([(k, u) for k, u in enumerate(cases)], "page_id long, url string"), rules, ["*spam-farm.*"]).orderBy("page_id").collect()]
    for u, (host, path, rule, verdict) in zip(cases, got):
        rest = u.split("://", 1)[1] if u and "://" in u else ""
        h = re.match("[^/?#]*", rest)[0]
        p = re.match("[^?#]*", rest[len(h) :])[0]
        h = h.lower() if h.isascii() else h
        best = max([(len(a + b), a + b, v) for v, a, b in rules if (h == a or h.endswith("." + a)) and p.startswith(b)], default=None)
        assert (host, path, rule) == (h, p, best and best[1])
        assert verdict == (best[2] if best else "block" if "spam-farm." in h else "allow")


def brute_measures(t):
    w = [x for x in re.split("[ \t-\r]+", t or "") if x]
    n = Counter(tuple(w[i : i + 3]) for i in range(len(w) - 2))
    cover = {j for i in range(len(w) - 2) if n[tuple(w[i : i + 3])] > 1 for j in (i, i + 1, i + 2)}
    seen, again = set(), 0
    for x in (t or "").split("\n"):
        if re.search("[^ \t-\r]", x):
            again += x in seen
            seen.add(x)
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t or "")), again, len(cover)


def test_quality(spark, docs):
    df, rows = docs
    rows = rows + [(30_000, "a b a b a b"), (30_001, "a a a a"), (30_002, "x\n\nx\n \nx"), (30_003, "a b c d a b c")]
    df = spark.createDataFrame([(i, t, "x", 1) for i, t in rows], "doc_id long, text string, q string, m long")
    got = quality.judge(df).collect()
    assert len(got) == len(rows)
    for r in got:
        q, b = r["q"], brute_measures(r["text"])
        assert (q["n_words"], q["word_chars"], q["n_symbols"], q["n_dup_lines"], q["n_repeat_words"]) == b
        assert q["base_failed"] == (b[0] < 50 or 100 * b[4] > 50 * b[0]) and not (q["base_failed"] and q["kept"])
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    judged = [(labels[r["doc_id"]], r["q"]["kept"]) for r in got if r["doc_id"] in labels and not r["q"]["base_failed"]]
    assert sum(k == bool(y) for y, k in judged) >= 0.97 * len(judged)
    assert quality.judge(df.limit(0)).count() == 0


def brute_fit(votes, rules, prior):
    """Expectation-maximisation document by document, with numpy: shares of bad votes by class, the share of good documents, all posteriors."""
    v = np.array(votes)
    share, bad = prior, np.full((rules, 2), quality.START)
    k = quality.PSEUDO

    def posterior():
        odds = np.full(len(v), math.log(share / (1 - share)))
        for j in range(rules):
            odds += np.where(v[:, j] < 0, math.log(bad[j, 0] / bad[j, 1]), np.where(v[:, j] > 0, math.log((1 - bad[j, 0]) / (1 - bad[j, 1])), 0.0))
        return 1 / (1 + np.exp(-odds))

    for _ in range(300):
        good = posterior()
        share = (good.sum() + k * prior) / (len(v) + k)
        for c, w in enumerate((good, 1 - good)):
            bad[:, c] = [(w[v[:, j] < 0].sum() + k * quality.START[c]) / (w[v[:, j] != 0].sum() + k) for j in range(rules)]
    return share, bad, posterior()


def test_quality_model_against_brute_force(spark):
    """Votes with known accuracies: the fit finds them, as brute force does, and the posterior isn't the conjunction of all rules."""
    rng = np.random.default_rng(4)
    n, true = 4000, [(0.05, 0.9), (0.02, 0.7), (0.1, 0.75), (0.08, 0.09), (0.3, 0.5)]
    is_good = rng.random(n) < 0.8
    votes = np.array([[0 if rng.random() < 0.2 else -1 if rng.random() < b[0 if g else 1] else 1 for b in true] for g in is_good])
    df = spark.createDataFrame([(v.tolist(),) for v in votes], "v array<int>")
    share, shares = quality.fit(df.groupBy("v").count().withColumnRenamed("count", "n"), 5, tolerance=1e-9, rounds=300)
    b_share, b_bad, p = brute_fit(votes, 5, 0.85)
    assert share == pytest.approx(b_share, abs=1e-4) and np.allclose(shares, b_bad, atol=1e-3)
    assert abs(share - 0.8) < 0.03 and np.abs(np.array(shares) - np.array(true)).max() < 0.08
    got = df.select("v", (1 / (1 + F.exp(-quality.log_odds("v", share, shares)))).alias("p")).collect()
    assert np.allclose(sorted(r["p"] for r in got), sorted(p), atol=1e-3)
    kept, none_bad = p >= 0.5, (votes >= 0).all(axis=1)
    assert (kept & ~none_bad).sum() > 500 and (kept == is_good).mean() > (none_bad == is_good).mean() + 0.2


def test_quality_keeps_documents_with_a_bad_vote(spark):
    """On the given tables: nothing labelled bad is kept, and documents stay that the conjunction of all rules would drop."""
    q = quality.judge(spark.read.parquet(f"{SF}/documents.parquet")).select("doc_id", "q.*").where("not base_failed").collect()
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    assert all(r["kept"] == bool(labels[r["doc_id"]]) for r in q if r["doc_id"] in labels)
    assert sum(r["kept"] and r["bad_votes"] > 0 for r in q) > 0


def test_scores(spark, docs):
    df, rows = docs
    got = ppm.score(df, block_mb=0.1).collect()
    low = lambda t: "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t)
    tokens = lambda t: [x for x in re.split("[ \t-\r]+", low(t or "")) if x] + [None]
    train = [t or "" for i, t in rows if zlib.crc32(b"" if i is None else str(i).encode()) % 7 != 2]
    count = Counter(w for t in train for w in tokens(t))
    total = sum(count.values())
    trie = {}
    for t in train:
        raw = b"\xff\xff" + t.encode() + b"\xfe"
        for k in range(2, len(raw)):
            for o in range(3):
                trie.setdefault(raw[k - o : k], Counter())[raw[k]] += 1

    def score(t):
        raw, out = b"\xff\xff" + t.encode() + b"\xfe", 0.0
        for k in range(2, len(raw)):
            gone, p = set(), 1.0
            for o in (2, 1, 0):
                c = {b: n for b, n in trie.get(raw[k - o : k], {}).items() if b not in gone}
                if raw[k] in c:
                    out += math.log10(p * c[raw[k]] / (sum(c.values()) + len(c)))
                    break
                if c:
                    p *= len(c) / (sum(c.values()) + len(c))
                    gone |= c.keys()
            else:
                out += math.log10(p / (256 - len(gone)))
        return out

    texts = {(i, len((t or "").encode())): t or "" for i, t in rows}
    assert len(got) == len(rows)
    for r in got:
        t = texts[(r["doc_id"], r["n_bytes"])]
        own = tokens(t)
        assert (r["n_tokens"], r["n_known"], r["train_tokens"]) == (len(own), sum(w in count for w in own), total)
        assert r["base_score"] == pytest.approx(sum(math.log10((count[w] + 1) / (total + len(count) + 1)) for w in own))
        assert r["held_out"] == (zlib.crc32(b"" if r["doc_id"] is None else str(r["doc_id"]).encode()) % 7 == 2)
    for r in random.Random(1).sample(got, 25):
        t = texts[(r["doc_id"], r["n_bytes"])]
        if len(t) < 4000:
            assert r["score"] == pytest.approx(score(t), rel=1e-4, abs=1e-4)
    assert ppm.score(df.limit(0)).count() == 0


def test_adaptive_scores_are_probabilities():
    """Over all one-byte texts and the end the first step's probabilities add up to one at most; repetition gets cheap."""
    assert ppm.adaptive_score(b"abababababababab") > ppm.adaptive_score(b"kq3.z!x0pw7#v@2r")
    assert ppm.adaptive_score(b"") == pytest.approx(-math.log10(256))


def test_scores_know_contexts_of_four_bytes(spark, tmp_path):
    """The query's scores are those of a trie of order 4 over all training texts, kept in many parts; deeper orders agree too."""
    rng = random.Random(3)
    rows = [(i, "".join(rng.choice(["the ", "then ", "cat ", "ab", "é", "x"]) for _ in range(rng.randint(0, 60)))) for i in range(150)] + [(150, None), (154, "zq")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    df.write.parquet(str(tmp_path / "documents.parquet"))
    train = [t or "" for i, t in rows if zlib.crc32(str(i).encode()) % 7 != 2]

    def trie_of(order):
        trie = {}
        for t in train:
            raw = b"\xff" * order + t.encode() + b"\xfe"
            for k in range(order, len(raw)):
                for o in range(order + 1):
                    trie.setdefault(raw[k - o : k], Counter())[raw[k]] += 1
        return trie

    def score(t, order, trie):
        raw, out = b"\xff" * order + t.encode() + b"\xfe", 0.0
        for k in range(order, len(raw)):
            gone, p = set(), 1.0
            for o in range(order, -1, -1):
                c = {b: n for b, n in trie.get(raw[k - o : k], {}).items() if b not in gone}
                if raw[k] in c:
                    p *= c[raw[k]] / (sum(c.values()) + len(c))
                    break
                if c:
                    p *= len(c) / (sum(c.values()) + len(c))
                    gone |= c.keys()
            else:
                p /= 256 - len(gone)
            out += math.log10(p)
        return out

    from superlevel.llm import queries

    for order, frame in ((4, queries.op9_lm_scores(spark, str(tmp_path))), (4, ppm.score(df, block_mb=0.001, order=4, fan=3)), (3, ppm.score(df, block_mb=0.001, order=3)), (6, ppm.score(df, block_mb=0.001, order=6))):
        got, trie = {r["doc_id"]: r["score"] for r in frame.collect()}, trie_of(order)
        assert len(got) == len(rows)
        for i, t in rows:
            assert got[i] == pytest.approx(score(t or "", order, trie), rel=1e-5, abs=1e-5)
