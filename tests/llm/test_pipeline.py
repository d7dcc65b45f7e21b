"""Stage by stage against what each must decide."""

import re
import zlib
from collections import Counter

import numpy as np
from tokenizers import Tokenizer

import corpus_pipeline
from superlevel.llm import packing, quality
from superlevel.llm.frames import stash
from superlevel.llm.queries import vocabulary
from tests.llm.test_tokens_and_scores import brute_fit, brute_measures
from tests.llm.test_words_and_dedup import brute_components

SF = "/root/testdata/sf0.001"


def brute_quality(texts):
    """Ids that stay: base measures from the text's words, votes by the rules' limits in Python, the model fitted document by document."""
    ids, votes = [], []
    for i, t in texts.items():
        n, chars, symbols, dup, rep = brute_measures(t)
        if n < 50 or 100 * rep > 50 * n:
            continue
        w = [x for x in re.split("[ \t-\r]+", t or "") if x]
        values = {"n_words": n, "word_chars": chars, "n_symbols": symbols, "n_dup_lines": dup, "n_repeat_words": rep, "n_distinct": len(set(w)), "n_bangs": "".join(w).count("!"),
                  "n_upper": sum("A" <= c <= "Z" for c in "".join(w)), "n_lines": sum(bool(re.search("[^ \t-\r]", x)) for x in (t or "").split("\n"))}

        def holds(rule):
            rule = re.sub(r"(\w+) between (.+) and (.+)", r"\2 <= \1 <= \3", rule)
            return eval(rule.replace(" = ", " == "), {}, values)  # noqa: S307

        ids.append(i)
        votes.append([-1 if holds(bad) else 1 if holds(good) else 0 for _, bad, good in quality.RULES])
    _, _, p = brute_fit(votes, len(quality.RULES), 0.85)
    return {i for i, x in zip(ids, p) if x >= 0.5}


def brute_near(texts, size, percent):
    return {i: least for i, _, least, _ in brute_components(list(texts.items()), size, percent)}


ODD = [(None, None), (None, ""), (3, None), (3, " \n"), (None, "x " * 60), (5, "x " * 60)]


def test_stages_on_odd_rows(spark):
    """Null ids and texts, repeated rows and ids, clashing columns, one text with an id that another text has, an empty table."""
    prose = [" ".join(f"word{(k * 7 + j * j) % 997}" for j in range(k, k + 120)) for k in range(6)]
    base = " ".join(f"term{j}" for j in range(200))
    rows = ODD + [(10 + k, t) for k, t in enumerate(prose)] + [(10, prose[0]), (10, prose[0]), (40, base), (41, base + " end"), (41, "quite " + prose[5]), (None, prose[1])]
    docs = spark.createDataFrame([(i, t, "en", "s", len(t or ""), 1, 1.0) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long, row_key int, kept double")
    counts = Counter()
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs.limit(0), SF).count() == 0
        out = stage(spark, docs, SF).collect()
        counts[name] = len(out)
        if name == "exact_duplicates":
            assert Counter(r.text or "" for r in out) == Counter({t or "" for _, t in rows})
        if name == "near_duplicates":
            assert [r.doc_id for r in out if (r.text or "").startswith("term")] == [40]
            assert "quite " + prose[5] not in {r.text for r in out} and prose[5] in {r.text for r in out}
        if name in ("repeated_passages", "packed_sequences"):
            assert len(out) == len(rows)
    assert counts["quality_rules"] < len(rows)


def test_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    ids = {r.doc_id for r in docs.collect()}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before = {r.doc_id: r.text for r in docs.collect()}
        docs = stash(stage(spark, docs, SF), name)
        after = {r.doc_id: r.text for r in docs.collect()}
        assert docs.columns == corpus_pipeline.COLUMNS and set(after) <= set(before)
        if name == "quality_rules":
            assert set(after) == brute_quality(before)
        if name == "near_duplicates":
            assert set(after) == {i for i, least in brute_near(before, 5, 80).items() if i == least}
        if name == "exact_duplicates":
            best = {}
            for i, t in before.items():
                best[t] = max(best.get(t, i), i)
            assert set(after) == set(best.values())
        if name == "repeated_passages":
            assert set(after) == set(before)
            seen = set()
            for i in sorted(after):
                w = re.findall("[^ \t-\r]+", before[i])
                if after[i] == before[i]:
                    assert not any(tuple(w[s : s + 50]) in seen for s in range(len(w) - 49))
                seen.update(tuple(w[s : s + 50]) for s in range(len(w) - 49))
    packed = corpus_pipeline.STAGES[-1][1](spark, docs, SF)
    tokenizer = Tokenizer.from_file(vocabulary("word_bpe_49k.json"))
    places, found = {}, {}
    for r in packing.pack(docs, vocabulary("word_bpe_49k.json"), 4096, 1, with_ids=True).collect():
        found.setdefault(r.doc_id, {})[r.piece] = r.ids
        places.setdefault(r.sequence_id, []).append((r.offset, len(r.ids)))
        assert r.length == len(r.ids) and r.ids_crc32 == zlib.crc32(np.array(r.ids, "<u4").tobytes())
    for own in places.values():
        ends = [0]
        for at, n in sorted(own):
            assert at == ends[-1]
            ends.append(at + n)
        assert ends[-1] <= 4096
    for i, t in after.items():
        assert sum((found[i][k] for k in sorted(found[i])), []) == [*tokenizer.encode(t, add_special_tokens=False).ids, 1]
    assert {r.doc_id for r in packed.select("doc_id").distinct().collect()} == {r.doc_id for r in docs.collect()} <= ids
    whole = corpus_pipeline.run(spark, SF)
    names = ["doc_id", "piece", "start", "length", "ids_crc32"]
    assert sorted(map(tuple, whole.select(names).collect())) == sorted(map(tuple, packed.select(names).collect()))
