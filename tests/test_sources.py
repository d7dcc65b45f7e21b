"""Stored fields and forests, SQL table functions, and field builders."""

from pyspark.sql import functions as F

from superlevel.operators import queries
from superlevel.operators.active import Field
from superlevel.operators.relay import component_relay
from superlevel.plans import catalog, sql
from superlevel.sources import fields, tables

SF = "/root/testdata/sf0.001"


def test_stored_fields_and_forests(spark, tmp_path):
    f = catalog.density(spark, SF)
    tables.write_field(f, str(tmp_path / "field"), 8)
    block = f.vertices.first()["block"]
    assert tables.read_blocks(spark, str(tmp_path / "field"), f).vertices.count() == f.vertices.count()
    some = tables.read_blocks(spark, str(tmp_path / "field"), f, [block], 8)
    assert some.vertices.count() == f.vertices.where(F.col("block") == block).count()
    assert tables.manifest(f).agg(F.sum("n")).first()[0] == f.vertices.count()
    t = component_relay(f, 2)
    spark.sql("DROP TABLE IF EXISTS stored_forest")
    tables.write_forest(t, "stored_forest", 4)
    back = tables.read_forest(spark, "stored_forest", 2)
    assert queries.count_at(back, 2).first()["n"] == queries.count_at(t, 2).first()["n"]
    spark.sql("DROP TABLE stored_forest")


def test_sql_functions(spark):
    f = catalog.density(spark, SF)
    t = component_relay(f, 2)
    sql.register(spark)
    t.triplets.createOrReplaceTempView("forest")
    f.vertices.where("f >= 2").createOrReplaceTempView("cells")
    got = spark.sql("SELECT * FROM find_at(TABLE(SELECT * FROM forest) PARTITION BY (block), 2.0D)")
    assert got.select("root").distinct().count() == queries.count_at(t, 2).first()["n"]
    local = spark.sql("SELECT * FROM local_tree(TABLE(SELECT block, vid, f FROM cells) PARTITION BY (block) ORDER BY (f DESC, vid), 3, 'face')")
    assert local.count() == f.vertices.where("f >= 2").count()


def test_builders(spark):
    f = fields.grid(spark.createDataFrame([(0, 0), (0, 0), (2, 1)], "x long, y long"), [F.col("x"), F.col("y")], (2, 2), F.count(F.lit(1)))
    full = fields.densify(f, [0, 0], [2, 1])
    assert full.vertices.count() == 6 and full.vertices.agg(F.sum("f")).first()[0] == 3
    smooth = fields.smooth(full)
    assert smooth.vertices.agg(F.max("f")).first()[0] == 3  # (1, 0) touches both
    assert isinstance(smooth, Field)
    mesh = fields.lineitem_mesh(spark.read.parquet(f"{SF}/lineitem.parquet"), 3)
    assert mesh.vertices.where("not masked").agg(F.sum("mass")).first()[0] == 6000


def test_shingles_of_large_groups(spark, tmp_path):
    """Documents that share ten shingles hang together however many others share them, and those that share nine don't."""
    import random

    import numpy as np

    rng = random.Random(5)
    word = lambda: "w%d" % rng.randrange(10**6)
    base, line, passage = [word() for _ in range(40)], [word() for _ in range(13)], [word() for _ in range(14)]
    texts = [base] * 30  # copies
    texts += [base[:k] + [word()] + base[k + 1 :] for k in range(5, 35)]  # near copies
    texts += [[word() for _ in range(9)] + line + [word() for _ in range(9)] for _ in range(30)]  # nine common shingles
    texts += [[word() for _ in range(9)] + passage + [word() for _ in range(9)] for _ in range(30)]  # ten in a row
    parts = [[word() for _ in range(9)] for _ in range(4)]  # five shingles each: any two make ten
    texts += [x + [word() for _ in range(6)] + y for x in parts for y in parts if x is not y]
    texts += [parts[0] + [word() for _ in range(6)] + parts[1] for _ in range(25)]
    texts += [[rng.choice("ab") for _ in range(rng.randrange(40))] for _ in range(30)]
    rng.shuffle(texts)
    docs = [(k, " ".join(t), len(" ".join(t))) for k, t in enumerate(texts)]
    spark.createDataFrame(docs, "doc_id long, text string, n_chars long").write.parquet(str(tmp_path / "documents.parquet"))
    sets = [{tuple(t[i : i + 5]) for i in range(len(t) - 4)} for t in texts]
    group = np.arange(len(texts))
    for i in range(len(texts)):
        for j in range(i):
            if len(sets[i] & sets[j]) >= 10:
                group[group == group[i]] = group[j]
    want = sorted((int((group == g).sum()), float(sum(n for k, _, n in docs if group[k] == g))) for g in np.unique(group) if any(n for k, _, n in docs if group[k] == g))
    got = catalog.QUERIES["graph_documents"](spark, str(tmp_path)).collect()
    assert sorted((r["n"], r["total"]) for r in got) == want
    edges = fields.shingles(spark.read.parquet(str(tmp_path / "documents.parquet")), 5, 10).collect()
    assert all(len(sets[e["u"]] & sets[e["w"]]) >= 10 for e in edges)


def test_shingles_write_less_than_the_texts(spark):
    """What goes to the shared folder is smaller than the texts, though hashes of all their shingles aren't."""
    import random
    from pathlib import Path

    rng = random.Random(6)
    texts = [(k, " ".join("w%d" % rng.randrange(10**6) for _ in range(1500))) for k in range(200)]
    df = spark.createDataFrame(texts, "doc_id long, text string").coalesce(1)
    folder = Path(spark.conf.get("spark.checkpoint.dir").removeprefix("file://"))
    before = set(folder.rglob("*.parquet"))
    assert fields.shingles(df, 5, 10).count() == 0
    assert sum(p.stat().st_size for p in set(folder.rglob("*.parquet")) - before) < sum(len(t) for _, t in texts)


def test_hashes_of_words():
    """Words are split as by the regular expression, and equal ones, sequences and runs have equal hashes."""
    import re

    import pyarrow as pa

    from superlevel.functions import words

    texts = ["", " ", "a", " a", "a ", "a  b\tc", "é ü é", "c b a", "a b c", "x" * 50 + " \n y", "a b c", "b a b a b a b a"]
    split = [re.split(r"[ \t\n\x0b\f\r]+", t) for t in texts]
    for most in (1, 9, 10**6):
        w, names = [], []
        for at, data, offsets in words.text_slices(pa.array(texts), most):
            h, counts = words.word_hashes(data, offsets)
            assert list(counts) == [len(s) for s in split[at : at + len(counts)]]
            names += words.text_names(h, counts).tolist()
            w += h.tolist()
        flat = [x for s in split for x in s]
        assert len(set(w)) == len(set(flat)) == len(set(zip(w, flat, strict=True)))
        assert len(set(names)) == len(set(map(tuple, split))) and names[8] == names[10]
    g, text = words.grams(h, counts, 2)
    assert [int((text == k).sum()) for k in range(len(texts))] == [max(0, len(s) - 1) for s in split]
    assert (words.gram_rows(g, text, 2)[1] == 11).sum() == 6 and (words.gram_rows(g, text, 3)[1] == 11).sum() == 0


def test_close_pairs_in_tiles():
    """All pairs are found without the products of all of them at once (288 MB here)."""
    import tracemalloc

    import numpy as np

    x = np.random.default_rng(7).normal(size=(6000, 8))
    x /= np.linalg.norm(x, axis=1)[:, None]
    tracemalloc.start()
    found = sum(len(p) for p, _ in fields.close_pairs(x, x, 0.9))
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 64e6 and found == sum(int((x @ row >= 0.9).sum()) for row in x)
