"""Near-duplicate detection: MinHash signatures of b bits a place, joined by a multi-index over Hamming distance.

A signature has ``places`` values in ``chunks`` chunks. Two signatures that differ in at most chunks * (errors + 1) - 1 places have a chunk with at
most ``errors`` of them (pigeonhole); each chunk is indexed under every choice of places left out, so such a pair always shares a key. With the
defaults (32 places, 8 chunks, 1 error) this holds up to 15 differing places, and a pair at similarity 0.8 shares no key once in 900,000.

Texts with the same shingle set are one class, so copies meet only by aggregation. Within a key no pairs are listed:

1. Each class is compared with the key's first class, on full shingle sets; links give components.
2. Where a key still holds several components, its classes meet in the group of that first class. Those with a near enough signature in
   another component bring their full sets; all pairs of different components are compared there, by products of set matrices, and only links that
   join components are returned, so no link between components is lost and no pairs are listed. A large group is cut into parts, those of its largest
   component and those of the rest; a cell is a part of the rest with any other part, so classes of the largest component never meet each other.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from superlevel.llm.components import connected_components
from superlevel.llm.frames import discard, give_back, only, only_keyed, slices, stash, text_buffers
from superlevel.llm.words import SECOND, WIDE, find_words, mix, windows


#: Tasks over which the classes of one group are spread before they are dealt to cells.
SALTS = 64


def shingle_sets(column: pa.Array, size: int) -> tuple[np.ndarray, np.ndarray]:
    """(distinct shingle hashes of all texts, offsets of the texts): lower-cased words, ``size`` of them, or all if there are fewer."""
    words = find_words(*text_buffers(column), lower=True)
    at, whole = windows(words, size, fitting=False)
    text = np.repeat(np.arange(len(column)), words.counts)
    last = np.repeat(words.start[1:], words.counts)
    short = np.repeat(words.counts < size, words.counts)
    use = (at + size <= last) | (short & (at == np.repeat(words.start[:-1], words.counts)))
    text, whole = text[use], whole[use]
    order = np.lexsort((whole, text))
    text, whole = text[order], whole[order]
    new = np.ones(len(whole), bool)
    new[1:] = (whole[1:] != whole[:-1]) | (text[1:] != text[:-1])
    offsets = np.zeros(len(column) + 1, np.int64)
    np.cumsum(np.bincount(text[new], minlength=len(column)), out=offsets[1:])
    return whole[new], offsets


def signatures(sets: np.ndarray, offsets: np.ndarray, places: int) -> np.ndarray:
    """For each set that isn't empty, ``places`` values of 16 bits."""
    begin = offsets[:-1][np.diff(offsets) > 0]
    out = np.empty((len(begin), places), np.uint16)
    if len(begin):
        for k in range(places):
            factor = np.uint64(mix(np.array([2 * k + 1], np.uint64))[0] | np.uint64(1))
            out[:, k] = (mix(np.minimum.reduceat(mix(sets * factor), begin)) >> np.uint64(48)).astype(np.uint16)
    return out


def names(sets: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit sums that name a set (0, 0 for an empty one)."""
    some = np.diff(offsets) > 0
    out = []
    for salt in (WIDE, SECOND):
        total = np.zeros(len(some), np.uint64)
        if some.any():
            total[some] = np.add.reduceat(mix(sets ^ salt), offsets[:-1][some])
        out.append(total.view(np.int64))
    return out[0], out[1]


def band_keys(places: int, chunks: int, errors: int):
    """Array column of a signature's keys over the binary column ``sig``."""
    size = places // chunks
    keys = []
    for c in range(chunks):
        for k, kept in enumerate(combinations(range(size), size - errors)):
            keys.append(F.xxhash64(F.lit(c * 1000 + k), *[F.substring("sig", 2 * (c * size + p) + 1, 2) for p in kept]))
    return F.array(*keys)


#: Rows and items of a matrix of sets that are worked on at a time.
ROWS, ITEMS = 256, 1024


def near_duplicates(docs: DataFrame, shingle: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text", places: int = 32, chunks: int = 8, errors: int = 1, near: int = 20, cell: int = 2000, key_col: str | None = None) -> DataFrame:
    """doc_id, n_shingles, component_id, kept of every row.

    Texts are linked if 100 * intersection >= ``percent`` * union of their sets of ``shingle``-word shingles (A-Z lower-cased; fewer words: the whole
    sequence as one). component_id: the smallest doc_id that can be reached, itself included; kept: doc_id is that one. A null text or one without words
    has no shingles and is linked with nothing. Null ids count only where a component has no other: then component_id is null and kept true.
    Repeated rows share a component, and those with its id are all kept. Other columns are left out; an empty table gives an empty result.

    ``near``: largest number of differing places of a pair in step 2 (more than 20 of 32 happen once in 10**8 pairs at similarity 0.8). ``cell``: classes in a part
    of a large group. ``key_col``: a column (long) that names rows and that every scan of ``docs`` agrees on; it is returned too. Without it rows are named by ``keyed``.
    """

    def sign(batches):
        for batch in small_batches(batches):
            sets, offsets = shingle_sets(batch.column("text"), shingle)
            a, b = names(sets, offsets)
            sig = np.full(batch.num_rows, None, object)
            some = np.flatnonzero(np.diff(offsets) > 0)
            sig[some] = [s.tobytes() for s in signatures(sets, offsets, places)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("row_key"), pa.array(np.diff(offsets), pa.int64()), pa.array(a), pa.array(b), pa.array(sig, pa.binary())], ["doc_id", "row_key", "n", "f1", "f2", "sig"])
        give_back()

    texts = only(docs, id_col, text_col, key_col) if key_col else only_keyed(docs, id_col, text_col)
    signed = stash(texts.mapInArrow(sign, "doc_id long, row_key long, n long, f1 long, f2 long, sig binary"), "signed")
    classes = signed.where("n > 0").groupBy("f1", "f2", "n").agg(F.min("doc_id").alias("first_id"), F.min("row_key").alias("row_key"), F.first("sig").alias("sig"))
    classes = stash(classes.withColumn("cid", F.monotonically_increasing_id()), "classes")
    keyed = classes.select("cid", F.explode(band_keys(places, chunks, errors)).alias("key"))
    shared = keyed.groupBy("key").agg(F.count(F.lit(1)).alias("many"), F.min("cid").alias("lead")).where("many > 1").drop("many")
    members = stash(keyed.join(shared, "key"), "members")
    stars = members.where("cid <> lead").select(F.col("lead").alias("a"), F.col("cid").alias("b")).distinct()
    sets = stash(full_sets(texts, classes, members.select("cid").distinct(), shingle), "sets")
    links = stash(confirmed(stars, sets, percent), "links")
    components = connected_components(links)
    more = stash(across(members, components, classes, sets, percent, near, places, cell), "links")
    if more.take(1):
        components = connected_components(links.unionByName(more))
    grouped = classes.select("cid", "f1", "f2", "n", "first_id").join(components.withColumnRenamed("node", "cid"), "cid", "left").withColumn("component", F.coalesce("component", "cid"))
    smallest = grouped.groupBy("component").agg(F.min("first_id").alias("component_id"))
    named = stash(grouped.join(smallest, "component").select("f1", "f2", "n", "component_id"), "named")
    discard(members, sets, links, more)
    joined = signed.select("doc_id", "n", "f1", "f2", "row_key").join(named, ["f1", "f2", "n"], "left")
    own = F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("doc_id"))
    key = [F.col("row_key").alias(key_col)] if key_col else []
    return joined.select("doc_id", F.col("n").alias("n_shingles"), own.alias("component_id"), *key).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.col("component_id").isNull()))


def small_batches(batches):
    """The batches in slices of a few megabytes of text, or a single longer row."""
    for batch in batches:
        for s, e in slices(batch, "text"):
            yield batch.slice(s, e - s)


def full_sets(texts: DataFrame, classes: DataFrame, wanted: DataFrame, shingle: int) -> DataFrame:
    """(cid, shingles) of the classes in ``wanted``, read again from one text of each."""

    def run(batches):
        for batch in small_batches(batches):
            sets, offsets = shingle_sets(batch.column("text"), shingle)
            a, b = names(sets, offsets)
            shingles = pa.ListArray.from_arrays(pa.array(offsets.astype(np.int32)), pa.array(sets.view(np.int64)))
            yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b), shingles], ["f1", "f2", "shingles"])
        give_back()

    needed = classes.join(wanted, "cid", "left_semi").select("cid", "f1", "f2", "row_key")
    found = texts.join(needed.select("row_key"), "row_key", "left_semi").select("text").mapInArrow(run, "f1 long, f2 long, shingles array<long>")
    return found.join(needed.select("cid", "f1", "f2"), ["f1", "f2"]).select("cid", "shingles").dropDuplicates(["cid"])


def confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Those of ``pairs`` (a, b) that are similar enough, by their full sets."""
    left, right = sets.select(F.col("cid").alias("a"), F.col("shingles").alias("sa")), sets.select(F.col("cid").alias("b"), F.col("shingles").alias("sb"))
    both = F.size(F.array_intersect("sa", "sb"))
    small, large = F.least(F.size("sa"), F.size("sb")), F.greatest(F.size("sa"), F.size("sb"))
    met = pairs.join(left, "a").join(right, "b").where(100 * small >= percent * large)
    return met.where(100 * both >= percent * (small + large - both)).select("a", "b")


def across(members: DataFrame, components: DataFrame, classes: DataFrame, sets: DataFrame, percent: int, near: int, places: int, cell: int) -> DataFrame:
    """Links (a, b) between classes that share a key but no component, as many as it takes to join the components."""
    placed = members.join(components.withColumnRenamed("node", "cid"), "cid", "left").withColumn("component", F.coalesce("component", "cid"))
    mixed = placed.groupBy("key").agg(F.min("component").alias("low"), F.max("component").alias("high")).where("low < high").select("key")
    groups = stash(placed.join(mixed, "key", "left_semi").select("lead", "cid", "component").distinct(), "groups")
    sizes = groups.groupBy("lead", "component").agg(F.count(F.lit(1)).alias("n"))
    sizes = sizes.groupBy("lead").agg(F.max(F.struct("n", "component")).alias("main"), F.sum("n").alias("n")).select("lead", F.col("main.component").alias("main"), F.ceil(F.col("main.n") / cell).alias("m"), F.ceil((F.col("n") - F.col("main.n")) / cell).alias("r"))
    salted = sizes.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))  # a group with many classes is joined in many tasks
    dealt = groups.withColumn("salt", F.pmod("cid", F.lit(SALTS)).cast("int")).join(salted, ["lead", "salt"])
    own, k = F.col("component") == F.col("main"), F.xxhash64("cid")
    others = lambda n: F.sequence(F.lit(0).cast("long"), n - 1)
    rest = F.pmod(k, F.col("r"))
    with_main = F.transform(others(F.col("m")), lambda j: F.struct(rest.alias("i"), (-1 - j).alias("j")))
    with_rest = F.transform(F.filter(others(F.col("r")), lambda j: j != rest), lambda j: F.struct(F.least(rest, j).alias("i"), F.greatest(rest, j).alias("j")))
    of_main = F.transform(others(F.col("r")), lambda i: F.struct(i.alias("i"), (-1 - F.pmod(k, F.col("m"))).alias("j")))
    dealt = dealt.withColumn("c", F.explode(F.when(own, of_main).otherwise(F.concat(with_main, with_rest))))
    dealt = dealt.withColumn("cell", F.xxhash64("lead", "c.i", "c.j")).select("cell", "cid", "component")

    def close(table: pa.Table) -> pa.Table:
        give_back()
        component = table.column("component").to_numpy()
        sig = np.frombuffer(b"".join(table.column("sig").to_pylist()), np.uint16).reshape(-1, places)
        n, some = len(component), np.zeros(len(component), bool)
        step = max(1, 2_000_000 // max(1, n))
        for i in range(0, n, step):
            apart = np.zeros((min(step, n - i), n), np.uint8)
            for p in range(places):
                apart += sig[i : i + step, None, p] != sig[None, :, p]
            some[i : i + step] = ((apart <= near) & (component[i : i + step, None] != component[None, :])).any(axis=1)
        return table.select(["cell", "cid", "component"]).filter(pa.array(some))

    def compare(table: pa.Table) -> pa.Table:
        give_back()
        cid, component = table.column("cid").to_numpy(), table.column("component").to_numpy()
        shingles = table.column("shingles").combine_chunks() if isinstance(table.column("shingles"), pa.ChunkedArray) else table.column("shingles")
        size = pc.list_value_length(shingles).to_numpy(zero_copy_only=False).astype(np.int32)
        both = intersections(np.repeat(np.arange(len(cid)), size), shingles.flatten().to_numpy(), len(cid))
        alike = np.zeros(both.shape, bool)
        for s in range(0, len(cid), ROWS):  # some rows at a time: no further matrix of numbers
            t = slice(s, s + ROWS)
            alike[t] = (100 * both[t] >= percent * (size[t, None] + size[None, :] - both[t])) & (component[t, None] != component[None, :])
        del both
        a, b = np.nonzero(np.triu(alike, 1))
        _, which = np.unique(component, return_inverse=True)
        use = joining(which[a], which[b])
        return pa.table([pa.array(cid[a[use]]), pa.array(cid[b[use]])], names=["a", "b"])

    found = dealt.join(classes.select("cid", "sig"), "cid").groupBy("cell").applyInArrow(close, "cell long, cid long, component long")
    found = stash(found, "close")
    return found.join(sets, "cid").groupBy("cell").applyInArrow(compare, "a long, b long")


def joining(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Which of the links (x, y) between numbered components it takes to join all that they join: each component takes its first, until none is left."""
    n = int(max(x.max(initial=-1), y.max(initial=-1))) + 1
    label, out = np.arange(n), [np.empty(0, np.int64)]
    while True:
        left = np.flatnonzero(label[x] != label[y])
        if not len(left):
            return np.concatenate(out)
        first = np.full(n, len(x))
        for end in (x, y):
            np.minimum.at(first, label[end[left]], left)
        taken = np.unique(first[first < len(x)])
        out.append(taken)
        p, q = label[x[taken]], label[y[taken]]
        up = np.arange(n)
        while (up[p] != up[q]).any():
            low = np.minimum(up[p], up[q])
            np.minimum.at(up, p, low)
            np.minimum.at(up, q, low)
        label = up[label]


def intersections(row: np.ndarray, item: np.ndarray, n: int, often: int = 16) -> np.ndarray:
    """n x n sizes of the intersections of n sets, given as (row, item) pairs: by matrix products for items that are often, by their few pairs for the others."""
    _, which, count = np.unique(item, return_inverse=True, return_counts=True)
    out = np.zeros((n, n), np.int32)
    many = np.flatnonzero(count > often)
    place = np.full(len(count), -1)
    place[many] = np.arange(len(many))
    own = place[which]
    for s in range(0, len(many), ITEMS):
        use = (own >= s) & (own < s + ITEMS)
        part = np.zeros((n, min(ITEMS, len(many) - s)), np.float32)
        part[row[use], own[use] - s] = 1
        for r in range(0, n, ROWS):
            out[r : r + ROWS] += (part[r : r + ROWS] @ part.T).astype(np.int32)
    few = (count[which] > 1) & (own < 0)
    order = np.argsort(which[few], kind="stable")
    r, w = row[few][order], which[few][order]
    for d in range(1, often):
        same = np.flatnonzero(w[d:] == w[:-d])
        if not len(same):
            break
        np.add.at(out, (r[same], r[same + d]), 1)
        np.add.at(out, (r[same + d], r[same]), 1)
    return out
