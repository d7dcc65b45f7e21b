"""Substring deduplication by prefix-partitioned suffix trees, words as symbols.

A repeat of ``window`` words or more is an inner node of the suffix tree at that depth or below, so only suffixes under such nodes are put into trees, and of these
only the left-diverse ones: where every place of a window has the same word before it, the suffix one word earlier shows the same repeat.

1. Filter. Blocks of documents ask with fingerprints of their windows (and of the word before each) which occur twice in all, and before which different
   words stand. A fingerprint decides nothing: two windows that share one only make a tree larger.
2. Suffixes. A block cuts its text at left-diverse windows into suffixes, each as far as windows go on to occur twice, as words. Equal ones become one leaf with a count by
   partial aggregation, however many blocks have them.
3. Prefixes. A census counts the text under each first word; prefixes with more than fits a task are lengthened (1, 2, 4, ... words, at most a window), so groups have
   prefixes of variable length, and all suffixes that share a window are in one group.
4. Subtrees. A group's suffixes in sorted order, with the words that neighbours have in common, are its subtree: each leaf hangs on an inner node at the greatest depth that it shares
   with a neighbour. Words are compared, no hashes.
5. Blocks get the depth of each of their suffixes and mark the words that nodes at ``window`` or deeper cover.

That words before a window differ is told by 32 bits: in one of 2**32 cases a repeat of exactly that kind could be overlooked; nothing is removed that doesn't repeat.
"""

from __future__ import annotations

import hashlib
from itertools import compress

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from superlevel.llm.exchange import ASK, as_table, ask, asking, heard
from superlevel.llm.frames import discard, in_blocks, n_blocks, only_keyed, stash, text_buffers
from superlevel.llm.words import Words, find_words, windows

DEEP, DIVERSE = 1, 2
#: From so many bytes of text on, fingerprints have 64 bits instead of 48.
WIDE_FROM = 2**40


def fingerprints(words: Words, window: int, wide: bool) -> tuple[np.ndarray, list[np.ndarray]]:
    """(first word of each window; fingerprints of the window, above, and of the word before it, below, in columns that sort by the window first)."""
    at, whole = windows(words, window)
    before = np.zeros(len(words.hash), np.uint32)
    before[1:] = (words.hash[:-1] >> np.uint64(32)).astype(np.uint32) | np.uint32(1)
    before[words.start[:-1][words.counts > 0]] = 0
    before = before[at]
    if wide:
        return at, [whole, before]
    return at, [(whole >> np.uint64(16) << np.uint64(16)) | (before >> np.uint32(16)).astype(np.uint64), before.astype(np.uint16)]


def same_keys(columns: list[np.ndarray]) -> tuple[list[np.ndarray], np.ndarray]:
    """Distinct fingerprints in order with their counts up to 2, and which of them each is."""
    *key, count = columns
    if not len(count):
        return columns, np.empty(0, np.int64)
    order = np.lexsort(key[::-1])
    new = np.ones(len(order), bool)
    new[1:] = np.logical_or.reduce([k[order[1:]] != k[order[:-1]] for k in key])
    which = np.empty(len(order), np.int64)
    which[order] = np.cumsum(new) - 1
    first = np.flatnonzero(new)
    total = np.add.reduceat(count[order].astype(np.int64), first)
    return [*[k[order[first]] for k in key], np.minimum(total, 2).astype(np.uint8)], which


def judge(columns: list[np.ndarray], wide: bool) -> np.ndarray:
    """Of sorted distinct fingerprints: whether the window occurs twice, and whether different words stand before it."""
    window = columns[0] if wide else columns[0] >> np.uint64(16)
    if not len(window):
        return np.empty(0, np.uint8)
    new = np.ones(len(window), bool)
    new[1:] = window[1:] != window[:-1]
    node, first = np.cumsum(new) - 1, np.flatnonzero(new)
    several = np.bincount(node) > 1
    often = np.add.reduceat(columns[-1].astype(np.int64), first) > 1
    return (often * DEEP + several * DIVERSE).astype(np.uint8)[node]


def suffixes(table: pa.Table, words: Words, window: int, at: np.ndarray, flags: np.ndarray) -> tuple[list[bytes], np.ndarray, np.ndarray, np.ndarray]:
    """(distinct suffixes in order, words separated and ended by one space; how often each occurs; first word and suffix of all that occur)."""
    n = len(words.hash)
    deep, diverse = np.zeros(n + 1, bool), np.zeros(n + 1, bool)
    deep[at], diverse[at] = (flags & DEEP) > 0, (flags & DIVERSE) > 0
    first = np.zeros(n + 1, bool)
    first[words.start[:-1][words.counts > 0]] = True
    start = deep.copy()
    start[1:] &= diverse[1:] | ~deep[:-1] | first[1:]
    begins = np.flatnonzero(start)
    stops = np.flatnonzero(start | ~deep)  # a suffix's windows end before the next start or the next window that isn't deep
    ends = stops[np.searchsorted(stops, begins, side="right")] + window - 1 if len(begins) else begins
    data, _ = text_buffers(table.column("text"))
    raw = data.tobytes() if len(begins) else b""
    found: dict[bytes, int] = {}
    which = np.empty(len(begins), np.int64)
    for i, (s, e) in enumerate(zip(words.begin[begins].tolist(), words.end[ends - 1].tolist() if len(begins) else [], strict=True)):
        which[i] = found.setdefault(b" ".join(raw[s:e].split()) + b" ", len(found))
    names = list(found)
    order = sorted(range(len(names)), key=names.__getitem__)
    rank = np.empty(len(names), np.int64)
    rank[order] = np.arange(len(names))
    which = rank[which]
    return [names[i] for i in order], np.bincount(which, minlength=len(names)), begins, which


def in_common(a: bytes, b: bytes) -> int:
    """How many first words two suffixes share."""
    n = min(len(a), len(b))
    differ = np.frombuffer(a, np.uint8, n) != np.frombuffer(b, np.uint8, n)
    k = int(differ.argmax()) if n else 0
    return a[: k if n and differ[k] else n].count(b" ")


def subtrees(window: int):
    """Over suffixes in sorted order: (suffix, depth of the inner node it hangs on), of those at ``window`` words or deeper."""

    def run(batches):
        last, copies, depth = None, 0, 0  # a leaf is done when its right neighbour is known
        for batch in batches:
            out = []
            for own, n in zip(batch.column("suffix").cast(pa.binary()).to_pylist(), batch.column("copies").to_pylist(), strict=True):
                shared = in_common(last, own) if last is not None else 0
                if last is not None and (copies > 1 or max(depth, shared) >= window):
                    out.append((last, last.count(b" ") if copies > 1 else max(depth, shared)))
                last, copies, depth = own, n, shared
            yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in out], pa.binary()).cast(pa.string()), pa.array([r[1] for r in out], pa.int64())], ["suffix", "depth"])
        if last is not None and (copies > 1 or depth >= window):
            yield pa.RecordBatch.from_arrays([pa.array([last], pa.binary()).cast(pa.string()), pa.array([last.count(b" ") if copies > 1 else depth], pa.int64())], ["suffix", "depth"])

    return run


def by_prefix(leaves: DataFrame, window: int, group_mb: float) -> tuple[DataFrame, int]:
    """(``leaves`` with the prefix of their group, number of groups to deal): prefixes are lengthened while the text below one is more than ``group_mb``."""
    size = F.octet_length("suffix").cast("long")
    total = leaves.agg(F.sum(size)).first()[0] or 0
    rows, k = leaves.withColumn("prefix", F.substring_index("suffix", " ", 1)), 1
    while k < window and total > group_mb * 1e6:
        heavy = stash(rows.groupBy("prefix").agg(F.sum(size).alias("size")).where(F.col("size") > int(group_mb * 1e6)).select("prefix", F.lit(True).alias("heavy")), "prefixes", tidy=True)
        if not heavy.take(1):
            break
        k = min(window, 2 * k)
        longer = F.when(F.col("heavy"), F.substring_index("suffix", " ", k)).otherwise(F.col("prefix"))
        rows = rows.join(heavy, "prefix", "left").withColumn("prefix", longer).drop("heavy")
    return rows, 1 + int(2 * total / (group_mb * 1e6))


def repeats(docs: DataFrame, window: int = 35, block_mb: float = 5.0, part_keys: int = 1_500_000, group_mb: float = 16.0, wide: bool | None = None, fan: int | None = None, finish=None, schema: str = "doc_id long, start long, stop long") -> DataFrame:
    """What ``finish(table, words, cover)`` makes of each block: by default one row for each maximal run of covered words.

    ``docs`` has doc_id, text and row_key. A word is covered if a window over it also starts anywhere else, in the same text or another.
    """
    blocks = n_blocks(docs, block_mb)
    dealt = in_blocks(docs, blocks)
    text = blocks * block_mb * 1e6
    wide = text > WIDE_FROM if wide is None else wide
    parts = max(1, int(text / 6 / part_keys))
    kinds = [np.uint64, np.uint32 if wide else np.uint16, np.uint8]
    spread = {"fan": fan} if fan else {}
    finish = finish or run_rows

    def keys(words: Words) -> tuple[np.ndarray, list[np.ndarray], np.ndarray]:
        at, columns = fingerprints(words, window, wide)
        return at, *same_keys([*columns, np.ones(len(at), np.uint8)])

    def send(table: pa.Table) -> pa.Table:
        _, columns, _ = keys(find_words(*text_buffers(table.column("text"))))
        return as_table(asking(table.column("block")[0].as_py(), columns[0], columns, parts, **spread), ASK)

    def cut_up(table: pa.Table, told: pa.Table) -> tuple:
        words = find_words(*text_buffers(table.column("text")))
        at, columns, which = keys(words)
        flags = heard(told, columns[0], np.uint8, parts, **spread)
        return words, *suffixes(table, words, window, at, flags[which])

    def leaves_of(table: pa.Table, told: pa.Table) -> pa.Table:
        _, names, copies, _, _ = cut_up(table, told)
        n = len(names)
        block = table.column("block")[0].as_py() if n else 0
        return pa.table([pa.array([block] * n, pa.int64()), pa.array(np.arange(n)), pa.array(names, pa.binary()).cast(pa.string()), pa.array(copies, pa.int64())], names=["asker", "i", "suffix", "copies"])

    def mark(table: pa.Table, told: pa.Table) -> pa.Table:
        is_depth = told.column("part").to_numpy() < 0
        words, names, _, begins, which = cut_up(table, told.filter(pa.array(~is_depth)))
        depths = told.filter(pa.array(is_depth))
        depth = np.zeros(len(names), np.int64)
        depth[depths.column("a").to_numpy()] = depths.column("n").to_numpy()
        change = np.zeros(len(words.hash) + 1, np.int64)
        long = depth[which]
        np.add.at(change, begins, long > 0)
        np.add.at(change, begins + long, -(long > 0).astype(np.int64))
        return finish(table, words, np.cumsum(change[:-1]) > 0)

    names = F.xxhash64("suffix").alias("h1"), F.xxhash64(F.lit(1), "suffix").alias("h2")  # 128 bits bring a tree's answer back to all places of a suffix
    asked = dealt.groupBy("block").applyInArrow(send, ASK)
    told = ask(asked, parts, kinds, np.uint8, lambda c: c[0], same_keys, lambda c: (judge(c, wide), 0, 0), **spread)
    told = stash(told.select("asker", "part", "n", "packed"), "flags", tidy=True)
    found = stash(dealt.groupBy("block").cogroup(told.groupBy(F.col("asker").cast("int"))).applyInArrow(leaves_of, "asker long, i long, suffix string, copies long"), "suffixes", tidy=True)
    leaves = stash(found.groupBy("suffix").agg(F.sum("copies").alias("copies")), "leaves", tidy=True)
    grouped, groups = by_prefix(leaves, window, group_mb)
    ordered = grouped.repartition(max(groups, 1), "prefix").sortWithinPartitions("suffix").select("suffix", "copies")
    deep = ordered.mapInArrow(subtrees(window), "suffix string, depth long")
    depths = stash(found.select("asker", "i", *names).join(deep.select(*names, "depth"), ["h1", "h2"]).select("asker", F.lit(-1).cast("long").alias("part"), F.col("depth").alias("n"), F.lit(None).cast("binary").alias("packed"), F.col("i").alias("a")), "depths", tidy=True)
    discard(leaves, found)
    both = told.withColumn("a", F.lit(0).cast("long")).unionByName(depths)
    return dealt.groupBy("block").cogroup(both.groupBy(F.col("asker").cast("int"))).applyInArrow(mark, schema)


def run_rows(table: pa.Table, words: Words, cover: np.ndarray) -> pa.Table:
    """A row for each maximal run of covered words: doc_id, start, stop (numbers of words in the text)."""
    rows = np.repeat(np.arange(table.num_rows), words.counts)
    edge = np.ones(len(cover), bool)
    edge[1:] = (cover[1:] != cover[:-1]) | (rows[1:] != rows[:-1])
    first = np.flatnonzero(edge & cover)
    ends = np.append(np.flatnonzero(edge), len(cover))
    last = ends[np.searchsorted(ends, first, side="right")] if len(first) else first
    base = words.start[:-1][rows[first]]
    return pa.table([table.column("doc_id").take(pa.array(rows[first])), pa.array(first - base, pa.int64()), pa.array(last - base, pa.int64())], names=["doc_id", "start", "stop"])


def kept_rows(table: pa.Table, words: Words, cover: np.ndarray) -> pa.Table:
    """A row for each text: doc_id, n_words, n_removed, kept_sha256, kept (the kept words, joined by one space)."""
    removed, kept = [], []
    for text, s, e in zip(table.column("text").to_pylist(), words.start[:-1].tolist(), words.start[1:].tolist(), strict=True):
        own = text.encode().split()
        gone = cover[s:e]
        removed.append(int(gone.sum()))
        kept.append(b" ".join(compress(own, (~gone).tolist()) if removed[-1] else own))
    return pa.table(
        [table.column("doc_id"), pa.array(words.counts, pa.int64()), pa.array(removed, pa.int64()), pa.array([hashlib.sha256(k).hexdigest() for k in kept], pa.string()), pa.array(kept, pa.binary()).cast(pa.string())],
        names=["doc_id", "n_words", "n_removed", "kept_sha256", "kept"],
    )


def digest_rows(table: pa.Table, words: Words, cover: np.ndarray) -> pa.Table:
    """Like ``kept_rows`` without the texts."""
    return kept_rows(table, words, cover).drop_columns(["kept"])


def remove_repeats(docs: DataFrame, window: int = 35, id_col: str = "doc_id", text_col: str = "text", with_text: bool = True, **options) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 and, with ``with_text``, kept of every row.

    Each word is removed that a window of ``window`` words covers whose word sequence also starts anywhere else, same text
    included; windows are judged on the input. Words are runs of anything but the six white-space characters. A null text counts as empty; fewer
    words than a window are left alone; repeated rows count as different places; ids may be null; other columns are
    left out; an empty table gives an empty result.
    """
    schema = "doc_id long, n_words long, n_removed long, kept_sha256 string" + (", kept string" if with_text else "")
    return repeats(only_keyed(docs, id_col, text_col), window, finish=kept_rows if with_text else digest_rows, schema=schema, **options)
