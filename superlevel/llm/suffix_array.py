"""Suffix-array deduplication over sparse suffixes: only those that start at content-selected minimisers are kept.

Of the ``GRAM``-word windows within a window of ``window`` words, the one with the smallest hash (the first of several) is its minimiser; equal
windows choose it at the same place, so every repeated window has its repeat among the suffixes that start there.

1. Blocks of documents ask which of their minimisers occur twice in all; the others are dropped.
2. These are sent with the words around them to parts by their hash (see ``exchange``), each distinct surrounding once for a block.
3. A part sorts the suffixes, compares neighbours (and likewise to the left, over the reversed words), and goes on with those whose match can be
   extended to ``window`` words. Extension is then decided for each window around a minimiser among all equal ones, without pairs.
4. Blocks get two bits for each window: it repeats; an earlier place (smaller doc_id, then position) has it too. Of equal surroundings
   only the first place takes part in step 3; at the others all windows repeat.

What step 4 removes is every word in a window that an earlier place has: the first occurrence of a passage stays.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from superlevel.llm.exchange import ASK, FAN, as_table, ask, asking, distinct_counts, heard
from superlevel.llm.frames import give_back, in_blocks, keyed, n_blocks, stash, text_buffers
from superlevel.llm.words import SECOND, WIDE, Words, covered, find_words, mix, powers, windows

GRAM = 10


def anchors(words: Words, window: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(first words of the minimisers, their hashes, smallest and largest distance from the start of a window they stand for)."""
    gram = min(GRAM, window)
    at, whole = windows(words, gram)
    none = np.empty(0, np.int64)
    if not len(at):
        return none, np.empty(0, np.uint64), none, none
    value = np.full(len(words.hash), np.iinfo(np.uint64).max, np.uint64)
    value[at] = whole
    best = np.arange(len(value))
    span, want = 1, window - gram + 1

    def left_of(p: np.ndarray, q: np.ndarray) -> np.ndarray:
        return np.where(value[q] < value[p], q, p)

    while span * 2 <= want:
        best = np.append(left_of(best[:-span], best[span:]), best[len(best) - span :])
        span *= 2
    if span < want:
        rest = want - span
        best = np.append(left_of(best[:-rest], best[rest:]), best[len(best) - rest :])
    starts, _ = windows(words, window)
    if not len(starts):
        return none, np.empty(0, np.uint64), none, none
    p = best[starts]
    new = np.ones(len(p), bool)
    new[1:] = (p[1:] != p[:-1]) | (starts[1:] != starts[:-1] + 1)
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(p)) - 1
    return p[first], value[p[first]], p[first] - starts[last], p[first] - starts[first]


def surroundings(words: Words, at: np.ndarray, low: np.ndarray, high: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
    """(words around each minimiser as 32-bit hashes, zero where no window of it reaches; a hash of all that)."""
    left = window - min(GRAM, window)
    offsets = np.arange(-left, window)
    used = (offsets >= -high[:, None]) & (offsets < window - low[:, None])
    place = np.clip(at[:, None] + offsets, 0, max(0, len(words.hash) - 1))
    around = np.where(used, (words.hash[place] >> np.uint64(32)).astype(np.uint32) | np.uint32(1), np.uint32(0))
    whole = (around.astype(np.uint64) * powers(WIDE, len(offsets))).sum(axis=1, dtype=np.uint64)
    return around, mix(whole + low.astype(np.uint64) * SECOND + (high.astype(np.uint64) << np.uint64(32)))


def longest(rows: np.ndarray, group: np.ndarray) -> np.ndarray:
    """For each row the longest common prefix with any other row of its group, found at a neighbour in sorted order."""
    n, width = rows.shape
    keyed = np.concatenate([group.astype(">u8").view(np.uint8).reshape(n, 8), rows.astype(">u4").view(np.uint8).reshape(n, width * 4)], axis=1)
    order = np.argsort(np.ascontiguousarray(keyed).view(f"S{keyed.shape[1]}").ravel(), kind="stable")
    a, b = rows[order[:-1]], rows[order[1:]]
    differ = (a != b) | (a == 0)
    common = np.where(differ.any(axis=1), differ.argmax(axis=1), width)
    common[group[order[:-1]] != group[order[1:]]] = -1
    best = np.full(n, -1)
    best[order[:-1]] = common
    best[order[1:]] = np.maximum(best[order[1:]], common)
    return best


def matches(gram: np.ndarray, around: np.ndarray, low: np.ndarray, high: np.ndarray, place: tuple[np.ndarray, ...], window: int) -> tuple[np.ndarray, np.ndarray]:
    """For each suffix, bits by distance: windows that have an equal one; windows that have an equal one at an earlier place."""
    n, left = len(gram), window - min(GRAM, window)
    again, later = np.zeros(n, np.uint64), np.zeros(n, np.uint64)
    if n < 2:
        return again, later
    right = longest(around[:, left:], gram)
    reach = right >= 0
    back = np.full(n, -1)
    back[reach] = longest(around[reach][:, :left][:, ::-1], gram[reach]) if left else 0
    some = np.flatnonzero(reach & (right + back >= window))
    if not len(some):
        return again, later
    sums = np.zeros((len(some), around.shape[1] + 1), np.uint64)
    np.cumsum(around[some].astype(np.uint64) * powers(WIDE, around.shape[1]), axis=1, out=sums[:, 1:])
    rank = np.empty(len(some), np.int64)
    rank[np.lexsort([p[some] for p in place[::-1]])] = np.arange(len(some))
    for o in range(left + 1):
        can = np.flatnonzero((low[some] <= o) & (o <= high[some]) & (right[some] >= window - o) & (back[some] >= o))
        if len(can) < 2:
            continue
        key = (sums[can, left - o + window] - sums[can, left - o]) ^ mix(gram[some[can]])
        order = np.lexsort((rank[can], key))
        k = key[order]
        same = k[1:] == k[:-1]
        twin, after = np.zeros(len(k), bool), np.zeros(len(k), bool)
        after[1:] = same
        twin[1:] = same
        twin[:-1] |= same
        bit = np.uint64(1) << np.uint64(o)
        again[some[can[order[twin]]]] |= bit
        later[some[can[order[after]]]] |= bit
    return again, later


def same_surroundings(columns: list[np.ndarray]) -> tuple[list[np.ndarray], np.ndarray]:
    """Distinct (minimiser, surrounding) with their first place and count up to 2, and which of them each is."""
    gram, name, ids, pos, block = columns[:5]
    order = np.lexsort((block, pos, ids, name, gram))
    new = np.ones(len(order), bool)
    new[1:] = (gram[order[1:]] != gram[order[:-1]]) | (name[order[1:]] != name[order[:-1]])
    which = np.empty(len(order), np.int64)
    which[order] = np.cumsum(new) - 1
    first = np.flatnonzero(new)
    total = np.add.reduceat(columns[-1][order].astype(np.int64), first) if len(first) else np.empty(0, np.int64)
    return [*[c[order[first]] for c in columns[:-1]], np.minimum(total, 2).astype(np.uint8)], which


#: What a block hears of a surrounding: bits of windows, and its first place.
VERDICT = np.dtype([("again", np.uint64), ("later", np.uint64), ("id", np.int64), ("pos", np.uint32), ("block", np.int32)])


def repeats(docs: DataFrame, window: int, finish, schema: str, block_mb: float = 8.0, part_mb: float = 16.0, fan: int = FAN) -> DataFrame:
    """What ``finish(table, words, again, later)`` makes of each block; the two masks mark words. ``docs`` has doc_id, text and row_key."""
    gram = min(GRAM, window)
    if window - gram > 63:
        raise ValueError("windows of up to 73 words")
    blocks = n_blocks(docs, block_mb)
    dealt = in_blocks(docs, blocks)
    few, many = blocks // 4 + 1, 1 + int(blocks * block_mb * 4 / part_mb)
    width = 2 * window - gram
    around_type = np.dtype(("V", 4 * width))
    kinds = [np.uint64, np.uint64, np.int64, np.uint32, np.int32, np.uint8, np.uint8, around_type, np.uint8]

    def sorted_rows(table: pa.Table) -> pa.Table:
        return table.take(pc.sort_indices(table, [("doc_id", "ascending"), ("text", "ascending")])) if table.num_rows > 1 else table

    def tell(table: pa.Table) -> pa.Table:
        give_back()
        _, grams, _, _ = anchors(find_words(*text_buffers(table.column("text"))), window)
        names, counts = np.unique(mix(grams), return_counts=True)  # minimisers are small numbers, so they are spread anew
        return as_table(asking(table.column("block")[0].as_py(), names, [names, np.minimum(counts, 2).astype(np.uint8)], few, fan), ASK)

    def surrounded(table: pa.Table, alive: pa.Table | None) -> tuple:
        """Words; of the minimisers (with ``alive``, those that occur twice): place, spread hash, reach, surrounding; the distinct ones, their first places, which each is."""
        words = find_words(*text_buffers(table.column("text")))
        at, grams, low, high = anchors(words, window)
        grams = mix(grams)
        if alive is not None:
            names, which = np.unique(grams, return_inverse=True)
            wanted = heard(alive, names, np.uint8, few, fan)[which] > 0
            at, grams, low, high = at[wanted], grams[wanted], low[wanted], high[wanted]
        around, whole = surroundings(words, at, low, high, window)
        order = np.lexsort((whole, grams))  # stable, and rows are sorted, so the first is the earliest
        new = np.ones(len(order), bool)
        new[1:] = (whole[order[1:]] != whole[order[:-1]]) | (grams[order[1:]] != grams[order[:-1]])
        which = np.empty(len(order), np.int64)
        which[order] = np.cumsum(new) - 1
        first = order[new]
        row = np.searchsorted(words.start, at[first], side="right") - 1
        ids = table.column("doc_id").fill_null(2**63 - 1).to_numpy()[row].astype(np.int64) if len(first) else np.empty(0, np.int64)
        pos = (at[first] - words.start[row]).astype(np.uint32)
        return words, at, grams, low, high, around, whole, first, which, ids, pos

    def send(table: pa.Table, alive: pa.Table) -> pa.Table:
        table = sorted_rows(table)
        _, _, grams, low, high, around, whole, first, which, ids, pos = surrounded(table, alive)
        block = table.column("block")[0].as_py() if table.num_rows else 0
        copies = np.minimum(np.bincount(which, minlength=len(first)), 2).astype(np.uint8)
        whole_around = np.ascontiguousarray(around[first]).view(around_type).reshape(len(first)) if len(first) else np.empty(0, around_type)
        columns = [grams[first], whole[first], ids, pos, np.full(len(first), block, np.int32), low[first].astype(np.uint8), high[first].astype(np.uint8), whole_around, copies]
        return as_table(asking(block, grams[first], columns, many, fan), ASK)

    def compare(columns: list[np.ndarray]) -> tuple[np.ndarray, int, int]:
        grams, _, ids, pos, block, low, high, around, copies = columns
        out = np.zeros(len(grams), VERDICT)
        out["id"], out["pos"], out["block"] = ids, pos, block
        if len(grams):
            words = np.ascontiguousarray(around).view(np.uint32).reshape(len(grams), width)
            again, later = matches(grams, words, low.astype(np.int64), high.astype(np.int64), (ids, pos, block), window)
            out["again"], out["later"] = np.where(copies > 1, all_windows(low, high), again), later
        return out, 0, 0

    def all_windows(low: np.ndarray, high: np.ndarray) -> np.ndarray:
        every = np.zeros(len(low), np.uint64)
        for o in range(window - gram + 1):
            every |= ((low <= o) & (o <= high)).astype(np.uint64) << np.uint64(o)
        return every

    def mark(table: pa.Table, told: pa.Table) -> pa.Table:
        give_back()
        table = sorted_rows(table)
        kind = told.column("kind").to_numpy()
        words, at, grams, low, high, _, _, first, which, ids, pos = surrounded(table, told.filter(pa.array(kind == 0)))
        verdict = heard(told.filter(pa.array(kind == 1)), grams[first], VERDICT, many, fan)
        block = table.column("block")[0].as_py() if table.num_rows else 0
        own = (verdict["id"] == ids) & (verdict["pos"] == pos) & (verdict["block"] == block)  # the first place of all
        earliest = np.zeros(len(at), bool)
        earliest[first] = own
        again, later = verdict["again"][which], np.where(earliest, verdict["later"][which], all_windows(low, high))
        starts = [[], []]
        for o in range(window - gram + 1):
            for k, bits in enumerate((again, later)):
                starts[k].append(at[(bits >> np.uint64(o)) & np.uint64(1) == 1] - o)
        n = len(words.hash)
        return finish(table, words, *(covered(np.concatenate(s), window, n) for s in starts))

    def place(columns: list[np.ndarray]) -> np.ndarray:
        return columns[0]

    asked = dealt.groupBy("block").applyInArrow(tell, ASK)
    alive = ask(asked, few, [np.uint64, np.uint8], np.uint8, place, distinct_counts(2), lambda c: (c[1] > 1, 0, 0), fan).select("asker", "part", "n", "packed")
    alive = stash(alive, "alive")
    sent = dealt.groupBy("block").cogroup(alive.groupBy(F.col("asker").cast("int"))).applyInArrow(send, ASK)
    found = ask(sent, many, kinds, VERDICT, place, same_surroundings, compare, fan).select("asker", "part", "n", "packed")
    told = alive.withColumn("kind", F.lit(0)).unionByName(found.withColumn("kind", F.lit(1)))
    return dealt.groupBy("block").cogroup(told.groupBy(F.col("asker").cast("int"))).applyInArrow(mark, schema)


def without(data: bytes, begin: np.ndarray, gone: np.ndarray) -> bytes:
    """A text without its words marked in ``gone``, each cut with the white space behind it; all else stays as it is."""
    change = np.flatnonzero(np.diff(gone.astype(np.int8), prepend=0, append=0))
    out, at = [], 0
    for s, e in zip(change[::2].tolist(), change[1::2].tolist(), strict=True):
        out.append(data[at : int(begin[s])])
        at = int(begin[e]) if e < len(begin) else len(data)
    out.append(data[at:])
    return b"".join(out)


def remove_repeats(docs: DataFrame, window: int = 50, id_col: str = "doc_id", text_col: str = "text", carry: list[str] | None = None, with_text: bool = True, **options) -> DataFrame:
    """doc_id, n_words, n_repeated, n_removed, kept_sha256 and, with ``with_text``, kept of every row; columns named in ``carry`` as well.

    n_repeated: words in a window of ``window`` words that also occurs elsewhere, same text included. n_removed: words in one that an earlier
    place has; the first occurrence (by doc_id, then position; a null id is last, equal places in any order) stays. kept: the text without the removed words, what is between the
    others unchanged; kept_sha256: of the kept words joined by one space. Words are runs of anything but the six white-space characters. A null text
    counts as empty and stays null only in what ``carry`` names; texts shorter than a window are left alone; an empty table gives an empty result.
    """
    carry = [c for c in (carry or []) if c not in (id_col, text_col)]
    base = keyed(docs, F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"), *[F.col(f"`{c}`").alias(f"_carry{i}") for i, c in enumerate(carry)])
    kinds = {f"_carry{i}": base.schema[f"_carry{i}"].dataType.simpleString() for i in range(len(carry))}
    schema = "doc_id long, n_words long, n_repeated long, n_removed long, kept_sha256 string" + ", kept string" * with_text + "".join(f", {c} {kind}" for c, kind in kinds.items())

    def finish(table: pa.Table, words: Words, again: np.ndarray, later: np.ndarray) -> pa.Table:
        repeated, removed, digests, texts = [], [], [], []
        offsets = words.start.tolist()
        _, text_offsets = text_buffers(table.column("text"))
        for i, text in enumerate(table.column("text").to_pylist()):
            s, e = offsets[i], offsets[i + 1]
            gone = later[s:e]
            raw = text.encode()
            own = raw.split()
            repeated.append(int(again[s:e].sum()))
            removed.append(int(gone.sum()))
            if removed[-1]:
                own = [w for w, g in zip(own, gone.tolist(), strict=True) if not g]
                raw = without(raw, words.begin[s:e] - text_offsets[i], gone)
            digests.append(hashlib.sha256(b" ".join(own)).hexdigest())
            texts.append(raw)
        columns = [table.column("doc_id"), pa.array(words.counts, pa.int64()), pa.array(repeated, pa.int64()), pa.array(removed, pa.int64()), pa.array(digests, pa.string())]
        columns += [pa.array(texts, pa.binary()).cast(pa.string())] if with_text else []
        return pa.table(columns + [table.column(c) for c in kinds], names=["doc_id", "n_words", "n_repeated", "n_removed", "kept_sha256", *["kept"] * with_text, *kinds])

    return repeats(base, window, finish, schema, **options).withColumnsRenamed({f"_carry{i}": c for i, c in enumerate(carry)})
