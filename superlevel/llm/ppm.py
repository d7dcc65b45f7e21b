"""Language-model scores by prediction by partial matching, and a word model beside them.

The byte model is a trie of contexts of up to ``order`` bytes with counts of the bytes that followed them in the training texts. A byte's probability starts at
the longest known context; a byte that never followed there costs an escape (as probable as there are distinct bytes: method C) and is looked
for in the next shorter context, where bytes of the longer one are excluded from all counts; what no context knows is equally probable among the
bytes left. Texts end with an end symbol and begin in a context of begin symbols (bytes that UTF-8 never uses).

Pretrained: each block of texts counts its own grams (a context of ``order`` bytes and the byte after it) and sends them to parts by the last three bytes of
the context, so that a part adds up all levels of the trie from order 3 on by itself; it answers each block with the log-probabilities of the block's own
grams. The trie as a whole is never in one place, and it grows with the texts. Only orders 0 to 2, at most 256**3 counts, are known to all parts.
Adaptive: each text is scored by what it has shown so far.
"""

from __future__ import annotations

import zlib

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from superlevel.llm.exchange import ASK, FAN, as_table, ask, asking, heard
from superlevel.llm.frames import in_blocks, n_blocks, only, only_keyed, slices, stash, text_buffers
from superlevel.llm.words import find_words, mix

BEGIN, END = 0xFF, 0xFE
ORDER = 4  # of the query


def trigrams(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(two bytes of context and the byte, as one number, for all bytes and ends of the texts; offsets)."""
    n = len(offsets) - 1
    size = np.diff(offsets) + 1
    out_offsets = np.zeros(n + 1, np.int64)
    np.cumsum(size, out=out_offsets[1:])
    flat = np.full(out_offsets[-1] + 2, END, np.uint8)
    flat[2:][np.repeat(out_offsets[:-1] - offsets[:-1], size - 1) + np.arange(len(data))] = data
    one, two = flat[1:-1].copy(), flat[:-2].copy()
    one[out_offsets[:-1]] = BEGIN
    two[out_offsets[:-1]] = BEGIN
    second = out_offsets[:-1][size > 1] + 1
    two[second] = BEGIN
    return (two.astype(np.int32) << 16) | (one.astype(np.int32) << 8) | flat[2:], out_offsets


def log_table(cells: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(row of each of the 65,536 contexts, rows of 256 log10 probabilities) from the counts of trigrams."""
    context = cells >> 8
    seen = np.unique(context)
    deep = np.zeros((len(seen), 256))
    deep[np.searchsorted(seen, context), cells & 255] = counts
    one, zero = np.zeros((256, 256)), np.zeros(256)
    np.add.at(one, seen & 255, deep)
    zero = one.sum(axis=0)
    known_one = one.sum(axis=1) > 0

    def levels(tables: list[np.ndarray]) -> np.ndarray:
        rows = len(tables[0])
        p = np.zeros((rows, 256))
        left, excluded = np.ones((rows, 1)), np.zeros((rows, 256), bool)
        for t in tables:
            n = np.where(excluded, 0, t)
            total, distinct = n.sum(axis=1, keepdims=True), (n > 0).sum(axis=1, keepdims=True)
            some = total > 0
            below = np.where(some, total + distinct, 1)
            p += np.where(some, left * n / below, 0)
            left = np.where(some, left * distinct / below, left)
            excluded = excluded | (n > 0)
        rest = (~excluded).sum(axis=1, keepdims=True)
        p += np.where(excluded, 0, left / np.maximum(rest, 1))
        return np.log10(np.maximum(p, 1e-300)).astype(np.float32)

    zero_row = levels([zero[None, :]])
    one_rows = levels([one, np.broadcast_to(zero, (256, 256))])
    parts = [zero_row, one_rows]
    for s in range(0, len(seen), 2048):
        c = seen[s : s + 2048]
        parts.append(levels([deep[s : s + 2048], one[c & 255], np.broadcast_to(zero, (len(c), 256))]))
    row = np.where(known_one, 1 + np.arange(256), 0)[np.arange(65536) & 255]
    row[seen] = 257 + np.arange(len(seen))
    return row.astype(np.int32), np.concatenate(parts)


def grams(data: np.ndarray, offsets: np.ndarray, order: int) -> tuple[np.ndarray, np.ndarray]:
    """(``order`` bytes of context and the byte, as one number, for all bytes and ends of the texts; offsets)."""
    size = np.diff(offsets) + 1
    out_offsets = np.zeros(len(offsets), np.int64)
    np.cumsum(size, out=out_offsets[1:])
    before = np.repeat(np.arange(1, len(offsets)) * order, size)  # begin symbols up to each text
    at = before + np.arange(out_offsets[-1])
    padded = np.full(out_offsets[-1] + (len(offsets) - 1) * order, BEGIN, np.uint8)
    padded[at] = END
    padded[np.delete(at, out_offsets[1:] - 1)] = data
    key = padded[at].astype(np.uint64)
    for k in range(1, order + 1):
        key |= padded[at - k].astype(np.uint64) << np.uint64(8 * k)
    return key, out_offsets


def tail(key: np.ndarray, order: int) -> np.ndarray:
    """Grams cut to a shorter context."""
    return key & np.uint64((1 << 8 * (order + 1)) - 1)


class Level:
    """Counts of grams of one order (sorted), and of each context: how often it occurs, how many bytes follow it, how often these follow the next shorter context."""

    def __init__(self, key: np.ndarray, count: np.ndarray):
        self.key, self.count = key, count.astype(np.float64)
        self.context, first = np.unique(key >> np.uint64(8), return_index=True)
        self.first = first
        self.total = np.add.reduceat(self.count, first) if len(first) else np.zeros(0)
        self.distinct = np.diff(np.append(first, len(key))).astype(np.float64)
        self.shorter = np.zeros(len(first))

    def place(self, where: np.ndarray, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        at = np.minimum(np.searchsorted(where, wanted), max(0, len(where) - 1))
        return at, where[at] == wanted if len(where) else np.zeros(len(wanted), bool)

    def below(self, level: Level, order: int) -> None:
        """Sets ``shorter`` from the next shorter order, which has all of these grams."""
        if len(self.first):
            self.shorter = np.add.reduceat(level.count[np.searchsorted(level.key, tail(self.key, order - 1))], self.first)


def gram_logs(key: np.ndarray, count: np.ndarray, order: int, two: Level, row: np.ndarray, rows: np.ndarray) -> np.ndarray:
    """Log10 probabilities of sorted grams, of which those with a count of 0 were never learned, from all learned grams with their last three bytes of context.

    ``two`` has the counts of order 2 and ``row``, ``rows`` its log_table. A byte that followed a context also followed all shorter ones, so what is excluded from
    an order is what the next longer context knows.
    """
    learned = count > 0
    levels = {order: Level(key[learned], count[learned]), 2: two}
    for k in range(order - 1, 2, -1):
        names, which = np.unique(tail(levels[order].key, k), return_inverse=True)
        levels[k] = Level(names, np.bincount(which, weights=levels[order].count, minlength=len(names)))
    for k in range(order, 2, -1):
        levels[k].below(levels[k - 1], k)
    out = np.zeros(len(key))
    top = levels[order]
    at = np.searchsorted(top.context, top.key >> np.uint64(8))
    out[learned] = np.log10(top.count / (top.total + top.distinct)[at])
    left = np.flatnonzero(~learned)
    log, gone, gone_distinct = np.zeros(len(left)), np.zeros(len(left)), np.zeros(len(left))
    for k in range(order, 1, -1):
        wanted, level = tail(key[left], k), levels[k]
        c, known = level.place(level.context, wanted >> np.uint64(8))
        g, found = level.place(level.key, wanted)
        if len(level.context):
            distinct = np.where(known, level.distinct[c] - gone_distinct, 0)
            below = np.where(known, level.total[c] - gone + distinct, 1)
            log[found] += np.log10(level.count[g[found]] / below[found])
            escape = known & ~found & (distinct > 0)
            log[escape] += np.log10(distinct[escape] / below[escape])
            gone, gone_distinct = np.where(known, level.shorter[c], 0), np.where(known, level.distinct[c], 0)
        if k == 2:  # what the table says of a byte unknown here has one escape too many
            lost = ~found
            log[lost] += rows[row[(wanted[lost] >> np.uint64(8)).astype(np.int64)], (wanted[lost] & np.uint64(255)).astype(np.int64)]
            if len(level.context):
                lost &= known
                log[lost] += np.log10((level.total + level.distinct)[c[lost]] / level.distinct[c[lost]])
        out[left[found]] = log[found]
        left, log, gone, gone_distinct = left[~found], log[~found], gone[~found], gone_distinct[~found]
    out[left] = log
    return out


def adaptive_score(text: bytes, order: int = 4) -> float:
    """Log10 probability of a text under a model that has seen only what came before, with exclusion and method C."""
    trie: dict[bytes, dict[int, int]] = {}
    total = 0.0
    for i in range(len(text) + 1):
        byte = text[i] if i < len(text) else END
        excluded: set[int] = set()
        p, found = 1.0, -1
        for k in range(min(order, i), -1, -1):
            counts = trie.get(text[i - k : i])
            if not counts:
                continue
            n = sum(c for b, c in counts.items() if b not in excluded)
            distinct = sum(b not in excluded for b in counts)
            if byte in counts and byte not in excluded:
                p *= counts[byte] / (n + distinct)
                found = k
                break
            if distinct:
                p *= distinct / (n + distinct)
                excluded |= counts.keys()
        if found < 0:
            p /= 256 - len(excluded)
        total += float(np.log10(p))
        for k in range(max(found, 0), min(order, i) + 1):  # shorter contexts than the one that knew it stay as they are
            trie.setdefault(text[i - k : i], {})
            trie[text[i - k : i]][byte] = trie[text[i - k : i]].get(byte, 0) + 1
    return total


def adaptive(docs: DataFrame, order: int = 4, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_bytes, score of every row, each text by itself. A null text counts as empty and costs its end."""

    def run(batches):
        for batch in batches:
            raw = [t.encode() for t in batch.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(map(len, raw), pa.int64()), pa.array([adaptive_score(t, order) for t in raw], pa.float64())], ["doc_id", "n_bytes", "score"])

    return only(docs, id_col, text_col).mapInArrow(run, "doc_id long, n_bytes long, score double")


def in_training(ids: list[int | None], folds: int, fold: int) -> np.ndarray:
    """Whether each id is learned from: crc32 of its decimal digits (none: of nothing) modulo ``folds`` isn't ``fold``."""
    return np.array([zlib.crc32(b"" if i is None else b"%d" % i) % folds != fold for i in ids], bool)


def trigram_counts(texts: DataFrame, folds: int, fold: int) -> DataFrame:
    """(cell, n): how often each byte follows each two in training texts; cell -1: the training texts themselves."""

    def count(batches):
        total = np.zeros(1 << 24, np.int64)
        learned = 0
        for batch in batches:
            train = in_training(batch.column("doc_id").to_pylist(), folds, fold)
            learned += int(train.sum())
            for s, e in slices(batch, "text", 2_000_000):
                part = batch.column("text").slice(s, e - s).filter(pa.array(train[s:e]))
                cells, n = np.unique(trigrams(*text_buffers(part))[0], return_counts=True)
                total[cells] += n
        cells = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(np.append(cells, -1), pa.int32()), pa.array(np.append(total[cells], learned), pa.int64())], ["cell", "n"])

    return texts.mapInArrow(count, "cell int, n long").groupBy("cell").agg(F.sum("n").alias("n"))


def place_of(columns: list[np.ndarray]) -> np.ndarray:
    """Where (key, is it a gram, ...) is asked for: words by their hash in the lower half, grams by the last three bytes of their context in the upper half."""
    key, kind = columns[0], columns[1]
    return np.where(kind == 0, key >> np.uint64(1), (mix((key >> np.uint64(8)) & np.uint64(0xFFFFFF)) >> np.uint64(1)) | np.uint64(1 << 63))


def score(docs: DataFrame, folds: int = 7, fold: int = 2, id_col: str = "doc_id", text_col: str = "text", block_mb: float = 6.0, order: int = 2, fan: int = FAN) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, n_bytes of every row.

    Words (A-Z lower-cased) and one end are the tokens of the base model, an add-one unigram over the training tokens: n_known of a text's tokens have been
    seen. score is the byte model's log10 probability of the whole text as it is, from contexts of up to ``order`` bytes (2 to 7). Held-out texts, by the id's checksum, teach neither model.
    A null text counts as empty: one token, the end. Null ids have a checksum of nothing; repeated rows are scored alike; other columns are left out;
    an empty table gives an empty result, and without any training text all counts are 0.
    """
    if not 2 <= order <= 7:
        raise ValueError("the order must be from 2 to 7")
    texts = only_keyed(docs, id_col, text_col)
    blocks = n_blocks(texts, block_mb)
    dealt = in_blocks(texts, blocks)
    parts = max(1, blocks // 2)  # half of them for words

    def text_keys(table: pa.Table, train: np.ndarray) -> tuple:
        """Words; the distinct keys of the block (words, then grams) in order of their places with their counts in texts to learn from; places; the words' keys; the distinct grams."""
        words = find_words(*text_buffers(table.column("text")), lower=True)
        names, which = np.unique(words.hash, return_inverse=True)
        keys, counts, is_gram = [names], [np.bincount(which, weights=np.repeat(train, words.counts), minlength=len(names))], [np.zeros(len(names), np.uint8)]
        distinct = np.empty(0, np.uint64)
        if order > 2:
            found, often = [distinct], [np.empty(0)]
            for s, e in slices(table, "text", 2_000_000):
                own, offsets = grams(*text_buffers(table.column("text").slice(s, e - s)), order)
                codes, some = pd.factorize(own)
                found.append(some)
                often.append(np.bincount(codes, weights=np.repeat(train[s:e], np.diff(offsets)), minlength=len(some)))
            distinct, each = np.unique(np.concatenate(found), return_inverse=True)
            keys.append(distinct)
            counts.append(np.bincount(each, weights=np.concatenate(often), minlength=len(distinct)))
            is_gram.append(np.ones(len(distinct), np.uint8))
        columns = [np.concatenate(keys), np.concatenate(is_gram), np.concatenate(counts).astype(np.uint64)]
        where = place_of(columns)
        by_place = np.lexsort((columns[0], where))
        return words, [c[by_place] for c in columns], where[by_place], by_place, which, distinct

    def learn(table: pa.Table) -> pa.Table:
        train = in_training(table.column("doc_id").to_pylist(), folds, fold)
        _, columns, where, _, _, _ = text_keys(table, train)
        return as_table(asking(table.column("block")[0].as_py(), where, columns, parts, fan), ASK)

    def add(columns: list[np.ndarray]) -> tuple[list[np.ndarray], np.ndarray]:
        key, kind, count = columns
        where = place_of(columns)
        by_place = np.lexsort((key, where))
        new = np.ones(len(key), bool)
        new[1:] = (key[by_place[1:]] != key[by_place[:-1]]) | (kind[by_place[1:]] != kind[by_place[:-1]])
        which = np.empty(len(key), np.int64)
        which[by_place] = np.cumsum(new) - 1
        first = by_place[new]
        return [key[first], kind[first], np.bincount(which, weights=count, minlength=len(first)).astype(np.uint64)], which

    def settle(columns: list[np.ndarray]) -> tuple[np.ndarray, int, int]:
        key, kind, count = columns
        out = count.astype(np.float64)
        own = np.flatnonzero(kind == 1)
        if len(own):
            in_order = own[np.argsort(key[own])]
            out[in_order] = gram_logs(key[in_order], count[in_order].astype(np.int64), order, Level(*model.value[0]), *model.value[1])
        words = count[kind == 0]
        return out, int(words.sum()), int((words > 0).sum())

    found = trigram_counts(texts, folds, fold).toPandas().sort_values("cell")  # at most 256**3 rows, whatever the corpus
    trained = found["cell"] >= 0
    ends = int(found["n"][~trained].sum())  # each training text has one end
    low = found["cell"][trained].to_numpy(np.int64), found["n"][trained].to_numpy(np.int64)
    model = docs.sparkSession.sparkContext.broadcast(((low[0].astype(np.uint64), low[1]), log_table(*low)))
    asked = dealt.groupBy("block").applyInArrow(learn, ASK)
    told = stash(ask(asked, parts, [np.uint64, np.uint8, np.uint64], np.float64, place_of, add, settle, fan), "counts")
    tokens, vocabulary = told.agg(F.coalesce(F.sum("a"), F.lit(0)), F.coalesce(F.sum("b"), F.lit(0))).first()
    tokens, vocabulary = tokens + ends, vocabulary + (ends > 0)

    def rate(table: pa.Table, answers: pa.Table) -> pa.Table:
        held = ~in_training(table.column("doc_id").to_pylist(), folds, fold)
        words, columns, where, by_place, which, distinct = text_keys(table, ~held)
        answer = np.empty(len(where))
        answer[by_place] = heard(answers, where, np.float64, parts, fan)
        n_names = len(where) - len(distinct)
        known = answer[:n_names]
        below = float(tokens + vocabulary + 1)
        c = known[which]
        text = np.repeat(np.arange(table.num_rows), words.counts)
        logs = np.log10((c + 1) / below)
        base = np.bincount(text, weights=logs, minlength=table.num_rows) + np.log10((ends + 1) / below)
        n_known = np.bincount(text, weights=c > 0, minlength=table.num_rows).astype(np.int64) + (ends > 0)
        scores, gram_log = [], answer[n_names:]
        for s, e in slices(table, "text", 2_000_000):
            column = text_buffers(table.column("text").slice(s, e - s))
            if order > 2:
                own, offsets = grams(*column, order)
                codes, own = pd.factorize(own)
                each = gram_log[np.searchsorted(distinct, own)][codes]
            else:
                row, rows = model.value[1]
                own, offsets = trigrams(*column)
                each = rows[row[own >> 8], own & 255]
            scores.append(np.add.reduceat(each.astype(np.float64), offsets[:-1]))
        size = pa.array(np.diff(text_buffers(table.column("text"))[1]), pa.int64())
        return pa.table(
            [table.column("doc_id"), pa.array(held), pa.array(words.counts + 1, pa.int64()), pa.array(n_known), pa.array([tokens] * table.num_rows, pa.int64()), pa.array(base), pa.array(np.concatenate(scores) if scores else np.zeros(0)), size],
            names=["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score", "n_bytes"],
        )

    answers = told.select("asker", "part", "n", "packed")
    return dealt.groupBy("block").cogroup(answers.groupBy(F.col("asker").cast("int"))).applyInArrow(rate, "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double, n_bytes long")

