"""BPE with word ends by a pair occurrence index.

All distinct new words of a batch are laid out in one symbol array. An index maps the rank of each mergeable pair to
all its positions; active ranks are applied in ascending order, each at all its positions at once, and only the lists
of pairs next to a merge get new entries. This equals merging every word by itself, lowest rank first, because a pair
that holds a merged symbol always has a higher rank than the merge that makes the symbol (checked when a vocabulary is
loaded).

Texts are first cut at white space; words recur, so each distinct one is encoded once for a worker's batch and then
looked up. The table of known words is emptied when it reaches ``most_words``, which bounds memory and changes nothing.
"""

from __future__ import annotations

import gc
import hashlib
import heapq
import json
import unicodedata
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from superlevel.llm.frames import only, slices

#: White space for str.split() that the tokenizer's own pattern doesn't count as such.
ODD_SPACES = ("\x1c", "\x1d", "\x1e", "\x1f")


#: Positions that are looked up at a time when words are laid out.
STEP = 250_000


def byte_symbols() -> list[str]:
    """The printable character that stands for each byte in byte-level vocabularies."""
    plain = {*range(ord("!"), ord("~") + 1), *range(0xA1, 0xAC + 1), *range(0xAE, 0xFF + 1)}
    out, spare = [], 256
    for b in range(256):
        out.append(chr(b if b in plain else spare))
        spare += b not in plain
    return out


class WordBpe:
    """A vocabulary file of the tokenizers library: NFC and lower case, a split pattern, byte symbols, merges with a word end."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        vocab = spec["model"]["vocab"]
        end = spec["model"]["end_of_word_suffix"]
        self.special = {x["content"]: x["id"] for x in spec["added_tokens"]}
        self.strings = {i: s for s, i in vocab.items()} | {i: s for s, i in self.special.items()}
        self.special_pattern = regex.compile("|".join(map(regex.escape, sorted(self.special, key=len, reverse=True)))) if self.special else None
        self.words = regex.compile(spec["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"])
        symbols = byte_symbols()
        self.inner = np.array([vocab[s] for s in symbols], np.int64)
        self.last = np.array([vocab[s + end] for s in symbols], np.int64)
        pairs = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in spec["model"]["merges"]]
        left = np.array([vocab[a] for a, _ in pairs], np.int64)
        right = np.array([vocab[b] for _, b in pairs], np.int64)
        self.merged = np.array([vocab[a + b] for a, b in pairs], np.int64)
        self.left, self.right = left, right
        self.size = max(vocab.values()) + 2
        made = np.full(self.size, -1, np.int64)
        made[self.merged] = np.arange(len(pairs))
        if (made[left] >= np.arange(len(pairs))).any() or (made[right] >= np.arange(len(pairs))).any():
            raise ValueError("a merge uses a symbol that a later merge makes; ranks can't be applied in one ascending sweep")
        keys = left * self.size + right
        self.order = np.argsort(keys, kind="stable")
        self.keys = keys[self.order]

    def ranks(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Rank of each pair, -1 where there is none."""
        keys = a.astype(np.int64) * self.size + b
        at = np.minimum(np.searchsorted(self.keys, keys), len(self.keys) - 1)
        return np.where((self.keys[at] == keys) & (a >= 0) & (b >= 0), self.order[at], -1)

    def split(self, chunk: str) -> list[str | int]:
        """Words of a chunk without white space, in the tokenizer's form; special tokens as their ids."""
        if self.special_pattern is not None and "<|" in chunk and (found := self.special_pattern.search(chunk)):
            return [*self.split(chunk[: found.start()]), self.special[found[0]], *self.split(chunk[found.end() :])]
        if not chunk.isascii():
            chunk = unicodedata.normalize("NFC", chunk)
            chunk = "".join(map(str.lower, chunk)) if "Σ" in chunk else chunk.lower()
        else:
            chunk = chunk.lower()
        if chunk.isalpha():  # the letters of str.isalpha() are the pattern's
            return [chunk]
        if chunk and chunk[-1] in ".,;:!?" and chunk[:-1].isalpha():
            return [chunk[:-1], chunk[-1]]
        return self.words.findall(chunk)

    def encode_words(self, words: list[str]) -> tuple[np.ndarray, list[int]]:
        """All ids of the words (not empty), one after the other, and how many each has, by the pair occurrence index."""
        if not words:
            return np.empty(0, np.int64), []
        raw = [w.encode() for w in words]
        lengths = np.fromiter(map(len, raw), np.int64, len(raw))
        data = np.frombuffer(b"".join(raw), np.uint8)
        ends = np.cumsum(lengths)
        n = len(data)
        sym = np.empty(n + 1, np.int32)  # the last place stands for "no neighbour"
        sym[:n] = self.inner[data]
        sym[ends - 1] = self.last[data[ends - 1]]
        sym[n] = -1
        following = np.arange(1, n + 2, dtype=np.int32)
        following[ends - 1] = n
        before = np.arange(-1, n + 1, dtype=np.int32)
        before[ends - lengths] = n
        before[n] = n
        index: dict[int, list[np.ndarray]] = {}
        heap: list[int] = []

        def enlist(positions: np.ndarray, ranks: np.ndarray) -> None:
            good = ranks >= 0
            if not good.any():
                return
            positions, ranks = positions[good], ranks[good]
            order = np.argsort(ranks, kind="stable")
            positions, ranks = positions[order], ranks[order]
            cuts = np.flatnonzero(np.diff(ranks)) + 1
            starts = [0, *cuts.tolist(), len(ranks)]
            for rank, s, e in zip(ranks[starts[:-1]].tolist(), starts, starts[1:], strict=False):
                if rank not in index:
                    index[rank] = []
                    heapq.heappush(heap, rank)
                index[rank].append(positions[s:e])

        for s in range(0, n, STEP):  # some positions at a time: ranks and orders of all of them take several times the arrays above
            first = np.arange(s, min(s + STEP, n), dtype=np.int32)
            enlist(first, self.ranks(sym[first], sym[following[first]]))
        left, right, merged = self.left, self.right, self.merged
        while heap:
            rank = heapq.heappop(heap)
            lists = index.pop(rank)
            a, b, c = left[rank], right[rank], merged[rank]
            at = lists[0] if len(lists) == 1 else np.unique(np.concatenate(lists))
            at = at[(sym[at] == a) & (sym[following[at]] == b)]
            if a == b and len(at) > 1:  # of overlapping pairs the left one goes first
                taken, used = [], -1
                for p, q in zip(at.tolist(), following[at].tolist(), strict=True):
                    if p != used:
                        taken.append(p)
                        used = q
                at = np.array(taken)
            if not len(at):
                continue
            gone = following[at]
            after = following[gone]
            sym[at] = c
            sym[gone] = -2
            following[at] = after
            before[after] = at
            back = before[at]
            sym[n] = -1
            fresh = np.concatenate((back, at))
            ranks = self.ranks(sym[fresh], np.concatenate((sym[at], sym[after])))
            enlist(fresh, ranks)
        alive = np.flatnonzero(sym[:n] >= 0)
        counts = np.add.reduceat(sym[:n] >= 0, ends - lengths, dtype=np.int64)
        return sym[alive], counts.tolist()

    def encode_chunks(self, chunks: list[str]) -> list[bytes]:
        """Ids of each chunk without white space, as little-endian 32-bit numbers."""
        parts: list[str | list[str | int]] = []
        words: set[str] = set()
        for c in chunks:
            if c.isalpha() and c.isascii():
                p = c.lower()
                words.add(p)
            else:
                p = self.split(c)
                words.update(p)
            parts.append(p)
        distinct = [w for w in words if isinstance(w, str)]
        ids, counts = self.encode_words(distinct)
        raw, at = ids.astype("<u4").tobytes(), 0
        known: dict[str | int, bytes] = {i: i.to_bytes(4, "little") for i in self.special.values()}
        for w, n in zip(distinct, counts, strict=True):
            known[w] = raw[at : at + 4 * n]
            at += 4 * n
        return [known[p] if type(p) is str else b"".join([known[w] for w in p]) for p in parts]


@lru_cache(maxsize=1)
def load(path: str) -> WordBpe:
    """A vocabulary once for each worker process, not for each task."""
    return WordBpe(path)


@lru_cache(maxsize=1)
def lasting(path: str, most_words: int = 1_000_000) -> ChunkTable:
    """A table of ids that a worker process keeps from task to task: words recur in all of them."""
    return ChunkTable(load(path), most_words=most_words)


class ChunkTable:
    """Encodes texts; ``render`` makes what is kept of each distinct chunk from its ids (as bytes), or they are kept as they are."""

    def __init__(self, bpe: WordBpe, render: Callable[[bytes], object] | None = None, most_words: int = 300_000):
        self.bpe, self.render, self.most_words = bpe, render, most_words
        self.known: dict[str, object] = {}

    @staticmethod
    def chunks(text: str) -> list[str]:
        return regex.findall(r"\S+", text) if any(c in text for c in ODD_SPACES) else text.split()

    def encode(self, texts: list[str]) -> Iterator[list[object]]:
        """For each text, what is kept of its chunks, in order. Every chunk is looked up once; those not known yet are encoded together, then put in."""
        if len(self.known) > self.most_words:
            self.known.clear()
        known, get = self.known, self.known.get
        new: set[str] = set()
        found, gaps = [], []
        for t in texts:
            chunks = self.chunks(t)
            values = list(map(get, chunks))
            if None in values:
                missing = [(i, c) for i, (c, v) in enumerate(zip(chunks, values, strict=True)) if v is None]
                new.update([c for _, c in missing])
                gaps.append(missing)
            else:
                gaps.append(None)
            found.append(values)
        fresh = list(new)
        for s in range(0, len(fresh), 300_000):
            part = fresh[s : s + 300_000]
            coded = self.bpe.encode_chunks(part)
            known.update(zip(part, map(self.render, coded) if self.render else coded, strict=True))
        for values, missing in zip(found, gaps, strict=True):
            for i, c in missing or ():
                values[i] = known[c]
            yield values


@contextmanager
def without_collector() -> Iterator[None]:
    """Tables of many small lists have no cycles; searching them for some again and again takes a third of the time."""
    gc.disable()
    try:
        yield
    finally:
        gc.enable()


def pieces(batches: Iterator[pa.RecordBatch], most: int = 8_000_000) -> Iterator[pa.RecordBatch]:
    """Batches of at most about ``most`` bytes of text."""
    for batch in batches:
        for s, e in slices(batch, "text", most):
            yield batch.slice(s, e - s)


def encode_decode(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """Ids of every text and their decoding: doc_id, n_tokens, ids_sha256, decoded_sha256, and with ``with_ids`` ids and decoded.

    A null text counts as empty and has no tokens; ids may be null or repeat, each row gives a row; other columns are
    left out. An empty table gives an empty result. Nothing is shuffled.
    """
    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + (", ids array<int>, decoded string" if with_ids else "")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = load(vocabulary)
        strings = bpe.strings

        def render(raw: bytes) -> tuple[int, str, str]:
            ids = memoryview(raw).cast("I").tolist()
            return len(ids), " ".join(map(str, ids)), " ".join([strings[i] for i in ids])

        table = ChunkTable(bpe, render)
        for part in pieces(batches):
            with without_collector():
                out: list[list] = [[], [], [], [], []]
                for found in table.encode(part.column("text").to_pylist()):
                    ids = " ".join([x[1] for x in found])
                    decoded = " ".join([x[2] for x in found])
                    out[0].append(sum([x[0] for x in found]))
                    out[1].append(hashlib.sha256(ids.encode()).hexdigest())
                    out[2].append(hashlib.sha256(decoded.encode()).hexdigest())
                    if with_ids:
                        out[3].append(list(map(int, ids.split())))
                        out[4].append(decoded)
                columns = [part.column("doc_id"), pa.array(out[0], pa.int64()), pa.array(out[1], pa.string()), pa.array(out[2], pa.string())]
                names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
                if with_ids:
                    columns += [pa.array(out[3], pa.list_(pa.int32())), pa.array(out[4], pa.string())]
                    names += ["ids", "decoded"]
                yield pa.RecordBatch.from_arrays(columns, names)

    return only(docs, id_col, text_col).mapInArrow(run, schema)
