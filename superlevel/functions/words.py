"""Hashes of words, of runs of words and of whole texts, over the bytes of many texts at once."""

from __future__ import annotations

import numpy as np
import pyarrow as pa

SPACE = np.isin(np.arange(256), list(b" \t\n\x0b\f\r"))


def mixed(x: np.ndarray) -> np.ndarray:
    """64-bit numbers whose bits all depend on all bits of ``x``."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def factors(n: int, seed: int) -> np.ndarray:
    """An odd number for each place 0 to n - 1."""
    return mixed(np.arange(1, n + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(seed)) | np.uint64(1)


BYTE = factors(256, 1)


def text_slices(column: pa.Array, most: int = 2_000_000):
    """(first row, bytes, n + 1 offsets) of so many rows at a time as have ``most`` bytes together, or of one longer row."""
    column = column.cast(pa.large_string())
    _, offsets, data = column.buffers()
    offsets = np.frombuffer(offsets, np.int64, len(column) + 1, column.offset * 8) if len(column) else np.zeros(1, np.int64)
    data = np.frombuffer(data, np.uint8) if data is not None else np.empty(0, np.uint8)
    at = 0
    while at < len(column):
        stop = max(at + 1, int(np.searchsorted(offsets, offsets[at] + most, side="right")) - 1)
        yield at, data[offsets[at] : offsets[stop]], offsets[at : stop + 1] - offsets[at]
        at = stop


def word_hashes(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A hash of every word, and how many words each text has: runs of white space split, so a text that begins or ends with one has an empty word there."""
    space = np.zeros(len(data) + 2, bool)
    space[1:-1] = SPACE[data]
    edge = np.zeros(len(data) + 1, bool)
    edge[offsets] = True
    first = np.flatnonzero(space[1:-1] & (edge[:-1] | ~space[:-2]))
    last = np.flatnonzero(space[1:-1] & (edge[1:] | ~space[2:]))
    counts = np.diff(np.searchsorted(first, offsets)) + 1
    starts = np.sort(np.concatenate((offsets[:-1], last + 1)), kind="stable")
    ends = np.sort(np.concatenate((first, offsets[1:])), kind="stable")
    lengths = ends - starts
    begun = np.zeros(len(data) + 1, np.int64)
    begun[starts] = starts
    place = np.arange(len(data)) - np.maximum.accumulate(begun)[:-1]
    place[space[1:-1]] = 0
    sums = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(BYTE[data] * factors(int(lengths.max(initial=0)) + 1, 2)[place], out=sums[1:])
    return mixed(sums[ends] - sums[starts] + lengths.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93)), counts


def text_names(words: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """A number for each text's sequence of words."""
    ends = np.cumsum(counts)
    place = np.arange(len(words)) - np.repeat(ends - counts, counts)
    sums = np.zeros(len(words) + 1, np.uint64)
    np.cumsum(words * factors(int(counts.max(initial=0)), 3)[place], out=sums[1:])
    return mixed(sums[ends] - sums[ends - counts] + counts.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93)).view(np.int64)


def runs(items: np.ndarray, size: int, base: int) -> np.ndarray:
    """A hash of each ``size`` items in a row, whichever text they are in."""
    out = np.zeros(max(0, len(items) - size + 1), np.uint64)
    for k in range(size):
        out = out * np.uint64(base) + items[k : k + len(out)]
    return mixed(out)


def grams(words: np.ndarray, counts: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all ``n`` words in a row within a text, and the text's place of each."""
    text = np.repeat(np.arange(len(counts)), counts)
    g = runs(words, n, 0x9E3779B97F4A7C15)
    inside = text[: len(g)] == text[n - 1 :] if len(g) else np.empty(0, bool)
    return g[inside], text[: len(g)][inside]


def gram_rows(g: np.ndarray, text: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of ``size`` different grams in a row within a text, and the text's place of each."""
    r = runs(g, size, 0xC2B2AE3D27D4EB4F)
    if not len(r):
        return r, text[:0]
    good = text[: len(r)] == text[size - 1 :]
    again = np.zeros(len(r) + 1, np.int64)
    for lag in range(1, size):
        i = np.flatnonzero(g[:-lag] == g[lag:])  # rows that hold both i and i + lag
        np.add.at(again, np.clip(i + lag - size + 1, 0, len(r)), 1)
        np.add.at(again, np.clip(i + 1, 0, len(r)), -1)
    good &= np.cumsum(again)[:-1] == 0
    return r[good], text[: len(r)][good]


def once(text: np.ndarray, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each (text, hash) once."""
    order = np.lexsort((h, text))
    text, h = text[order], h[order]
    new = np.ones(len(h), bool)
    new[1:] = (text[1:] != text[:-1]) | (h[1:] != h[:-1])
    return text[new], h[new]
