"""Words of many texts at once as 64-bit hashes, in numpy over the bytes of an Arrow column.

Words are runs of bytes other than 0x20 and 0x09-0x0D. A word's hash is a polynomial over random 64-bit values of its
bytes, a window's one over the hashes of its words, both modulo 2**64 and mixed at the end.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

_rng = np.random.default_rng(20240229)
BYTE = _rng.integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
BASE, WIDE, SECOND = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93), np.uint64(0xC2B2AE3D27D4EB4F)
SPACE = np.zeros(256, bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[ord("A") : ord("Z") + 1] += 32


def inverse(x: np.uint64) -> np.uint64:
    """Of an odd number, modulo 2**64."""
    return np.uint64(pow(int(x), -1, 2**64))


_powers: dict[int, np.ndarray] = {}


def powers(base: np.uint64, n: int) -> np.ndarray:
    """base ** 0 .. base ** (n - 1)."""
    kept = _powers.get(int(base))
    if kept is None or len(kept) < n:
        size = max(n, 1024)
        kept = np.full(size, base, np.uint64)
        kept[0] = 1
        kept = np.multiply.accumulate(kept)
        _powers[int(base)] = kept
    return kept[:n]


def mix(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> np.uint64(32))
    h = h * np.uint64(0xD6E8FEB86659FD93)
    h ^= h >> np.uint64(32)
    h *= np.uint64(0xD6E8FEB86659FD93)
    h ^= h >> np.uint64(32)
    return h


@dataclass
class Words:
    """hash: of each word. begin, end: its bytes. start: for each text and one more, the first of its words."""

    hash: np.ndarray
    begin: np.ndarray
    end: np.ndarray
    start: np.ndarray

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.start)


def find_words(data: np.ndarray, offsets: np.ndarray, lower: bool = False, step: int = 2_000_000) -> Words:
    """Words of the texts data[offsets[i]:offsets[i + 1]]. Works through about ``step`` bytes at a time, cut at white space."""
    hashes, begins, ends = [], [], []
    at, n = 0, len(data)
    edges = np.unique(offsets)  # no word crosses from one text into the next
    while at < n:
        stop = min(n, at + step)
        while stop < n and not SPACE[data[stop]] and edges[np.searchsorted(edges, stop)] != stop:
            stop += 1
        part = data[at:stop]
        inside = ~SPACE[part]
        first, last = inside.copy(), inside.copy()
        first[1:] &= ~inside[:-1]
        last[:-1] &= ~inside[1:]
        cut = edges[np.searchsorted(edges, at, side="right") : np.searchsorted(edges, stop, side="left")] - at
        first[cut] = inside[cut]
        last[cut - 1] = inside[cut - 1]
        b, e = np.flatnonzero(first), np.flatnonzero(last) + 1
        if len(b):
            value = BYTE[LOWER[part] if lower else part]
            value *= powers(BASE, len(part))
            value[~inside] = 0
            h = np.add.reduceat(value, b)
            h *= powers(inverse(BASE), len(part))[b]
            hashes.append(mix(h + (e - b).astype(np.uint64) * SECOND))
            begins.append(b + at)
            ends.append(e + at)
        at = stop
    if not hashes:
        none = np.empty(0, np.int64)
        return Words(np.empty(0, np.uint64), none, none, np.zeros(len(offsets), np.int64))
    begin = np.concatenate(begins)
    return Words(np.concatenate(hashes), begin, np.concatenate(ends), np.searchsorted(begin, offsets))


def windows(words: Words, size: int, base: np.uint64 = WIDE, fitting: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """(first words, hashes) of all windows of ``size`` words within one text.

    With ``fitting`` false a window at a text's end is as long as what is left, and every word starts one.
    """
    h, n = words.hash, len(words.hash)
    if n == 0:
        return np.empty(0, np.int64), np.empty(0, np.uint64)
    total = np.zeros(n + 1, np.uint64)
    np.cumsum(h * powers(base, n), out=total[1:])
    last = np.repeat(words.start[1:], words.counts)
    at = np.arange(n)
    stop = at + size
    if fitting:
        at = np.flatnonzero(stop <= last)
        stop = at + size
    else:
        stop = np.minimum(stop, last)
    out = (total[stop] - total[at]) * powers(inverse(base), n)[at]
    return at, mix(out if fitting else out + (stop - at).astype(np.uint64) * SECOND)


def packed(*columns: np.ndarray) -> bytes:
    """Byte planes of equally long columns, one after the other: sorted ones compress well."""
    return b"".join(np.ascontiguousarray(c.view(np.uint8).reshape(len(c), -1).T).tobytes() for c in columns)


def unpacked(raw: bytes, n: int, *types: type) -> list[np.ndarray]:
    """The columns that ``packed`` was given."""
    out, at = [], 0
    for t in types:
        size = np.dtype(t).itemsize
        planes = np.frombuffer(raw, np.uint8, n * size, at).reshape(size, n)
        out.append(np.ascontiguousarray(planes.T).view(t).reshape(n))
        at += n * size
    return out


def covered(start: np.ndarray, size: int, n: int) -> np.ndarray:
    """Of n words, those in a window of ``size`` words that begins at one of ``start``."""
    change = np.zeros(n + 1, np.int64)
    np.add.at(change, start, 1)
    np.add.at(change, np.minimum(start + size, n), -1)
    return np.cumsum(change[:-1]) > 0
