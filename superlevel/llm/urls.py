"""URL filtering with a bit-parallel wildcard automaton.

All glob rules are packed into 64-bit words of one Shift-And automaton and run over every canonical URL at once, for
many URLs side by side. A pattern position is a bit; a byte keeps the bits whose position accepts it. ``*`` is a bit
that, once reached, stays set for all later bytes and reaches its successor without one; ``?`` accepts any byte. A pattern
matches if its last bit is set at the end of the URL.

The canonical URL is ``.`` + host + 0xFF + path: 0xFF is in no UTF-8 text, so a pattern tells host and path apart, and
the dot in front lets ``*.org`` fit the host itself and all subdomains.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

EDGE = b"\xff"


def compile_rule(host: str, path: str) -> bytes:
    """The glob of a rule for a host with all its subdomains and a path's beginning; only ``*`` and ``?`` of the caller are wild."""
    return b"*." + host.encode() + EDGE + path.encode() + b"*"


class ShiftAnd:
    """Globs over bytes, all simulated at once."""

    def __init__(self, globs: Sequence[bytes]):
        spots: list[tuple[int | None, bool]] = []  # (byte or None for any, starred: any bytes may come before it)
        self.last, first, tails = [], [], []
        for g in globs:
            starred, begin = False, len(spots)
            for c in g:
                if c == ord("*"):
                    starred = True
                else:
                    spots.append((None if c == ord("?") else c, starred))
                    starred = False
            first.append(begin)
            self.last.append(len(spots) - 1 if len(spots) > begin else -1)
            tails.append(starred)
        n = max(1, len(spots))
        self.words = -(-n // 64)
        accept = np.zeros((256, n), bool)
        loop, start, free = np.zeros(n, bool), np.zeros(n, bool), np.zeros(n, bool)
        for i, (byte, starred) in enumerate(spots):
            accept[slice(None) if byte is None else byte, i] = True
            if starred and i not in first:
                loop[i - 1] = True  # what has come this far may wait
            free[i] = starred and i in first
        for f, last in zip(first, self.last, strict=True):
            if last >= 0:
                start[f] = True
        for last, tail in zip(self.last, tails, strict=True):
            if last >= 0 and tail:
                loop[last] = True
        self.empty_match = np.array([last < 0 for last in self.last])  # a glob of stars alone (or nothing)
        self.only_empty = np.array([last < 0 and not tail for last, tail in zip(self.last, tails, strict=True)])
        self.accept = np.stack([self._pack(row) for row in accept])
        self.loop, self.start, self.free = self._pack(loop), self._pack(start), self._pack(free)
        heads = np.zeros(n, bool)
        heads[[f for f, last in zip(first, self.last, strict=True) if last >= 0]] = True
        self.inner = ~self._pack(heads)  # a bit never moves on into the next pattern

    def _pack(self, bits: np.ndarray) -> np.ndarray:
        padded = np.zeros(self.words * 64, np.uint8)
        padded[: len(bits)] = bits
        return np.packbits(padded, bitorder="little").view(np.uint64)

    def match(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """For each row of bytes and each glob, whether it fits the whole row."""
        n = len(offsets) - 1
        lengths = np.diff(offsets)
        order = np.argsort(-lengths, kind="stable")  # rows that still have bytes come first
        begin, size = offsets[:-1][order], lengths[order]
        state = np.zeros((n, self.words), np.uint64)
        one, top = np.uint64(1), np.uint64(63)
        for j in range(int(size[0]) if n else 0):
            k = int(np.searchsorted(-size, -j, side="left"))  # rows longer than j
            s = state[:k]
            moved = s << one
            if self.words > 1:
                moved[:, 1:] |= s[:, :-1] >> top
            moved &= self.inner
            moved |= self.start if j == 0 else self.free
            moved &= self.accept[data[begin[:k] + j]]
            state[:k] = moved | (s & self.loop)
        back = np.empty(n, np.int64)
        back[order] = np.arange(n)
        state = state[back]
        out = np.zeros((n, len(self.last)), bool)
        for g, bit in enumerate(self.last):
            if bit >= 0:
                out[:, g] = (state[:, bit // 64] >> np.uint64(bit % 64)) & one
            else:
                out[:, g] = (lengths == 0) if self.only_empty[g] else True
        return out


def host_path(url: str) -> tuple[str, str]:
    """Host with A-Z lower-cased and path of a URL; both empty without ``://``."""
    _, mark, rest = url.partition("://")
    if not mark:
        return "", ""
    cut = min((i for c in "/?#" if (i := rest.find(c)) >= 0), default=len(rest))
    host, path = rest[:cut], rest[cut:]
    end = min((i for c in "?#" if (i := path.find(c)) >= 0), default=len(path))
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in host), path[:end]


def judge_urls(pages: DataFrame, rules: Sequence[tuple[str, str, str]], block_globs: Sequence[str] = (), default: str = "allow", id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """page_id, host, path, rule, verdict, glob of every row.

    ``rules``: (verdict, host, path); of those that fit, the longest wins (host and path together, then the earlier one).
    Without one the method decides: ``block`` if any of ``block_globs``, matched against ``host/path``-shaped text as a
    whole, fits (``glob`` names the first), else ``default``. A null URL or one without ``://`` has an empty host and path and
    is judged like any other. Ids may be null or repeat; other columns are left out; an empty table gives an empty result.
    """
    named = [host + path for _, host, path in rules]
    globs = [compile_rule(host, path) for _, host, path in rules] + [b"." + g.encode() if not g.startswith("*") else g.encode() for g in block_globs]
    globs = [g if i < len(rules) else g.replace(b"/", EDGE + b"/", 1) if b"/" in g else g for i, g in enumerate(globs)]
    rank = sorted(range(len(rules)), key=lambda i: (-len(named[i]), i))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        automaton = ShiftAnd(globs)
        for batch in batches:
            parts = [host_path(u or "") for u in batch.column("url").to_pylist()]
            raw = [b"." + h.encode() + EDGE + p.encode() for h, p in parts]
            offsets = np.zeros(len(raw) + 1, np.int64)
            np.cumsum([len(r) for r in raw], out=offsets[1:])
            fits = automaton.match(np.frombuffer(b"".join(raw), np.uint8), offsets)
            found = np.full(len(raw), -1)
            for i in reversed(rank):
                found[fits[:, i]] = i
            blocked = fits[:, len(rules) :]
            glob = np.where(blocked.any(axis=1), blocked.argmax(axis=1), -1) if blocked.shape[1] else np.full(len(raw), -1)
            verdict = [rules[i][0] if i >= 0 else "block" if g >= 0 else default for i, g in zip(found.tolist(), glob.tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays(
                [batch.column("page_id"), pa.array([h for h, _ in parts], pa.string()), pa.array([p for _, p in parts], pa.string()),
                 pa.array([named[i] if i >= 0 else None for i in found.tolist()], pa.string()), pa.array(verdict, pa.string()),
                 pa.array([block_globs[g] if g >= 0 else None for g in glob.tolist()], pa.string())],
                ["page_id", "host", "path", "rule", "verdict", "glob"],
            )

    return pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).alias("url")).mapInArrow(run, "page_id long, host string, path string, rule string, verdict string, glob string")
