"""Blocks of documents learn what all blocks together know about their keys.

A block asks with its distinct keys; a part is a range of key places (64-bit numbers, evenly spread) and sees the keys of all askers. Asking every part directly
takes blocks x parts rows, which grows with the square of the input. So no asker has more than ``FAN`` parts to write to: beyond that, parts form levels, and
``FAN`` askers of one upper part are merged before they ask on, so that rows stay in proportion to the keys and equal keys of many
askers become one on the way.
"""

from __future__ import annotations

from collections.abc import Callable
from math import ceil, log

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from superlevel.llm.words import packed, unpacked

FAN = 2048
ASK = "asker long, part long, n long, packed binary"
TOLD = "asker long, part long, n long, packed binary, a long, b long"


def shape(parts: int, fan: int = FAN) -> tuple[int, int]:
    """(parts under each part of the level above, levels) for at least ``parts`` of the lowest level."""
    depth = max(1, ceil(log(max(1, parts)) / log(fan) - 1e-9))
    return max(1, ceil(parts ** (1 / depth) - 1e-9)), depth


def part_of(place: np.ndarray, wide: int) -> np.ndarray:
    """Which of ``wide`` equal ranges each place is in; fewer than 2**31."""
    return ((place >> np.uint64(32)) * np.uint64(wide) >> np.uint64(32)).astype(np.int64)


def cut(place: np.ndarray, wide: int) -> list[tuple[int, int, int]]:
    """(part, start, stop) of the parts that have some of the sorted places."""
    part = part_of(place, wide)
    edges = np.flatnonzero(np.diff(part, prepend=-1, append=-2))
    return [(int(part[s]), int(s), int(e)) for s, e in zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True)]


def asking(asker: int, place: np.ndarray, columns: list[np.ndarray], parts: int, fan: int = FAN) -> list[tuple]:
    """Rows of ``ASK`` for keys in order of their places."""
    return [(asker, p, e - s, packed(*[c[s:e] for c in columns])) for p, s, e in cut(place, shape(parts, fan)[0])]


def as_table(rows: list[tuple], schema: str) -> pa.Table:
    kinds = {"long": pa.int64(), "int": pa.int32(), "binary": pa.binary(), "string": pa.string()}
    fields = [f.split() for f in schema.split(", ")]
    return pa.table([pa.array([r[i] for r in rows], kinds[k]) for i, (_, k) in enumerate(fields)], names=[n for n, _ in fields])


def heard(told: pa.Table, place: np.ndarray, kind: type, parts: int, fan: int = FAN) -> np.ndarray:
    """The answers to the keys that were asked, in the keys' order; 0 where none came."""
    out = np.zeros(len(place), kind)
    edges = {p: (s, e) for p, s, e in cut(place, shape(parts, fan)[0])}
    for part, n, raw in zip(told.column("part").to_pylist(), told.column("n").to_pylist(), told.column("packed"), strict=True):
        s, e = edges[part]
        out[s:e] = unpacked(raw.as_buffer(), n, kind)[0]
    return out


def ask(rows: DataFrame, parts: int, kinds: list[type], answer: type, place: Callable, combine: Callable, settle: Callable, fan: int = FAN) -> DataFrame:
    """(asker, part, n, packed answers, a, b) for rows of ``ASK``.

    ``kinds``: types of the packed columns. ``place(columns)``: places of keys. ``combine(columns)``: (columns of the distinct keys in order of their places, which of
    them each key is). ``settle(columns)``: answers to the distinct keys of one part, and two numbers whose sums over ``a`` and ``b`` are those over all parts.
    """
    wide, depth = shape(parts, fan)

    def lists(table: pa.Table) -> tuple[list[np.ndarray], list[int], list[int]]:
        sizes = table.column("n").to_pylist()
        found = [unpacked(p.as_buffer(), n, *kinds) for p, n in zip(table.column("packed"), sizes, strict=True)]
        return [np.concatenate(c) for c in zip(*found, strict=True)], sizes, np.cumsum([0, *sizes]).tolist()

    def answers(table: pa.Table, told: np.ndarray, sizes: list[int], ends: list[int], a: int, b: int) -> pa.Table:
        names = zip(table.column("asker").to_pylist(), table.column("part").to_pylist(), strict=True)
        return as_table([(*name, n, packed(told[s:e]), a * (s == 0), b * (s == 0)) for name, n, s, e in zip(names, sizes, ends[:-1], ends[1:], strict=True)], TOLD)

    def solve(table: pa.Table) -> pa.Table:
        columns, sizes, ends = lists(table)
        distinct, which = combine(columns)
        told, a, b = settle(distinct)
        return answers(table, told.astype(answer)[which], sizes, ends, a, b)

    def level(rows: DataFrame, k: int) -> DataFrame:
        if k == depth:
            return rows.groupBy("part").applyInArrow(solve, TOLD)

        def merge(table: pa.Table) -> pa.Table:
            columns, _, _ = lists(table)
            distinct, _ = combine(columns)
            asker = table.column("asker")[0].as_py() // fan
            return as_table([(asker, p, e - s, packed(*[c[s:e] for c in distinct])) for p, s, e in cut(place(distinct), wide ** (k + 1))], ASK)

        def share(table: pa.Table, told: pa.Table) -> pa.Table:
            columns, sizes, ends = lists(table)
            distinct, which = combine(columns)
            edges = {p: (s, e) for p, s, e in cut(place(distinct), wide ** (k + 1))}
            out = np.zeros(len(distinct[0]), answer)
            for p, n, raw in zip(told.column("part").to_pylist(), told.column("n").to_pylist(), told.column("packed"), strict=True):
                s, e = edges[p]
                out[s:e] = unpacked(raw.as_buffer(), n, answer)[0]
            return answers(table, out[which], sizes, ends, sum(told.column("a").to_pylist()), sum(told.column("b").to_pylist()))

        grouped = rows.groupBy("part", F.expr(f"asker div {fan}").alias("many"))
        below = level(grouped.applyInArrow(merge, ASK), k + 1)
        return grouped.cogroup(below.groupBy(F.expr(f"part div {wide}"), "asker")).applyInArrow(share, TOLD)

    return level(rows, 1)


def distinct_counts(most: int | None = None) -> Callable:
    """A ``combine`` for (keys that are their own places, counts): counts are added up, and stop at ``most``."""

    def combine(columns: list[np.ndarray]) -> tuple[list[np.ndarray], np.ndarray]:
        names, which = np.unique(columns[0], return_inverse=True)
        total = np.bincount(which, weights=columns[1], minlength=len(names))
        return [names, (np.minimum(total, most) if most else total).astype(columns[1].dtype)], which

    return combine
