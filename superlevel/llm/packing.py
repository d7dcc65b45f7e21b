"""Packing of tokenised documents into sequences by a grouping genetic algorithm on islands.

A document longer than a sequence is cut into full pieces; only what is left of it and shorter documents are packed. Pieces are dealt to islands of a bounded
number of pieces. An island keeps a few packings, the first from best-fit decreasing. A child takes whole well-filled bins of one parent, then those
bins of the other that can still be filled from the pieces left (pieces of one length are alike, so this removes duplicates), and best-fits the
displaced ones. After each epoch an island's best packing migrates to the next island, as bins of lengths, and takes part
there as a parent. Pieces of bins that stay far from full meet once more on new islands.
"""

from __future__ import annotations

import random
import zlib
from array import array
from bisect import bisect_left, insort
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from superlevel.llm.bpe import ChunkTable, lasting, load, pieces, without_collector
from superlevel.llm.frames import give_back, only, stash

Bins = list[list[int]]


def best_fit(bins: Bins, lengths: list[int], size: int) -> Bins:
    """Puts each length into the fullest bin that still takes it; ``bins`` grows."""
    room: list[int] = []
    where: dict[int, list[int]] = {}

    def note(i: int, free: int) -> None:
        if free > 0:
            if free not in where:
                where[free] = []
                insort(room, free)
            where[free].append(i)

    for i, b in enumerate(bins):
        note(i, size - sum(b))
    for x in lengths:
        at = bisect_left(room, x)
        if at == len(room):
            bins.append([x])
            note(len(bins) - 1, size - x)
            continue
        free = room[at]
        i = where[free].pop()
        if not where[free]:
            del where[free], room[at]
        bins[i].append(x)
        note(i, free - x)
    return bins


def fitness(bins: Bins, size: int) -> tuple[int, float]:
    """Fewer bins first, then a preference for full bins beside nearly empty ones; larger is better."""
    return -len(bins), sum([(sum(b) / size) ** 2 for b in bins])


def crossover(giver: Bins, taker: Bins, total: Counter, size: int, rng: random.Random) -> Bins:
    """A child with well-filled bins of ``giver`` and what fits of ``taker``; both may come from other pieces than ``total``."""
    full = [b for b in giver if sum(b) >= 0.995 * size]
    rng.shuffle(full)
    left, child = Counter(total), []
    for source in (full[: max(1, len(full) * 2 // 3)], taker):
        for b in source:
            need = Counter(b)
            if all(left[x] >= n for x, n in need.items()) and (source is not taker or sum(b) >= 0.9 * size):
                left.subtract(need)
                child.append(list(b))
    displaced = sorted(left.elements(), reverse=True)
    return best_fit(child, displaced, size)


def evolve(lengths: list[int], size: int, strangers: list[Bins], seed: int, population: int = 4, generations: int = 3) -> Bins:
    """The best packing found. ``strangers``: packings that came from elsewhere, as parents."""
    rng, total = random.Random(seed), Counter(lengths)
    down = sorted(lengths, reverse=True)
    least = -(-sum(lengths) // size)
    people = [best_fit([], down, size)]
    if len(people[0]) == least:
        return people[0]
    while len(people) < population:
        people.append(best_fit([], sorted(lengths, key=lambda x: -x * rng.uniform(0.8, 1.25)), size))
    people += [s for s in strangers if Counter(x for b in s for x in b) == total]  # the island's own best lives on
    people += [crossover(s, people[0], total, size, rng) for s in strangers]
    for _ in range(generations):
        people.sort(key=lambda b: fitness(b, size), reverse=True)
        if len(people[0]) == least:
            break
        del people[population:]
        pairs = [(people[0], rng.choice(people[1:])), (rng.choice(people[1:]), people[0]), tuple(rng.sample(people, 2))]
        people += [crossover(a, b, total, size, rng) for a, b in pairs]
    return max(people, key=lambda b: fitness(b, size))


def _encode(bins: Bins) -> bytes:
    flat = array("i")
    for b in bins:
        flat.append(len(b))
        flat.extend(b)
    return flat.tobytes()


def _decode(raw: bytes) -> Bins:
    flat, out, i = array("i", raw), [], 0
    while i < len(flat):
        out.append(flat[i + 1 : i + 1 + flat[i]].tolist())
        i += 1 + flat[i]
    return out


def on_islands(items: DataFrame, size: int, islands: int, epochs: int) -> DataFrame:
    """``items`` (with rid and length) with bin (unique for its island), offset and fill, and the island."""
    dealt = items.withColumn("island", F.pmod(F.xxhash64("rid"), F.lit(islands)).cast("int"))
    small = dealt.select("island", "length")
    fields = [f"{f.name} {f.dataType.simpleString()}" for f in dealt.schema]

    def start(table: pa.Table) -> pa.Table:
        island = table.column("island")[0].as_py()
        best = evolve(table.column("length").to_pylist(), size, [], island)
        return pa.table([pa.array([island], pa.int32()), pa.array([_encode(best)], pa.binary())], names=["island", "bins"])

    def go_on(table: pa.Table, arrived: pa.Table) -> Bins:
        strangers = [_decode(b) for b in arrived.column("bins").to_pylist()]
        return evolve(table.column("length").to_pylist(), size, strangers, table.column("island")[0].as_py() + 7919)

    def again(table: pa.Table, arrived: pa.Table) -> pa.Table:
        return pa.table([table.column("island")[:1], pa.array([_encode(go_on(table, arrived))], pa.binary())], names=["island", "bins"])

    def settle(table: pa.Table, arrived: pa.Table) -> pa.Table:
        best = go_on(table, arrived)
        by_length: dict[int, list[int]] = {}
        for i, x in enumerate(table.column("length").to_pylist()):
            by_length.setdefault(x, []).append(i)
        bins, offsets, fill = np.empty(table.num_rows, np.int64), np.empty(table.num_rows, np.int64), np.empty(table.num_rows, np.int64)
        for k, b in enumerate(best):
            at, whole = 0, sum(b)
            for x in b:
                i = by_length[x].pop()
                bins[i], offsets[i], fill[i] = k, at, whole
                at += x
        return table.append_column("bin", pa.array(bins)).append_column("offset", pa.array(offsets)).append_column("fill", pa.array(fill))

    def migrants(best: DataFrame) -> DataFrame:
        """Each island's own best and its neighbour's."""
        moved = best.select(F.pmod(F.col("island") + 1, F.lit(islands)).cast("int").alias("island"), "bins")
        return best.unionByName(moved) if islands > 1 else best

    best = stash(small.groupBy("island").applyInArrow(start, "island int, bins binary"), "elites")
    for _ in range(epochs - 2):
        best = stash(small.groupBy("island").cogroup(migrants(best).groupBy("island")).applyInArrow(again, "island int, bins binary"), "elites")
    return dealt.groupBy("island").cogroup(migrants(best).groupBy("island")).applyInArrow(settle, ", ".join(fields) + ", bin long, offset long, fill long")


def token_pieces(docs: DataFrame, vocabulary: str, size: int, end_id: int, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False, lasting_words: bool = False) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 (and ids) of every piece of every text's ids with ``end_id`` behind them."""

    def run(batches):
        table = lasting(vocabulary) if lasting_words else ChunkTable(load(vocabulary))
        end = array("I", [end_id]).tobytes()
        for part in pieces(batches, 8_000_000 if lasting_words else 2_000_000):  # who saves memory takes small slices as well
            with without_collector():
                rows: list[tuple] = []
                for doc_id, found in zip(part.column("doc_id").to_pylist(), table.encode(part.column("text").to_pylist()), strict=True):
                    raw = b"".join(found) + end
                    for k, at in enumerate(range(0, len(raw), 4 * size)):
                        piece = raw[at : at + 4 * size]
                        rows.append((doc_id, k, at // 4, len(piece) // 4, zlib.crc32(piece), piece))
                columns = list(zip(*rows, strict=True))
                types = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()]
                arrays = [pa.array(c, t) for c, t in zip(columns, types, strict=False)]
                if with_ids:
                    arrays.append(pa.array([np.frombuffer(p, np.uint32).astype(np.int32) for p in columns[5]], pa.list_(pa.int32())))
                yield pa.RecordBatch.from_arrays(arrays, ["doc_id", "piece", "start", "length", "ids_crc32", *["ids"] * with_ids])
                del rows, columns, arrays
        if not lasting_words:
            del table
        give_back()

    return only(docs, id_col, text_col).mapInArrow(run, "doc_id long, piece int, start long, length long, ids_crc32 long" + ", ids array<int>" * with_ids)


def pack(docs: DataFrame, vocabulary: str, size: int = 4096, end_id: int = 1, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False, island_pieces: int = 8192, epochs: int = 3, lasting_words: bool = False) -> DataFrame:
    """One row for each piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset (and ids with ``with_ids``).

    A text's ids are those of the vocabulary, then ``end_id``; only texts of more than ``size`` ids are cut, into pieces of that length and a last one. A sequence holds at
    most ``size`` ids, without gaps. ids_crc32 is over the piece's ids as little-endian 32-bit numbers. A null text counts as empty and is one piece of one id. Ids may be null or
    repeat; rows with the same id are packed apart; other columns are left out; an empty table gives an empty result.

    ``lasting_words``: workers keep known words (a million at most) from task to task: a third less time for some hundreds of megabytes.
    """
    pieces = stash(token_pieces(docs, vocabulary, size, end_id, id_col, text_col, with_ids, lasting_words).withColumn("rid", F.monotonically_increasing_id()), "pieces")
    ids = pieces.select("rid", "ids") if with_ids else None  # they join again at the end and don't travel to the islands
    pieces = pieces.drop("ids")
    out = ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset", *["rid"] * with_ids]
    full = pieces.where(F.col("length") == size).withColumn("sequence_id", -1 - F.col("rid")).withColumn("offset", F.lit(0).cast("long"))
    rest, result = pieces.where(F.col("length") < size), [full.select(out)]
    for level in range(2):
        islands = max(1, -(-rest.count() // island_pieces))
        packed = on_islands(rest, size, islands, epochs)
        last = level == 1 or islands == 1
        packed = packed if last else stash(packed, "packed")
        number = F.col("bin") * (islands * 2) + F.col("island") * 2 + level
        good = packed if last else packed.where(F.col("fill") >= 0.97 * size)
        result.append(good.withColumn("sequence_id", number).select(out))
        if last:
            break
        rest = packed.where(F.col("fill") < 0.97 * size).drop("island", "bin", "offset", "fill")
    whole = result[0]
    for r in result[1:]:
        whole = whole.unionByName(r)
    return whole.join(ids, "rid").drop("rid") if with_ids else whole
