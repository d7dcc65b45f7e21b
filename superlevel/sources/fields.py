"""Fields from ordinary tables."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from superlevel.functions.lattice import delta, pack, stencil
from superlevel.operators.active import Field
from superlevel.plans.components import label
from superlevel.plans.rounds import discard, keep


def grid(df: DataFrame, axes: list[Column], tile: tuple[int, ...], value: Column, adjacency: str = "face", mass: Column | None = None, still: int = 0) -> Field:
    """Rows counted (or otherwise aggregated) on a lattice: one cell for each combination of axis values."""
    aggs = [value.alias("f")] + ([mass.alias("mass")] if mass is not None else [])
    cells = df.groupBy(*[a.cast("long").alias(f"_a{i}") for i, a in enumerate(axes)]).agg(*aggs)
    vertices = cells.withColumn("vid", pack(*[F.col(f"_a{i}") for i in range(len(axes))])).drop(*[f"_a{i}" for i in range(len(axes))])
    out = Field(vertices, len(axes), tile, adjacency, still=still)
    return Field(vertices.withColumn("block", out.block_of(F.col("vid"))), len(axes), tile, adjacency, still=still)


def lineitem_grid(lineitem: DataFrame, days: int, tile: tuple[int, ...], adjacency: str = "face") -> Field:
    """Quantity x discount x ship time; f counts rows, mass is revenue in cents."""
    axes = [F.col("l_quantity").cast("int") - 1, F.round(F.col("l_discount") * 100), F.floor(F.datediff("l_shipdate", F.lit("1995-01-02").cast("date")) / days)]
    return grid(lineitem, axes, tile, F.count(F.lit(1)), adjacency, F.sum(F.round(F.col("l_extendedprice") * 100).cast("long")))


def path(df: DataFrame, key: list[str], order: str, vid: Column, value: Column, block: Column) -> Field:
    """Consecutive rows of each key linked in order; ``df`` has one row for each vertex."""
    base = df.select(*key, order, vid.cast("long").alias("vid"), value.alias("f"), block.cast("long").alias("block"))
    nxt = F.lead("vid").over(Window.partitionBy(*key).orderBy(order)) if key else F.lead("vid").over(Window.orderBy(order))
    edges = base.withColumn("w", nxt).where("w is not null").select(F.least("vid", "w").alias("u"), F.greatest("vid", "w").alias("w"))
    return Field(base.select("vid", "block", "f"), edges=edges)


def orders_path(orders: DataFrame) -> Field:
    """Orders a day along the days that have some; blocks are calendar months (the path has one row a day, so ordering it is small)."""
    days = orders.groupBy(F.to_date("o_orderdate").alias("day")).agg(F.count(F.lit(1)).alias("n"))
    return path(days, [], "day", F.datediff("day", F.lit("1970-01-01").cast("date")), F.col("n"), F.year("day") * 12 + F.month("day"))


def orders_grid(orders: DataFrame, tile: tuple[int, int] = (8, 4), adjacency: str = "face") -> Field:
    """Weeks x price classes of 25,000; f counts orders."""
    return grid(orders, [F.floor(F.datediff(F.to_date("o_orderdate"), F.lit("1992-01-01").cast("date")) / 7), F.floor(F.col("o_totalprice") / 25000)], tile, F.count(F.lit(1)), adjacency)


def events_grid(events: DataFrame, tile: tuple[int, ...] = (1, 10, 6)) -> Field:
    """Days x users modulo 50 x hours; f counts events. Days don't touch: each is a snapshot of its own."""
    axes = [F.datediff(F.to_date("ts"), F.lit("1970-01-01").cast("date")), F.col("user_id") % 50, F.hour("ts")]
    return grid(events, axes, tile, F.count(F.lit(1)), "face", still=1)


def graph(vertices: DataFrame, edges: DataFrame, blocks: int = 8) -> Field:
    """Any graph: vertices (vid, f and whatever else; block if there is one), edges (u, w)."""
    if "block" not in vertices.columns:
        vertices = vertices.withColumn("block", F.pmod(F.xxhash64("vid"), F.lit(blocks)))
    canonical = edges.select(F.least("u", "w").cast("long").alias("u"), F.greatest("u", "w").cast("long").alias("w")).where("u <> w").dropDuplicates()
    return Field(vertices, edges=canonical)


def mesh(df: DataFrame, axes: list[Column], base: tuple[int, ...], levels: int, weight: Column | None = None, tile: int = 4) -> Field:
    """An adaptive mesh over two or three axes: a cell with more rows than the upper median of its level is refined by two in each axis and masked.

    f: rows (or the sum of ``weight``) as a density comparable between levels (times 2**axes for each level), vol in cells of the finest level, mass: the rows. Unmasked
    cells are adjacent if their boxes on the finest lattice share a face of positive size. Blocks: ``tile`` cells in each axis of the coarsest level for the two
    coarsest, of the next for the rest. The rows are read once, into counts on the finest lattice. Coordinates are not negative.
    """
    names, n, fine = [f"x{i}" for i in range(len(axes))], len(axes), levels - 1
    if n not in (2, 3) or any(b % (1 << fine) for b in base):
        raise ValueError("two or three axes, and a base that halves to whole numbers at each level")
    at = [F.floor(a.cast("long") / (b >> fine)).cast("long").alias(x) for a, b, x in zip(axes, base, names, strict=True)]
    points = df.select(*at, (weight if weight is not None else F.lit(1)).cast("long").alias("w"))
    finest = keep(points.groupBy(*names).agg(F.count(F.lit(1)).alias("n"), F.sum("w").alias("w")), "finest")
    parents, cells = None, None
    for level in range(levels):
        counted = finest.groupBy(*[F.expr(f"{x} div {1 << (fine - level)}").alias(x) for x in names]).agg(F.sum("n").alias("n"), F.sum("w").alias("w"))
        if parents is not None:
            above = parents.select(*[F.col(x).alias("p" + x) for x in names])
            counted = counted.join(above, [F.expr(f"{x} div 2") == F.col("p" + x) for x in names], "left_semi")
        counted = keep(counted, "level")
        by_count = counted.groupBy("n").agg(F.count(F.lit(1)).alias("c"))  # one row for each distinct count
        running = Window.orderBy("n").rowsBetween(Window.unboundedPreceding, Window.currentRow)
        ranked = by_count.withColumn("upto", F.sum("c").over(running)).crossJoin(by_count.agg(F.sum("c").alias("k")))
        median = ranked.where(F.col("upto") >= F.expr("k div 2 + 1")).agg(F.min("n").alias("median"))
        refined = counted.crossJoin(F.broadcast(median)).withColumn("masked", (F.col("n") > F.col("median")) if level < fine else F.lit(False)).drop("median")
        parents = refined.where("masked")
        one = refined.select(F.lit(level).alias("level"), *names, F.col("n").alias("mass"), (F.col("w") * 2 ** (n * level)).alias("f"), F.lit(2 ** (n * (fine - level))).cast("long").alias("vol"), "masked")
        cells = one if cells is None else cells.unionByName(one)
    up = "cast(power(2, level - greatest(level - 1, 0)) as bigint)"
    cells = cells.withColumn("vid", pack(F.col("level").cast("long"), *[F.col(x) for x in names]))
    cells = cells.withColumn("block", pack(F.greatest(F.col("level") - 1, F.lit(0)).cast("long"), *[F.expr(f"{x} div {up} div {tile}") for x in names]))
    cells = keep(cells, "mesh")
    return Field(cells, edges=mesh_edges(cells.where(~F.col("masked")), names, fine))


def mesh_edges(cells: DataFrame, names: list[str], fine: int) -> DataFrame:
    """Face adjacency across levels: each cell looks up the finest-lattice places just outside its upper faces among the cells of all levels, in one join."""
    span = F.expr(f"cast(power(2, {fine} - level) as bigint)")
    box = cells.select("vid", span.alias("side"), *[(F.col(x) * span).alias(x) for x in names])
    along = F.sequence(F.lit(0).cast("long"), F.col("side") - 1)
    probes = None
    for out in names:
        face = box.withColumn(out, F.col(out) + F.col("side"))
        for x in names:
            if x != out:
                face = face.withColumn("step", F.explode(along)).withColumn(x, F.col(x) + F.col("step")).drop("step")
        face = face.select("vid", *names)
        probes = face if probes is None else probes.unionByName(face)
    levels = F.explode(F.array(*[F.struct(F.lit(k).alias("level"), *[F.expr(f"{x} div {1 << (fine - k)}").alias(x) for x in names]) for k in range(fine + 1)]))
    probes = probes.select("vid", levels.alias("c")).select("vid", "c.*").distinct()
    met = probes.join(cells.select(F.col("vid").alias("w"), "level", *names), ["level", *names])
    return met.select(F.least("vid", "w").alias("u"), F.greatest("vid", "w").alias("w")).where("u <> w").distinct()


def ship_day() -> Column:
    return F.datediff("l_shipdate", F.lit("1995-01-02").cast("date"))


def lineitem_mesh(lineitem: DataFrame, levels: int = 3, weight: Column | None = None) -> Field:
    """Quantity x ship day, coarsest cells of 8 x 64."""
    return mesh(lineitem, [F.col("l_quantity").cast("int") - 1, ship_day()], (8, 64), levels, weight)


def lineitem_mesh3d(lineitem: DataFrame, levels: int = 3, tile: int = 4) -> Field:
    """Quantity x discount x ship day, coarsest cells of 8 x 8 x 64."""
    return mesh(lineitem, [F.col("l_quantity").cast("int") - 1, F.round(F.col("l_discount") * 100), ship_day()], (8, 8, 64), levels, tile=tile)


def similarity(df: DataFrame, min_cos: float, id_col: str = "vec_id", vec_col: str = "embedding", blocks: int = 64) -> DataFrame:
    """Edges (u, w) of unit vectors with a cosine of ``min_cos`` or more: all pairs by blocks against blocks.

    Exact and quadratic in the number of vectors: for tables of vectors that are small beside the fields. A worker holds two blocks and the products of a tile, and
    gives edges away tile by tile; every vector goes to ``blocks`` places.
    """
    v = df.select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).alias("v")).withColumn("part", F.pmod("id", F.lit(blocks)))
    part = df.sparkSession.range(blocks)
    left = v.join(part.select(F.col("id").alias("other")), F.lit(True), "cross").select(F.least("part", "other").alias("a"), F.greatest("part", "other").alias("b"), "id", "v", "part")

    def compare(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a, b = (k.as_py() for k in key)
        ids, part, m = [], [], []
        for batch in batches:
            ids.append(batch.column("id").to_numpy())
            part.append(batch.column("part").to_numpy())
            m.append(batch.column("v").flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(batch.num_rows, -1))
        ids, part, m = np.concatenate(ids), np.concatenate(part), np.concatenate(m)
        i, j = np.flatnonzero(part == a), np.flatnonzero(part == b)
        for x, y in close_pairs(m[i], m[j], min_cos):
            u, w = ids[i[x]], ids[j[y]]
            good = u < w if a == b else u != w
            yield pa.record_batch([pa.array(np.minimum(u, w)[good]), pa.array(np.maximum(u, w)[good])], ["u", "w"])

    return left.groupBy("a", "b").applyInArrow(compare, "u long, w long")


def close_pairs(x: np.ndarray, y: np.ndarray, least: float, tile: int = 1024) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Places of rows of ``x`` and ``y`` whose product is ``least`` or more, for a square of ``tile`` rows at a time."""
    for i in range(0, len(x), tile):
        for j in range(0, len(y), tile):
            p, q = np.nonzero(x[i : i + tile] @ y[j : j + tile].T >= least)
            yield p + i, q + j


def cooccur(df: DataFrame, item: str, basket: str, min_count: int) -> DataFrame:
    """Edges (u, w, n): items that share at least ``min_count`` baskets."""
    pairs = df.select(F.col(item).alias("i"), F.col(basket).alias("k")).distinct()
    return pairs.join(pairs.withColumnRenamed("i", "j"), "k").where("i < j").groupBy(F.col("i").alias("u"), F.col("j").alias("w")).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_count)


def shingles(df: DataFrame, n: int, min_shared: int, id_col: str = "doc_id", text_col: str = "text", slices: int = 3) -> DataFrame:
    """Edges (u, w) that join texts into the same components as all pairs with ``min_shared`` or more common shingles of ``n`` words do.

    Every edge is such a pair, but not every pair is an edge, so that groups of copies don't list theirs: texts of the same words hang on the least of them, and so do
    texts that share ``min_shared`` different shingles in a row. Only texts that are still apart are compared: two sets that share enough also share one outside
    the ``min_shared`` - 1 most common shingles of each. Shingles and sequences of words are compared as 64-bit hashes; a repeated id stands for each of its texts.
    All texts have to be in the field at its threshold.

    Hashes take more room than the texts, so they are never written as a whole: each of ``slices`` parts of the hashes is made from the texts, dealt out, and only
    what several texts have stays.
    """
    texts = df.select(F.col(id_col).cast("long").alias("d"), F.coalesce(F.col(text_col), F.lit("")).alias("text")).where("d IS NOT NULL")

    def made(what: str, part: int = 0) -> Callable:
        def run(batches):
            from superlevel.functions import words

            for batch in batches:
                for at, data, offsets in words.text_slices(batch.column(1)):
                    w, counts = words.word_hashes(data, offsets)
                    name = words.text_names(w, counts)
                    h, text = words.grams(w, counts, n)
                    if what == "names":
                        distinct = np.bincount(words.once(text, h)[0], minlength=len(counts))
                        yield pa.record_batch([batch.column(0).slice(at, len(counts)).filter(pa.array(distinct >= min_shared)), pa.array(name[distinct >= min_shared])], ["d", "n"])
                        continue
                    if what == "rows":
                        h, text = words.gram_rows(h, text, min_shared)
                    own = h % np.uint64(slices) == part
                    text, h = words.once(text[own], h[own])
                    yield pa.record_batch([pa.array(h.view(np.int64)), pa.array(name[text])], ["h", "n"])

        return run

    named = keep(texts.mapInArrow(made("names"), "d long, n long").distinct(), "named", tidy=True)
    first = keep(named.groupBy("n").agg(F.min("d").alias("u")), "classes", tidy=True)
    equal = named.join(first, "n").where("u < d").select("u", F.col("d").alias("w"))

    in_a_row, held = [], []
    for k in range(slices):
        r = texts.mapInArrow(made("rows", k), "h long, n long").withColumn("low", F.min("n").over(Window.partitionBy("h")))
        in_a_row.append(keep(r.where("low < n").select(F.col("low").alias("a"), F.col("n").alias("b")).distinct(), "in_a_row", tidy=True))
    linked = reduce(DataFrame.unionByName, in_a_row)
    apart = label(first.select(F.col("n").alias("node")), linked).select(F.col("node").alias("n"), F.col("label").alias("part"))
    for k in range(slices):
        by = Window.partitionBy("h")
        s = texts.mapInArrow(made("shingles", k), "h long, n long").select("h", "n", F.min("n").over(by).alias("low"), F.max("n").over(by).alias("high"))
        held.append(keep(s.where("low < high").select("h", "n").distinct(), "held", tidy=True))

    by = Window.partitionBy("h")
    placed = reduce(DataFrame.unionByName, held).join(apart, "n").select("h", "n", "part", F.count(F.lit(1)).over(by).alias("c"), F.min("part").over(by).alias("low"), F.max("part").over(by).alias("high"))
    between = keep(placed.where("low < high").select("h", "n", "part", "c"), "between", tidy=True)
    discard(*held)
    ranked = between.withColumn("r", F.row_number().over(Window.partitionBy("n").orderBy(F.desc("c"), "h")))
    rare = keep(ranked.where(F.col("r") >= min_shared).select("h", "n", "part"), "rare", tidy=True)
    pairs = rare.join(rare.select("h", F.col("n").alias("m"), F.col("part").alias("other")), "h").where("n < m and part <> other").select("n", "m").distinct()
    pairs = keep(pairs, "pairs", tidy=True)
    sets = keep(between.join(rare.select("n").distinct(), "n", "left_semi").groupBy("n").agg(F.collect_list("h").alias("sh")), "sets", tidy=True)
    discard(between, rare)
    met = pairs.join(sets.select("n", F.col("sh").alias("a")), "n").join(sets.select(F.col("n").alias("m"), F.col("sh").alias("b")), "m")
    rest = keep(met.where(F.size(F.array_intersect("a", "b")) >= min_shared).select(F.col("n").alias("a"), F.col("m").alias("b")), "rest", tidy=True)
    discard(sets, pairs)
    ids = linked.unionByName(rest).join(first.select(F.col("n").alias("a"), "u"), "a").join(first.select(F.col("n").alias("b"), F.col("u").alias("w")), "b")
    return equal.unionByName(ids.where("u <> w").select(F.least("u", "w").alias("u"), F.greatest("u", "w").alias("w")).distinct())


def links(pages: DataFrame) -> DataFrame:
    """(page, token): link targets in each page's HTML, once each."""
    return pages.select(F.col("page_id").alias("page"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("token")).distinct()


def densify(field: Field, low: list[int], high: list[int]) -> Field:
    """The lattice with cells that are missing between two corners as zeros; needed only for thresholds at or below 0."""
    spark = field.vertices.sparkSession
    cells = None
    for i, (a, b) in enumerate(zip(low, high, strict=True)):
        axis = spark.range(a, b + 1).withColumnRenamed("id", f"c{i}")
        cells = axis if cells is None else cells.crossJoin(axis)
    every = cells.select(pack(*[F.col(f"c{i}") for i in range(len(low))]).alias("vid"))
    full = every.join(field.vertices.drop("block"), "vid", "left").fillna(0)
    return Field(full.withColumn("block", field.block_of(F.col("vid"))), field.dims, field.tile, field.adjacency, still=field.still)


def smooth(field: Field) -> Field:
    """Box sums over each cell and all its neighbours that exist: integers stay integers."""
    offsets = [0, *[delta(o) for o in stencil(field.dims, "full")]]
    spread = field.vertices.select(F.explode(F.array(*[(F.col("vid") + d).alias("x") for d in offsets])).alias("vid"), "f")
    summed = spread.groupBy("vid").agg(F.sum("f").alias("f")).join(field.vertices.drop("f"), "vid")
    return Field(summed, field.dims, field.tile, field.adjacency, still=field.still)
