"""DuckDB SQL for the catalog's queries at sf0.01, in its own terms: closures over edges, and bottleneck closures for branches."""

from __future__ import annotations

from superlevel.plans.catalog import MESHES

K1, K2 = 1048576, 1099511627776  # 2**20 and 2**40: a step along y and along x
CELLS = f"""
cells AS MATERIALIZED (
  SELECT (x + 1) * {K2} + (y + 1) * {K1} + z + 1 AS vid, x, y, z, (x // 10 + 1) * {K2} + (y // 4 + 1) * {K1} + z // 12 + 1 AS block, count(*) AS f, sum(c)::BIGINT AS mass
  FROM (SELECT CAST(l_quantity AS BIGINT) - 1 AS x, CAST(round(l_discount * 100) AS BIGINT) AS y, date_diff('day', DATE '1995-01-02', CAST(l_shipdate AS DATE)) // 30 AS z,
               CAST(round(l_extendedprice * 100) AS BIGINT) AS c FROM lineitem) GROUP BY x, y, z)"""


def act(rho: float | str = 3, source: str = "cells") -> str:
    return f"act AS MATERIALIZED (SELECT *, row_number() OVER (ORDER BY f DESC, vid) AS rk FROM {source} WHERE f >= {rho})"


#: Directed lattice edges between active vertices.
E3 = f"e AS MATERIALIZED (SELECT a.vid AS u, b.vid AS w, a.block AS bu, b.block AS bw FROM act a, (VALUES (1), (-1), ({K1}), (-{K1}), ({K2}), (-{K2})) d(d), act b WHERE b.vid = a.vid + d.d)"
#: Of any edge table g(u, w): both directions between active vertices.
EG = "e AS MATERIALIZED (SELECT s.u, s.w FROM (SELECT u, w FROM g UNION SELECT w, u FROM g) s JOIN act a ON a.vid = s.u JOIN act b ON b.vid = s.w)"


def reach(where: str = "") -> str:
    """root: the deepest vertex that each active one reaches (over edges that satisfy ``where``)."""
    on = f"e{where and ''}"
    return f"""r(s, t) AS (SELECT vid, vid FROM act UNION SELECT r.s, {on}.w FROM r JOIN e ON e.u = r.t{' AND ' + where if where else ''}),
top AS MATERIALIZED (SELECT r.s AS vid, min(b.rk) AS rk FROM r JOIN act b ON b.vid = r.t GROUP BY r.s),
lab AS MATERIALIZED (SELECT top.vid, a.vid AS root FROM top JOIN act a ON a.rk = top.rk)"""


#: b: branch rows u, birth, s, death, v (nulls for a component's deepest), from paths whose lowest vertex is as deep as can be.
BRANCH = """k AS MATERIALIZED (SELECT a.rk AS u, b.rk AS w FROM e JOIN act a ON a.vid = e.u JOIN act b ON b.vid = e.w),
peak AS MATERIALIZED (SELECT rk FROM act WHERE rk NOT IN (SELECT u FROM k WHERE w < u)),
p(s, t, m) AS (SELECT rk, rk, rk FROM peak UNION SELECT p.s, k.w, greatest(p.m, k.w) FROM p JOIN k ON k.u = p.t),
q AS MATERIALIZED (SELECT s, t, min(m) AS m FROM p GROUP BY s, t),
sad AS (SELECT s, min(m) AS m FROM q WHERE t < s GROUP BY s),
dst AS (SELECT q.s, min(q.t) AS t FROM q JOIN sad ON sad.s = q.s AND q.m <= sad.m GROUP BY q.s),
b AS MATERIALIZED (SELECT a.vid AS u, a.f::DOUBLE AS birth, c.vid AS s, c.f::DOUBLE AS death, d.vid AS v FROM peak JOIN act a ON a.rk = peak.rk
  LEFT JOIN sad ON sad.s = peak.rk LEFT JOIN act c ON c.rk = sad.m LEFT JOIN dst ON dst.s = peak.rk AND sad.s IS NOT NULL LEFT JOIN act d ON d.rk = dst.t)"""


def w(*parts: str) -> str:
    return "WITH RECURSIVE " + ",\n".join(parts) + "\n"


GRID = w(CELLS, act(), E3)
LABELLED = w(CELLS, act(), E3, reach())
BRANCHES = w(CELLS, act(), E3, BRANCH)
OUT = "o AS MATERIALIZED (SELECT * FROM e WHERE bu <> bw)"
INNER = "lab AS MATERIALIZED (SELECT top.vid, a.vid AS comp, a.block FROM top JOIN act a ON a.rk = top.rk)"
LOCAL = w(CELLS, act(), E3, reach("e.bu = e.bw").rsplit(",\nlab AS", 1)[0], INNER)
HALOS = "h AS MATERIALIZED (SELECT root AS halo, count(*) AS n, sum(f)::DOUBLE AS total, sum(mass)::BIGINT AS mass, min(f)::DOUBLE AS low, max(f)::DOUBLE AS peak, min(x) AS min_x, max(x) AS max_x, sum(x)::BIGINT AS sum_x, min(y) AS min_y, max(y) AS max_y, sum(y)::BIGINT AS sum_y, min(z) AS min_z, max(z) AS max_z, sum(z)::BIGINT AS sum_z FROM lab JOIN act USING (vid) GROUP BY root)"
WITH_HALOS = w(CELLS, act(), E3, reach(), HALOS)
INTEGRAL = "SELECT root, count(*) AS n, sum(f)::DOUBLE AS total FROM lab JOIN act USING (vid) GROUP BY root"
METHODS = ("butterfly", "relay", "relay_rounds", "relay_naive", "flood", "flood_unsparsified", "flood_per_block", "fold", "fold_arity4", "peaks", "serial")

DAYS = "days AS (SELECT CAST(o_orderdate AS DATE) AS day, count(*) AS f FROM orders GROUP BY 1), cells AS MATERIALIZED (SELECT date_diff('day', DATE '1970-01-01', day) AS vid, f FROM days), g AS MATERIALIZED (SELECT vid AS u, lead(vid) OVER (ORDER BY vid) AS w FROM cells QUALIFY w IS NOT NULL)"
EVENTS = f"""cells AS MATERIALIZED (SELECT (d + 1) * {K2} + (u + 1) * {K1} + h + 1 AS vid, d, u * 24 + h AS cell, count(*) AS f FROM
  (SELECT date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) AS d, user_id % 50 AS u, hour(ts) AS h FROM events) GROUP BY d, u, h)"""
E2 = f"e AS MATERIALIZED (SELECT a.vid AS u, b.vid AS w FROM act a, (VALUES (1), (-1), ({K1}), (-{K1})) d(d), act b WHERE b.vid = a.vid + d.d)"


def mesh(levels: int, kind: str = "rows") -> str:
    """Cells of the mesh over two axes (``solid``: three), each level counted from the lines; boxes of the unmasked ones on the finest lattice."""
    axes = [("CAST(l_quantity AS BIGINT) - 1", 8), ("CAST(round(l_discount * 100) AS BIGINT)", 8), ("date_diff('day', DATE '1995-01-02', CAST(l_shipdate AS DATE))", 64)]
    axes = axes if kind == "solid" else [axes[0], axes[2]]
    n, names, fine = len(axes), "xyz"[: len(axes)], levels - 1
    what = "CAST(round(l_extendedprice * 100) AS BIGINT)" if kind == "revenue" else "1"
    parts = [f"pts AS MATERIALIZED (SELECT {', '.join(f'{e} AS p{x}' for x, (e, _) in zip(names, axes))}, {what} AS w FROM lineitem)"]
    for i in range(levels):
        at = ", ".join(f"p{x} // {b >> i} AS {x}" for x, (_, b) in zip(names, axes))
        inside = f" WHERE ({', '.join(f'{x} // 2' for x in names)}) IN (SELECT ({', '.join(names)}) FROM m{i - 1} WHERE masked)" if i else ""
        parts.append(f"n{i} AS MATERIALIZED (SELECT * FROM (SELECT {at}, count(*) AS n, sum(w)::BIGINT AS w FROM pts GROUP BY {', '.join(map(str, range(1, n + 1)))}){inside})")
        med = f"(SELECT n FROM (SELECT n, row_number() OVER (ORDER BY n, {', '.join(names)}) AS r, count(*) OVER () AS k FROM n{i}) WHERE r = k // 2 + 1)"
        parts.append(f"m{i} AS MATERIALIZED (SELECT {i} AS level, {', '.join(names)}, n, w * {2 ** (n * i)} AS f, {2 ** (n * (fine - i))}::BIGINT AS vol, {'n > ' + med if i < fine else 'false'} AS masked FROM n{i})")
    every = " UNION ALL ".join(f"SELECT * FROM m{i}" for i in range(levels))
    parts.append(f"tree AS MATERIALIZED ({every})")
    step = 15 if n == 3 else 20
    vid = " + ".join(f"({x} + 1) * {1 << (step * (n - k))}" for k, x in enumerate(("level", *names)))
    parts.append(f"cells AS MATERIALIZED (SELECT {vid} AS vid, f, vol, {', '.join(f'{x} << ({fine} - level) AS {x}0' for x in names)}, 1::BIGINT << ({fine} - level) AS side FROM tree WHERE NOT masked)")
    return ",\n".join(parts)


def touch(names: str) -> str:
    """Boxes that meet in one axis and overlap in all others."""
    one = " OR ".join("(" + " AND ".join([f"(a.{x}0 + a.side = b.{x}0 OR b.{x}0 + b.side = a.{x}0)", *[f"a.{y}0 < b.{y}0 + b.side AND b.{y}0 < a.{y}0 + a.side" for y in names if y != x]]) + ")" for x in names)
    return f"e AS MATERIALIZED (SELECT a.vid AS u, b.vid AS w FROM act a JOIN act b ON a.vid <> b.vid AND ({one}))"


def level_of(share: float) -> str:
    """The smallest value with at most so large a share of the cells at or above it."""
    return f"(SELECT min(f) FROM (SELECT f, sum(count(*)) OVER (ORDER BY f DESC) AS n FROM cells GROUP BY f) WHERE n <= {share!r} * (SELECT count(*) FROM cells))"


def mesh_oracle(kind: str, levels: int, share: float, method: str) -> str:
    return w(mesh(levels, kind), act(level_of(share)), touch("xyz" if kind == "solid" else "xy"), reach()) + MESH_OUT


MESH_OUT = "SELECT root, count(*) AS n, sum(vol)::BIGINT AS volume, sum(f * vol)::DOUBLE AS total FROM lab JOIN act USING (vid) GROUP BY root"


def graph(vertices: str, edges: str, rho: float) -> str:
    return w(f"cells AS MATERIALIZED ({vertices})", f"g AS MATERIALIZED ({edges})", act(rho), EG, reach()) + INTEGRAL


SHINGLES = r"""sh AS MATERIALIZED (SELECT DISTINCT doc_id AS d, array_to_string(wd[i:i + 4], ' ') AS s FROM (SELECT doc_id, wd, unnest(range(1, len(wd) - 3)) AS i FROM (SELECT doc_id, string_split_regex(coalesce(text, ''), '\s+') AS wd FROM documents) WHERE len(wd) >= 5)),
cm AS MATERIALIZED (SELECT s FROM sh GROUP BY s HAVING count(*) >= 2), hs AS MATERIALIZED (SELECT sh.* FROM sh JOIN cm USING (s))"""

BLOCKS = f"bl AS MATERIALIZED (SELECT DISTINCT block FROM cells), bg AS MATERIALIZED (SELECT DISTINCT a.block AS a, b.block AS b FROM bl a, (SELECT x * {K2} + y * {K1} + z AS d FROM range(-1, 2) t(x), range(-1, 2) s(y), range(-1, 2) q(z)) o, bl b WHERE b.block = a.block + o.d AND o.d <> 0)"

ORACLE: dict[str, str] = {
    "active_cells": w(CELLS) + "SELECT vid, block, f, mass FROM cells WHERE f >= 3",
    "candidate_edges": w(CELLS, act()) + f"""
        SELECT u, bu, w, (x // 10 + 1) * {K2} + (y // 4 + 1) * {K1} + z // 12 + 1 AS bw FROM (
          SELECT a.vid AS u, a.block AS bu, a.x + d.dx AS x, a.y + d.dy AS y, a.z + d.dz AS z, a.vid + d.dx * {K2} + d.dy * {K1} + d.dz AS w
          FROM act a, (VALUES (1,0,0), (-1,0,0), (0,1,0), (0,-1,0), (0,0,1), (0,0,-1)) d(dx, dy, dz))
        WHERE x >= 0 AND y >= 0 AND z >= 0 AND (x // 10 + 1) * {K2} + (y // 4 + 1) * {K1} + z // 12 + 1 <> bu""",
    "outer_edges": GRID + "SELECT u, bu, w, bw FROM e WHERE bu <> bw",
    "outer_edges_with_components": LOCAL + "SELECT e.u, e.bu, a.comp AS cu, e.w, e.bw, b.comp AS cw FROM e JOIN lab a ON a.vid = e.u JOIN lab b ON b.vid = e.w WHERE e.bu <> e.bw",
    "inner_edges": GRID + "SELECT bu AS block, u, w FROM e WHERE bu = bw AND u < w",
    "block_graph": w(CELLS) + f"SELECT DISTINCT a.block, b.block AS nbr FROM (SELECT DISTINCT block FROM cells) a, (SELECT x * {K2} + y * {K1} + z AS d FROM range(-1, 2) t(x), range(-1, 2) s(y), range(-1, 2) q(z)) o, (SELECT DISTINCT block FROM cells) b WHERE b.block = a.block + o.d AND o.d <> 0",
    "local_components": LOCAL + "SELECT block, comp, count(*) AS n FROM lab GROUP BY block, comp",
    "local_tree_maxima": GRID + "SELECT a.block, a.vid AS peak FROM act a WHERE NOT EXISTS (SELECT 1 FROM e JOIN act b ON b.vid = e.w WHERE e.u = a.vid AND e.bu = e.bw AND b.rk < a.rk)",
    **{f"components_{m}": LABELLED + "SELECT root, count(*) AS n, sum(mass)::BIGINT AS mass FROM lab JOIN act USING (vid) GROUP BY root" for m in METHODS},
    **{f"branches_{m}": BRANCHES + "SELECT u, birth, s, death, v FROM b" for m in METHODS},
    "count_at_levels": BRANCHES + "SELECT l::DOUBLE AS level, count(u) AS n FROM range(3, 9) r(l) LEFT JOIN b ON birth >= l AND (death IS NULL OR death < l) GROUP BY l",
    "count_curve": BRANCHES + "SELECT l AS level, count(*) FILTER (birth >= l AND (death IS NULL OR death < l)) AS n FROM (SELECT DISTINCT birth AS l FROM b UNION SELECT DISTINCT death FROM b WHERE death IS NOT NULL), b GROUP BY l",
    "level_components": " UNION ALL ".join(f"SELECT * FROM ({w(CELLS, act(a), E3, reach())} SELECT {a}::DOUBLE AS level, count(*) AS n, max(n) AS largest FROM (SELECT root, count(*) AS n FROM lab GROUP BY root))" for a in (3, 4, 5)),
    "volume_of_point": w(CELLS, act(4), E3, reach()) + "SELECT root, count(*) AS n, count(*) AS volume FROM lab WHERE root = (SELECT l.root FROM lab l WHERE l.vid = (SELECT vid FROM act WHERE rk = 1)) GROUP BY root",
    "components_reaching": LABELLED + "SELECT count(DISTINCT root) AS n FROM lab JOIN act USING (vid) WHERE f >= 5",
    "components_merged": LABELLED + "SELECT count(DISTINCT root) AS n FROM lab JOIN act USING (vid) WHERE f >= 4",
    "halo_catalog": WITH_HALOS + "SELECT * FROM h WHERE peak > 4",
    "halo_counts": WITH_HALOS + "SELECT k AS above, count(*) AS n, sum(total) AS total FROM h, range(4) r(k) WHERE peak > 3 + k GROUP BY k",
    "integral": LABELLED + INTEGRAL,
    "integral_fold_all": LABELLED + INTEGRAL,
    "subhalos": w(CELLS, act(), E3, BRANCH, reach(), HALOS) + "SELECT halo, u AS branch, birth, death FROM b JOIN lab ON lab.vid = b.u JOIN h ON h.halo = lab.root WHERE death IS NOT NULL AND peak > 4",
    "simplified": BRANCHES + "SELECT u, birth, s, death FROM b WHERE death IS NULL OR birth - death >= 2",
    "prominence": BRANCHES + "SELECT u, birth, death, birth - coalesce(death, 3.0) AS prominence FROM b",
    "nesting": w(CELLS, act(), E3, BRANCH, "nest(u, parent, node, depth) AS (SELECT u, coalesce(v, u), u, 0 FROM b UNION ALL SELECT n.u, n.parent, b.v, n.depth + 1 FROM nest n JOIN b ON b.u = n.node WHERE b.v IS NOT NULL)") + "SELECT n.u, n.parent, n.node AS top, n.depth::BIGINT AS depth FROM nest n JOIN b ON b.u = n.node WHERE b.v IS NULL",
    "top_halos": WITH_HALOS + "SELECT halo, n, mass FROM h ORDER BY mass DESC, halo LIMIT 20",
    "mass_histogram": WITH_HALOS + "SELECT mass // 10000000 AS bin, count(*) AS n, sum(mass)::BIGINT AS mass FROM h GROUP BY 1",
    "mass_rollup": LABELLED + f"""
        SELECT r_name, n_name, sum(c)::BIGINT AS mass, count(DISTINCT root) AS halos FROM
          (SELECT CAST(l_quantity AS BIGINT) * {K2} + (CAST(round(l_discount * 100) AS BIGINT) + 1) * {K1} + date_diff('day', DATE '1995-01-02', CAST(l_shipdate AS DATE)) // 30 + 1 AS vid, l_suppkey, CAST(round(l_extendedprice * 100) AS BIGINT) AS c FROM lineitem) l
          JOIN lab USING (vid) JOIN supplier ON s_suppkey = l_suppkey JOIN nation ON n_nationkey = s_nationkey JOIN region ON r_regionkey = n_regionkey
        GROUP BY ROLLUP (r_name, n_name)""",
    "block_span": LABELLED + "SELECT root, count(DISTINCT block) AS blocks FROM lab JOIN act USING (vid) GROUP BY root",
    # along a line: the nearest deeper day on each side, the lowest day between, and the deeper of the two saddles
    "orders_path_branches": w(DAYS, act(10), "a AS MATERIALIZED (SELECT *, (SELECT count(*) FROM g WHERE g.w <= act.vid) AS i FROM act)", "run AS MATERIALIZED (SELECT *, i - row_number() OVER (ORDER BY i) AS run FROM a)", "pk AS (SELECT p.* FROM run p WHERE NOT EXISTS (SELECT 1 FROM run q WHERE q.run = p.run AND abs(q.i - p.i) = 1 AND q.rk < p.rk))", """side AS (SELECT p.rk AS rk, p.run, d.s,
        CASE WHEN d.s = 1 THEN (SELECT min(q.i) FROM run q WHERE q.run = p.run AND q.i > p.i AND q.rk < p.rk) ELSE (SELECT max(q.i) FROM run q WHERE q.run = p.run AND q.i < p.i AND q.rk < p.rk) END AS j, p.i FROM pk p, (VALUES (1), (-1)) d(s))""", "sd AS (SELECT side.rk, min(m.m) AS m FROM side, LATERAL (SELECT max(q.rk) AS m FROM run q WHERE q.run = side.run AND q.i BETWEEN least(side.i, side.j) AND greatest(side.i, side.j)) m WHERE j IS NOT NULL GROUP BY side.rk)",
        """sp AS (SELECT sd.rk, sd.m, (SELECT min(q.rk) FROM run q, run s WHERE s.rk = sd.m AND q.run = s.run AND q.rk <= sd.m AND NOT EXISTS (SELECT 1 FROM run z WHERE z.run = s.run AND z.i BETWEEN least(q.i, s.i) AND greatest(q.i, s.i) AND z.rk > sd.m)) AS v FROM sd)""") + "SELECT p.vid AS u, p.f::DOUBLE AS birth, s.vid AS s, s.f::DOUBLE AS death, v.vid AS v FROM pk p LEFT JOIN sp ON sp.rk = p.rk LEFT JOIN act s ON s.rk = sp.m LEFT JOIN act v ON v.rk = sp.v",
    "orders_grid_components": w(f"cells AS MATERIALIZED (SELECT (x + 1) * {K1} + y + 1 AS vid, count(*) AS f FROM (SELECT date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) // 7 AS x, CAST(floor(o_totalprice / 25000) AS BIGINT) AS y FROM orders) GROUP BY x, y)", act(5), E2, reach()) + INTEGRAL,
    "mesh_cells": w(mesh(3)) + "SELECT level, x, y, f, vol, masked FROM tree",
    **{name: mesh_oracle(*how) for name, how in MESHES.items()},
    "graph_embeddings": graph("SELECT vid, count(*) AS f FROM (SELECT unnest([u, w]) AS vid FROM pr) GROUP BY vid", "SELECT u, w FROM pr", 8).replace("WITH RECURSIVE ", "WITH RECURSIVE pr AS MATERIALIZED (SELECT a.vec_id AS u, b.vec_id AS w FROM embeddings a, embeddings b WHERE a.vec_id < b.vec_id AND list_dot_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) >= 0.3),\n", 1),
    "graph_suppliers": graph("SELECT l_suppkey AS vid, count(*) AS f FROM lineitem GROUP BY 1", "SELECT a.s AS u, b.s AS w FROM (SELECT DISTINCT l_suppkey AS s, l_orderkey AS o FROM lineitem) a JOIN (SELECT DISTINCT l_suppkey AS s, l_orderkey AS o FROM lineitem) b ON a.o = b.o AND a.s < b.s GROUP BY 1, 2 HAVING count(*) >= 35", 1),
    "graph_pages": graph("SELECT page AS vid, count(*) AS f FROM lk GROUP BY 1 UNION ALL SELECT vid, f FROM tk", "SELECT page AS u, vid AS w FROM lk JOIN tk USING (token)", 8).replace("WITH RECURSIVE ", "WITH RECURSIVE lk AS MATERIALIZED (SELECT DISTINCT page_id AS page, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS token FROM pages), tk AS MATERIALIZED (SELECT token, count(*) AS f, 1000000000 + row_number() OVER (ORDER BY token) AS vid FROM lk GROUP BY token),\n", 1),
    "graph_conversations": graph("SELECT conv_id * 1000 + turn AS vid, max(length(text)) AS f FROM conversations GROUP BY conv_id, turn", "SELECT vid AS u, n AS w FROM (SELECT vid, lead(vid) OVER (PARTITION BY vid // 1000 ORDER BY vid) AS n FROM cells) WHERE n IS NOT NULL", 100),
    "graph_documents": graph("SELECT doc_id AS vid, n_chars AS f FROM documents", "SELECT a.d AS u, b.d AS w FROM hs a JOIN hs b ON a.s = b.s AND a.d < b.d GROUP BY 1, 2 HAVING count(*) >= 10", 1).replace("WITH RECURSIVE ", "WITH RECURSIVE " + SHINGLES + ",\n", 1),
    "daily_halos": w(EVENTS, act(3), E2, reach()) + "SELECT any_value(d) AS snapshot, root AS halo, count(*) AS n, sum(f)::DOUBLE AS total, max(f)::DOUBLE AS peak FROM lab JOIN act USING (vid) GROUP BY root HAVING max(f) > 1",
    "halo_tracks": w(EVENTS, act(1), E2, reach(), "z AS MATERIALIZED (SELECT d, cell, root FROM lab JOIN act USING (vid))") + "SELECT a.root AS halo_before, b.root AS halo_after, count(*) AS shared FROM z a JOIN z b ON b.d = a.d + 1 AND b.cell = a.cell GROUP BY 1, 2",
    "chain9_relay_rounds": "SELECT * FROM (VALUES (0, 2, 1, 16), (1, 3, 2, 14), (2, 5, 3, 22), (3, 9, 5, 20)) t(exchange, known, held, tree_msgs)",
    "ring_sizes": w(CELLS, f"bg AS MATERIALIZED (SELECT DISTINCT a.block AS a, b.block AS b FROM (SELECT DISTINCT block FROM cells) a, (SELECT x * {K2} + y * {K1} + z AS d FROM range(-1, 2) t(x), range(-1, 2) s(y), range(-1, 2) q(z)) o, (SELECT DISTINCT block FROM cells) b WHERE b.block = a.block + o.d AND o.d <> 0)", "two AS MATERIALIZED (SELECT DISTINCT x.a, y.b FROM bg x JOIN bg y ON x.b = y.a WHERE x.a <> y.b AND (x.a, y.b) NOT IN (SELECT (a, b) FROM bg))") + "SELECT 1::BIGINT AS ring, sum(n)::BIGINT AS pairs, max(n) AS most FROM (SELECT count(*) AS n FROM bg GROUP BY a) UNION ALL SELECT 2, sum(n)::BIGINT, max(n) FROM (SELECT count(*) AS n FROM two GROUP BY a)",
    # block i of n gives its tree away in round r if bit r - 1 of i is set
    "rounds_fold": GRID + """, nb AS MATERIALIZED (SELECT block, count(*) AS c, row_number() OVER (ORDER BY block) - 1 AS i, count(*) OVER () AS n FROM act GROUP BY block)
        SELECT 'global_fold/tree/restricted' AS method, r AS round, ceil(any_value(n) / (1::BIGINT << r))::BIGINT AS active_blocks, 0::BIGINT AS peers, any_value(n) AS tree_msgs, 0::BIGINT AS set_msgs,
               sum(c) FILTER ((i >> (r - 1)) % 2 = 1)::BIGINT AS payload_rows, ((1::BIGINT << r) < any_value(n))::BIGINT AS changed
        FROM nb, range(1, 64) t(r) WHERE (1::BIGINT << (r - 1)) < n GROUP BY r""".strip(),
    # the ring at distance t is what a breadth-first search of the block graph finds; a block is unfinished while a component of its own lies in blocks further away
    "flood_rings": w(CELLS.replace("x // 10", "x // 3").replace("y // 4", "y // 2").replace("z // 12", "z // 3"), act(), E3, reach(), BLOCKS, """ball(a, b, t) AS (SELECT block, block, 0 FROM bl UNION SELECT ball.a, h.b, ball.t + 1 FROM ball JOIN bg h ON h.a = ball.b WHERE ball.t < 5)""", "dist AS MATERIALIZED (SELECT a, b, min(t) AS t FROM ball GROUP BY a, b)",
        "held AS (SELECT DISTINCT root, block FROM lab JOIN act USING (vid))", "far AS MATERIALIZED (SELECT p.block, max(d.t) AS t FROM held p JOIN held q USING (root) JOIN dist d ON d.a = p.block AND d.b = q.block GROUP BY p.block)") + """
        SELECT t AS round, count(DISTINCT a) AS active_blocks, count(*) AS peers, (SELECT count(*) FROM far WHERE far.t > dist.t) AS changed
        FROM dist WHERE t >= 1 AND t <= greatest(1, (SELECT max(t) FROM far)) GROUP BY t""",
    "percolation": LABELLED + "SELECT sum(n)::BIGINT AS active, count(*) AS components, max(n) AS largest FROM (SELECT root, count(*) AS n FROM lab GROUP BY root)",
}
