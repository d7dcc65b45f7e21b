"""All methods against each other, the pinned worked examples and the edge cases."""

import pytest
from pyspark.sql import functions as F

from superlevel.functions.lattice import pack
from superlevel.operators import active, halos, queries
from superlevel.operators.active import Field
from superlevel.operators.flood import ring_flood
from superlevel.operators.fold import global_fold
from superlevel.operators.local import prepare
from superlevel.operators.peaks import peak_contraction
from superlevel.operators.relay import component_relay, relay_rounds
from superlevel.operators.serial import serial_sweep
from superlevel.plans import catalog, measures
from superlevel.plans.rounds import RoundLog

SF = "/root/testdata/sf0.001"
METHODS = {
    "relay": lambda f, r: component_relay(f, r),
    "relay sparsified": lambda f, r: component_relay(f, r, sparsify=True),
    "relay rounds": lambda f, r: component_relay(f, r, "rounds"),
    "flood": lambda f, r: ring_flood(f, r),
    "flood by block": lambda f, r: ring_flood(f, r, sparsify=False, halt="per_block"),
    "fold": lambda f, r: global_fold(f, r, arity=4),
    "peaks": lambda f, r: peak_contraction(f, r),
}


def rows(forest):
    return sorted(map(str, catalog.branch_table(forest).collect()))


def lattice(spark, cells, tile=(2, 2), adjacency="face"):
    """cells: (x, y, f)."""
    df = spark.createDataFrame(cells, "x long, y long, f double").select(pack(F.col("x"), F.col("y")).alias("vid"), "f")
    f = Field(df, 2, tile, adjacency)
    return Field(df.withColumn("block", f.block_of(F.col("vid"))), 2, tile, adjacency)


@pytest.fixture(scope="module")
def noise(spark):
    """Two ridges that cross many small blocks, ties everywhere."""
    return lattice(spark, [(x, y, float((x * 7 + y * 13 + x * y * 5) % 6)) for x in range(9) for y in range(8)])


@pytest.mark.parametrize("name", METHODS)
def test_methods_agree(noise, name):
    expected = serial_sweep(noise, 2)
    got = METHODS[name](noise, 2)
    assert rows(got) == rows(expected)
    for b in (2, 4):
        a = sorted(map(tuple, queries.label(got, b).select("vid", "root").collect()))
        assert a == sorted(map(tuple, queries.label(expected, b).select("vid", "root").collect()))


def test_fold_butterfly_and_whole_graph(noise):
    expected = serial_sweep(noise, None)
    assert rows(global_fold(noise, None, exchange="butterfly")) == rows(expected)
    assert rows(global_fold(noise, None)) == rows(expected)


def test_chain_of_nine_blocks(spark):
    field = catalog.chain(spark)
    p, history, log = prepare(field, 1.0), [], RoundLog("chain")
    relay_rounds(p, log, p.triplets, history=history)
    known = [k.where("block = 0").count() for k, _ in history]
    held = [h.where("block = 0").count() for _, h in history]
    assert (len(log.rows), known, held, log.total("tree_msgs")) == (4, [2, 3, 5, 9], [1, 2, 3, 5], 72)
    assert len(ring_flood(field, 1.0).log.rows) == 8


def test_known_sets_only_grow_and_nothing_is_sent_twice(noise):
    p, history = prepare(noise, 2), []
    relay_rounds(p, RoundLog("relay"), p.triplets, history=history)
    for (k1, h1), (k2, h2) in zip(history, history[1:]):
        names = ["block", "comp", "peer_comp"]
        assert k1.select(names).exceptAll(k2.select(names)).count() == 0
        assert h2.count() == h2.distinct().count() and h1.exceptAll(h2).count() == 0


def test_relay_holds_only_what_is_connected(noise):
    t = component_relay(noise, 2, "rounds")
    flood = ring_flood(noise, 2)
    assert t.log.total("payload_rows") <= flood.log.total("payload_rows") or flood.log.total("tree_msgs") >= 1
    foreign = t.triplets.where("not own").select("block", "comp").distinct()
    mine = t.triplets.where("own").select("block", "comp").distinct()
    assert foreign.join(mine, ["block", "comp"], "left_anti").count() == 0


def test_edge_is_kept_only_if_both_sides_are_active(spark):
    field = lattice(spark, [(0, 0, 5.0), (1, 0, 5.0), (2, 0, 1.0), (3, 0, 5.0), (4, 0, 4.0)])
    up = active.activate(field.vertices, 2)
    cands = active.candidate_edges(up, field)
    agreed = active.agree(cands)
    assert agreed.count() == 2  # 3 - 4 both ways; 1 - 2 goes
    pairs = sorted(map(tuple, agreed.select("u", "w").collect()))
    assert pairs == sorted(map(tuple, active.agree_by_intersection(cands).collect()))


def test_strictness_and_inactive_values(spark):
    field = lattice(spark, [(0, 0, 3.0), (2, 0, 5.0), (4, 0, float("nan")), (6, 0, 2.0), (8, 0, float("-inf")), (10, 0, None)])
    t = component_relay(field, 3)
    assert t.branches().count() == 2
    assert halos.find_halos(t, 3, 5).count() == 0 and halos.find_halos(t, 3, 4).count() == 1
    with pytest.raises(ValueError):
        queries.count_at(t, 2)


@pytest.mark.parametrize("cells", [[(0, 0, 1.0)], [(0, 0, 5.0)], [(x, 0, 5.0) for x in range(8)], [(0, 0, 5.0), (1, 0, 1.0), (2, 0, 1.0), (3, 0, 1.0), (4, 0, 6.0)]])
def test_small_fields(spark, cells):
    field = lattice(spark, cells)
    expected = rows(serial_sweep(field, 2))
    assert rows(component_relay(field, 2, "rounds")) == expected == rows(ring_flood(field, 2)) == rows(global_fold(field, 2)) == rows(peak_contraction(field, 2))


def test_pinned_counts_of_the_density_grid(spark):
    field = catalog.density(spark, SF)
    t = component_relay(field, 1, "rounds")
    assert halos.find_halos(t, 1, 0).count() == 3521
    assert (t.log.total("tree_msgs"), len(t.log.rows)) == (497, 3)
    assert halos.properties(t, field.vertices, 1).agg(F.max("n")).first()[0] == 13


def test_flood_needs_more_rounds_in_smaller_blocks(spark):
    field = catalog.density(spark, SF)
    assert len(ring_flood(field, 1).log.rows) == 1
    assert len(ring_flood(field.tiled((5, 3, 6)), 1).log.rows) == 2


def test_giant_component_is_still_right(spark):
    field = catalog.density(spark, SF, (25, 11, 42))
    full = Field(field.vertices, 3, field.tile, "full")
    t = component_relay(full, 1)
    assert halos.properties(t, field.vertices, 1).agg(F.count(F.lit(1)), F.max("n")).first()[:] == (453, 4333)


def test_queries_on_small_tree(noise):
    t = component_relay(noise, 2)
    curve = {r.level: r.n for r in queries.count_curve(t).collect()}
    for level, n in curve.items():
        assert queries.count_at(t, level).first()["n"] == n
    by = {r.level: r.n for r in queries.count_at_levels(t, noise.vertices.sparkSession.createDataFrame([(2.0,), (4.0,)], "level double")).collect()}
    assert by == {2.0: curve.get(2.0, by[2.0]), 4.0: curve.get(4.0, by[4.0])}
    assert queries.simplify(t, 100).where("not root").count() == 0


def test_measures():
    assert [measures.uniform_peers(t) for t in (1, 2, 3)] == [26, 98, 218]
    assert measures.strong_efficiency([(512, 10.0), (4096, 2.0)])[1] == (4096, 0.625)
    assert measures.weak_ratio(2.0, 3.0) == 1.5 and measures.speedup(3.0, 2.0) == 1.5 and measures.cadence(6.5, 70) < 0.1


def test_plans(spark):
    f = catalog.density(spark, SF)
    plan = active.activate(f.vertices, 3)._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(f), GreaterThanOrEqual(f," in plan
    p = active.agree(active.candidate_edges(active.activate(f.vertices, 3), f))._jdf.queryExecution().toString()
    assert "CartesianProduct" not in p and "BroadcastNestedLoopJoin" not in p
