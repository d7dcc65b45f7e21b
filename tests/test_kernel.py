"""The block kernel against definitions, without Spark."""

import random

import numpy as np
import pytest

from superlevel.functions import arrays, kernel


def line(values):
    f = dict(enumerate(map(float, values)))
    return f, kernel.sweep(f, lambda x: [x - 1, x + 1])


def test_path_with_three_peaks():
    f, tree = line([1, 5, 2, 7, 3, 6, 0])
    assert kernel.branches(tree) == {3: (3, 3), 5: (4, 3), 1: (2, 3)}
    assert tree[0] == (0, 3) and tree[6] == (6, 3)


def test_equal_values_take_the_smallest_number():
    _, tree = line([4] * 6)
    assert kernel.branches(tree) == {0: (0, 0)}


def random_field(rng, w=7, h=6, top=5):
    f = {x * 100 + y: float(rng.randint(0, top)) for x in range(w) for y in range(h)}
    near = lambda v: [v + 1, v - 1, v + 100, v - 100]
    return f, near


def whole(f, near):
    return kernel.normalise(kernel.sweep(f, near), f)


@pytest.mark.parametrize("seed", range(50))
def test_any_order_of_gluing_gives_the_global_tree(seed):
    rng = random.Random(seed)
    f, near = random_field(rng)
    tile = lambda v: (v // 100 // rng_w, v % 100 // 3)
    rng_w = rng.choice([2, 3])
    blocks = {}
    for v in f:
        blocks.setdefault(tile(v), {})[v] = f[v]
    trees = [kernel.sweep(b, near) for b in blocks.values()]
    edges = [(v, w) for v in f for w in near(v) if w in f and v < w and tile(v) != tile(w)]
    rng.shuffle(trees)
    rng.shuffle(edges)
    merged = kernel.normalise(kernel.merge(trees, f, edges), f)
    assert merged == whole(f, near)


@pytest.mark.parametrize("seed", range(30))
def test_find_agrees_with_components_at_every_level(seed):
    rng = random.Random(seed)
    f, near = random_field(rng)
    tree = kernel.sweep(f, near)
    for a in range(6):
        inside = {v for v in f if f[v] >= a}
        rep = kernel.components([(v, w) for v in inside for w in near(v) if w in inside], inside)
        best = {}
        for v in inside:
            r = rep[v]
            if r not in best or kernel.key(f, v) > kernel.key(f, best[r]):
                best[r] = v
        assert all(kernel.at_level(tree, f, v, a) == best[rep[v]] for v in inside)


@pytest.mark.parametrize("seed", range(30))
def test_sparsified_trees_answer_alike_at_kept_vertices(seed):
    rng = random.Random(seed)
    f, near = random_field(rng)
    left = {v: x for v, x in f.items() if v // 100 < 3}
    right = {v: x for v, x in f.items() if v // 100 >= 3}
    edges = [(v, w) for v in left for w in near(v) if w in right]
    a, b = kernel.sweep(left, near), kernel.sweep(right, near)
    thin = kernel.sparsify(b, f, {w for _, w in edges})
    assert len(thin) <= len(b)
    full, small = kernel.merge([a, b], f, edges), kernel.merge([a, thin], f, edges)
    for x in a:
        for level in range(6):
            if f[x] >= level:
                assert kernel.at_level(full, f, x, level) == kernel.at_level(small, f, x, level)


def test_disconnected_parts_are_a_disjoint_union():
    f = {0: 3.0, 1: 2.0, 10: 5.0, 11: 4.0}
    near = lambda v: [v - 1, v + 1]
    parts = [kernel.sweep({0: 3.0, 1: 2.0}, near), kernel.sweep({10: 5.0, 11: 4.0}, near)]
    assert kernel.merge(parts, f, []) == kernel.sweep(f, near)
    assert kernel.deepest(kernel.sweep(f, near), 11) == 10


@pytest.mark.parametrize("seed", range(40))
def test_array_kernel_gives_the_same_trees(seed):
    rng = random.Random(seed)
    f, near = random_field(rng, 9, 7, rng.choice([2, 5, 1000]))
    for x in rng.sample(sorted(f), 12):
        del f[x]
    vid = np.array(rng.sample(sorted(f), len(f)))
    values = np.array([f[x] for x in vid.tolist()])
    a, b = arrays.lattice_edges(vid, [1, -1, 100, -100])
    s, v = arrays.sweep(vid, values, a, b)
    assert dict(zip(vid.tolist(), zip(vid[s].tolist(), vid[v].tolist(), strict=True), strict=True)) == whole(f, near)

    parts = [kernel.sweep({x: y for x, y in f.items() if (x < 400) == left}, near) for left in (True, False)]
    edges = [(x, x + 100) for x in f if x < 400 <= x + 100 and x + 100 in f]
    ends = {x for e in edges for x in e}
    thin = [kernel.sparsify(t, f, ends) for t in parts]
    u, s, v = (np.array(c) for c in zip(*[(u, s, v) for t in thin for u, (s, v) in t.items()], strict=True))
    value = lambda c: np.array([f[x] for x in c.tolist()])
    p, q = (np.array(c) for c in zip(*edges, (10**6, int(u[0])), strict=True))  # an edge to what isn't there
    s2, fs, v2 = arrays.glue(u, value(u), s, value(s), v, p, q)
    assert dict(zip(u.tolist(), zip(s2.tolist(), u[v2].tolist(), strict=True), strict=True)) == kernel.normalise(kernel.merge(thin, f, edges), f)
    assert fs.tolist() == value(s2).tolist()

    own = parts[0]
    names = np.array(sorted(own))
    kept = arrays.reached(arrays.places(names, np.array([own[x][1] for x in names.tolist()])), np.array([x in ends or own[x][1] == x for x in names.tolist()]))
    assert set(names[kept].tolist()) == set(kernel.sparsify(own, f, ends))


def test_array_kernel_on_nothing():
    none = np.empty(0, np.int64)
    assert len(arrays.lattice_edges(none, [1])[0]) == 0 and len(arrays.places(none, none)) == 0
    assert [len(x) for x in arrays.sweep(none, np.empty(0), none, none)] == [0, 0]
