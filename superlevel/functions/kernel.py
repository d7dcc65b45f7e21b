"""Merge trees of one block, without Spark.

A tree maps every vertex u to (s, v): sweeping from high values to low, the branch born at u ends at s, where it joins the
branch of the deeper vertex v. The deepest vertex of a component has (u, u); a vertex that is no maximum has s = u. Of two vertices the deeper one has the
larger value, or the smaller number at equal values.
"""

from __future__ import annotations

from collections.abc import Iterable

Tree = dict[int, tuple[int, int]]
Values = dict[int, float]


def key(f: Values, x: int) -> tuple[float, int]:
    """Larger is deeper."""
    return f[x], -x


def sweep(f: Values, neighbours) -> Tree:
    """The tree of the graph on ``f``; ``neighbours(x)`` may name vertices that aren't in it. The result is in normal form."""
    tree: Tree = {}
    up: dict[int, int] = {}  # union-find whose roots are the deepest vertices

    def top(x: int) -> int:
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    for x in sorted(f, key=lambda x: (-f[x], x)):
        tops = {top(y) for y in neighbours(x) if y in up}
        if not tops:
            up[x] = x
            tree[x] = (x, x)
            continue
        best = max(tops, key=lambda t: key(f, t))
        up[x] = best
        tree[x] = (x, best)
        for t in tops:
            if t != best:
                up[t] = best
                tree[t] = (x, best)
    return tree


def find(tree: Tree, f: Values, x: int, level: tuple[float, int]) -> int:
    """Deepest vertex of x's component among vertices whose key is at least ``level``."""
    while True:
        s, v = tree[x]
        if v == x or key(f, s) < level:
            return x
        x = v


def at_level(tree: Tree, f: Values, x: int, a: float) -> int:
    """Deepest vertex of x's component where the field is at least ``a``."""
    return find(tree, f, x, (a, float("-inf")))


def deepest(tree: Tree, x: int) -> int:
    """Deepest vertex of x's whole component; paths are shortened only in the answer, not in the tree."""
    while tree[x][1] != x:
        x = tree[x][1]
    return x


def glue(tree: Tree, f: Values, p: int, q: int) -> None:
    """Adds the edge (p, q): the two branches meet at its lower end, and what that displaces is glued on further down."""
    s = min(p, q, key=lambda x: key(f, x))
    while True:
        level = key(f, s)
        p, q = find(tree, f, p, level), find(tree, f, q, level)
        if p == q:
            return
        if key(f, p) > key(f, q):
            p, q = q, p
        old_s, old_v = tree[p]
        tree[p] = (s, q)
        if old_v == p:
            return
        p, s, q = q, old_s, old_v


def merge(trees: Iterable[Tree], f: Values, edges: Iterable[tuple[int, int]]) -> Tree:
    """Disjoint union of trees, glued along those edges whose two ends are there."""
    out: Tree = {}
    for t in trees:
        out.update(t)
    for p, q in edges:
        if p in out and q in out:
            glue(out, f, p, q)
    return out


def normalise(tree: Tree, f: Values) -> Tree:
    """Points every branch at the deepest vertex of what it joins."""
    out: Tree = {}
    for u in sorted(tree, key=lambda x: (-f[x], x)):
        s, v = tree[u]
        out[u] = (s, u) if v == u else (s, find(tree, f, v, key(f, s)))
    return out


def sparsify(tree: Tree, f: Values, keep: set[int]) -> Tree:
    """Without what no later gluing at ``keep`` can change or needs: regular vertices elsewhere, and branches none of whose part above their end holds a vertex of ``keep``."""
    wanted = {u for u in tree if tree[u][1] == u} | (keep & tree.keys())
    for x in list(wanted):  # and every branch on the way from a kept vertex to its component's deepest
        while tree[x][1] != x:
            x = tree[x][1]
            if x in wanted:
                break
            wanted.add(x)
    return {u: tree[u] for u in wanted}


def branches(tree: Tree) -> Tree:
    """Without regular vertices."""
    return {u: (s, v) for u, (s, v) in tree.items() if s != u or v == u}


def components(edges: Iterable[tuple[int, int]], nodes: Iterable[int]) -> dict[int, int]:
    """Any representative of each node's component."""
    up = {x: x for x in nodes}

    def top(x: int) -> int:
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    for a, b in edges:
        a, b = top(a), top(b)
        if a != b:
            up[max(a, b)] = min(a, b)
    return {x: top(x) for x in up}
