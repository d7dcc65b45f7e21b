"""The kernel's sweep, gluing and sparsifying on whole arrays, for blocks of millions of vertices.

A sweep and a gluing are one problem: vertices, and edges that exist from some vertex of the sweep on (the lower end of an edge of the graph; the end of a branch
of a tree). Vertices that an edge joins at their own turn are regular: they follow their deepest such neighbour to a maximum, by pointer jumping. Only the edges
between regions of different maxima, one for each pair, are gone through one by one.
"""

from __future__ import annotations

import numpy as np


def ranks(f: np.ndarray, vid: np.ndarray) -> np.ndarray:
    """Place of each vertex in the order of depth; larger is deeper. Of equal values the smaller number is deeper."""
    out = np.empty(len(f), np.int64)
    out[np.lexsort((-vid, f))] = np.arange(len(f))
    return out


def tops(up: np.ndarray) -> np.ndarray:
    """Where pointers end; a vertex that points to itself is an end."""
    while True:
        further = up[up]
        if (further == up).all():
            return up
        up = further


def climb(x: np.ndarray, level: np.ndarray, s: np.ndarray, v: np.ndarray, rank: np.ndarray) -> np.ndarray:
    """Deepest vertex of each x's component among vertices of rank ``level`` or more, in a tree (s, v)."""
    x = x.copy()
    going = np.arange(len(x))
    while len(going):
        at = x[going]
        going = going[(v[at] != at) & (rank[s[at]] >= level[going])]
        x[going] = v[x[going]]
    return x


def forest(rank: np.ndarray, a: np.ndarray, b: np.ndarray, start: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(s, v) of every vertex in normal form. Edges (a, b) exist from the vertex of rank ``start`` on, which is no deeper than their ends."""
    n = len(rank)
    by_rank = np.empty(n, np.int64)
    by_rank[rank] = np.arange(n)
    best = rank.copy()
    for p, q in ((a, b), (b, a)):
        own = (start == rank[p]) & (rank[q] > rank[p])
        np.maximum.at(best, p[own], rank[q[own]])
    top = tops(by_rank[best])
    pa, pb = top[a], top[b]
    apart = pa != pb
    low, high, start = np.minimum(pa, pb)[apart], np.maximum(pa, pb)[apart], start[apart]
    order = np.lexsort((-start, high, low))
    low, high, start = low[order], high[order], start[order]
    first = np.ones(len(low), bool)
    first[1:] = (low[1:] != low[:-1]) | (high[1:] != high[:-1])
    low, high, start = low[first], high[first], start[first]
    order = np.argsort(-start, kind="stable")
    s, v = np.arange(n), np.arange(n)
    maxima = np.flatnonzero(top == v)
    name = np.empty(n, np.int64)
    name[maxima] = np.arange(len(maxima))
    depth, up = rank[maxima].tolist(), list(range(len(maxima)))
    ended: list[tuple[int, int, int]] = []
    for p, q, at in zip(name[low[order]].tolist(), name[high[order]].tolist(), start[order].tolist(), strict=True):
        while up[p] != p:
            up[p] = up[up[p]]
            p = up[p]
        while up[q] != q:
            up[q] = up[up[q]]
            q = up[q]
        if p == q:
            continue
        if depth[p] > depth[q]:
            p, q = q, p
        up[p] = q
        ended.append((p, at, q))
    if ended:
        done = np.array(ended, np.int64)
        shallow = maxima[done[:, 0]]
        s[shallow], v[shallow] = by_rank[done[:, 1]], maxima[done[:, 2]]
        v[shallow] = climb(v[shallow], done[:, 1], s, v, rank)  # several branches may end at one vertex
    regular = np.flatnonzero(top != np.arange(n))
    v[regular] = climb(top[regular], rank[regular], s, v, rank)
    return s, v


def sweep(vid: np.ndarray, f: np.ndarray, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(s, v), as places in ``vid``, of the graph with edges between the places a and b."""
    rank = ranks(f, vid)
    return forest(rank, a, b, np.minimum(rank[a], rank[b]))


def lattice_edges(vid: np.ndarray, deltas: list[int]) -> tuple[np.ndarray, np.ndarray]:
    """Places of the ends of all edges between vertices whose numbers differ by one of ``deltas``, each once."""
    order = np.argsort(vid)
    ordered = vid[order]
    ends: list[list[np.ndarray]] = [[np.empty(0, np.int64)], [np.empty(0, np.int64)]]
    for d in deltas:
        if d > 0 and len(vid):
            at = np.minimum(np.searchsorted(ordered, ordered + d), len(vid) - 1)
            there = np.flatnonzero(ordered[at] == ordered + d)
            ends[0].append(order[there])
            ends[1].append(order[at[there]])
    return np.concatenate(ends[0]), np.concatenate(ends[1])


def places(vid: np.ndarray, wanted: np.ndarray) -> np.ndarray:
    """Where each of ``wanted`` is in ``vid``, -1 where it isn't."""
    if not len(vid):
        return np.full(len(wanted), -1, np.int64)
    order = np.argsort(vid, kind="stable")
    at = order[np.minimum(np.searchsorted(vid, wanted, sorter=order), len(vid) - 1)]
    return np.where(vid[at] == wanted, at, -1)


def glue(u: np.ndarray, fu: np.ndarray, s: np.ndarray, fs: np.ndarray, v: np.ndarray, p: np.ndarray, q: np.ndarray) -> tuple[np.ndarray, ...]:
    """The trees with rows (u, s, v) and edges (p, q) between their vertices as one forest in normal form.

    Returns (s, fs, v as a place in u). Edges with an end that isn't in ``u`` are left out; ``s`` may be a vertex that has no row.
    """
    vid, first = np.unique(np.concatenate((u, s)), return_index=True)
    f = np.concatenate((fu, fs))[first]
    rank = ranks(f, vid)
    iu, js, jv = np.searchsorted(vid, u), np.searchsorted(vid, s), np.searchsorted(vid, v)
    row = np.full(len(vid), -1, np.int64)
    row[iu] = np.arange(len(u))
    own = jv != iu
    ip, iq = places(vid, p), places(vid, q)
    both = (ip >= 0) & (iq >= 0)
    both[both] = (row[ip[both]] >= 0) & (row[iq[both]] >= 0)
    ip, iq = ip[both], iq[both]
    s2, v2 = forest(rank, np.concatenate((iu[own], ip)), np.concatenate((jv[own], iq)), np.concatenate((rank[js[own]], np.minimum(rank[ip], rank[iq]))))
    return vid[s2[iu]], f[s2[iu]], row[v2[iu]]


def reached(v: np.ndarray, mask: np.ndarray) -> np.ndarray:
    """``mask`` and all that is on the way from its vertices to their components' deepest."""
    mask = mask.copy()
    front = np.flatnonzero(mask)
    while len(front):
        front = np.unique(v[front])
        front = front[~mask[front]]
        mask[front] = True
    return mask
