"""Exact counts of points in many closed boxes at once, in numpy, by ranks instead of comparisons of pairs.

Points are put in order of the first axis; a box is then a range of positions, and what it holds of the
range is counted bit by bit over the ranks of the last axis: every level parts the ranks, stably, by one bit,
and a prefix count of zeros maps a range to its place on the next level. Three axes: the range of positions
is made of aligned blocks, at most two of a size; a block is sorted by the second axis, so that
the two-dimensional count goes on inside it. Work: log(n) per box in two dimensions, log(n)^2 in three,
whatever the boxes' sizes and however many points share a place.
"""

from __future__ import annotations

import numpy as np

#: Blocks of fewer positions than this are compared point by point.
LEAF = 64


def _ranks(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(rank of each value, all different; the values in order)."""
    order = np.argsort(x, kind="stable")
    rank = np.empty(len(x), np.int32)
    rank[order] = np.arange(len(x), dtype=np.int32)
    return rank, x[order]


def _between(v: np.ndarray, first: np.ndarray, last: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    """How many of v[first:last] have low <= v < high; v: different numbers from 0 to len(v) - 1."""
    m = len(first)
    a, b = np.concatenate((first, first)).astype(np.int32), np.concatenate((last, last)).astype(np.int32)
    k, below = np.concatenate((low, high)).astype(np.int32), np.zeros(2 * m, np.int32)
    zeros = np.zeros(len(v) + 1, np.int32)
    for level in range(len(v).bit_length() - 1, -1, -1):
        one = (v >> level & 1).astype(bool)
        np.cumsum(~one, out=zeros[1:])
        za, zb = zeros[a], zeros[b]
        up = (k >> level & 1).astype(bool)
        below += np.where(up, zb - za, 0)
        a, b = np.where(up, zeros[-1] + a - za, za), np.where(up, zeros[-1] + b - zb, zb)
        v = np.concatenate((v[~one], v[one]))
    return below[m:].astype(np.int64) - below[:m]


def _in_blocks(y: np.ndarray, z: np.ndarray, at: np.ndarray, y0: np.ndarray, y1: np.ndarray, z0: np.ndarray, z1: np.ndarray) -> np.ndarray:
    """How many of the first ``at`` positions have y0 <= y < y1 and z0 <= z < z1 (ranks)."""
    n, out = len(y), np.zeros(len(at), np.int64)
    rest = at // LEAF * LEAF
    for j in range(min(LEAF - 1, n)):
        p = rest + j
        live = np.flatnonzero(p < at)
        py, pz = y[p[live]], z[p[live]]
        out[live] += (y0[live] <= py) & (py < y1[live]) & (z0[live] <= pz) & (pz < z1[live])
    place = np.arange(n, dtype=np.int64)
    for level in range(LEAF.bit_length() - 1, n.bit_length()):
        live = np.flatnonzero(at >> level & 1)
        if not len(live):
            continue
        key = (place >> level) * n + y
        order = np.argsort(key)
        key, block = key[order], ((at[live] >> level) - 1) * n
        first, last = np.searchsorted(key, block + y0[live]), np.searchsorted(key, block + y1[live])
        out[live] += _between(z[order], first, last, z0[live], z1[live])
    return out


def count(x: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """Points of ``x`` (n, d) in every closed box lo..hi (q, d); d from 1 to 3."""
    n, d = x.shape
    if not n:
        return np.zeros(len(lo), np.int64)
    order = np.argsort(x[:, 0], kind="stable")
    first = np.searchsorted(x[order, 0], lo[:, 0], "left")
    last = np.maximum(np.searchsorted(x[order, 0], hi[:, 0], "right"), first)
    if d == 1:
        return last - first
    ranks, spans = [], []
    for k in range(1, d):
        r, values = _ranks(x[order, k])
        a = np.searchsorted(values, lo[:, k], "left")
        ranks.append(r)
        spans += [a, np.maximum(np.searchsorted(values, hi[:, k], "right"), a)]
    if d == 2:
        return _between(ranks[0], first, last, *spans)
    got = _in_blocks(*ranks, np.concatenate((first, last)), *(np.concatenate((s, s)) for s in spans))
    return got[len(lo) :] - got[: len(lo)]
