"""Hot-region detection and tree growth on a bounded set of weighted items, in numpy.

An *item* is a point (with its multiplicity) or a grid cell (with its count and the extreme coordinates of
its points). Items carry ``pos``, the coordinates that windows are laid over: those of a point, or the
integer cell numbers, so that in the second case every window is a union of whole cells and no foreign
point can lie in the bounding box of its members. ``lo``/``hi`` are real coordinates.

Nothing here depends on the order of the items: ties are settled by coordinates.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass, field

import numpy as np

#: Shortcuts of the sweep that may be switched off; results do not change, counters do.
ALL = frozenset({"rank_test", "strip_filter", "tail_prune"})


@dataclass
class Items:
    pos: np.ndarray  # (n, d)
    lo: np.ndarray  # (n, d)
    hi: np.ndarray  # (n, d)
    n: np.ndarray  # (n,)
    whole: bool = False  # pos are cell numbers
    g: int = 0  # of so many cells per axis
    inner: dict = field(default_factory=dict)  # of a crowded cell, by its numbers: the items of a grid of its own

    def take(self, at: np.ndarray) -> Items:
        return Items(self.pos[at], self.lo[at], self.hi[at], self.n[at], self.whole, self.g, self.inner)

    def opened(self) -> Items:
        """A single crowded cell gives way to the cells of its own grid."""
        while len(self.n) == 1 and self.inner.get(tuple(self.pos[0].astype(int).tolist())):
            self = self.inner[tuple(self.pos[0].astype(int).tolist())]
        return self

    def leaves(self) -> Items:
        """The finest cells of all grids, by their middles."""
        if not self.inner:
            return self
        c, far = self.pos.astype(np.int64), int(self.pos.max()) + 1 if len(self.pos) else 1
        code = lambda c: np.ravel_multi_index(tuple(c.T), (far,) * self.d)
        known = np.array([k for k in self.inner if max(k) < far], np.int64).reshape(-1, self.d)
        crowded = np.isin(code(c), code(known))
        parts = [self.take(np.flatnonzero(~crowded)), *(self.inner[tuple(k)].leaves() for k in c[crowded].tolist())]
        lo, hi, n = (np.concatenate([getattr(x, a) for x in parts]) for a in ("lo", "hi", "n"))
        return Items((lo + hi) / 2, lo, hi, n)

    def plain(self) -> tuple:
        """As plain arrays, for broadcasts; ``of_plain`` gives the items back."""
        return self.pos, self.lo, self.hi, self.n, self.whole, self.g, {k: x.plain() for k, x in self.inner.items()}

    @classmethod
    def of_plain(cls, x: tuple) -> Items:
        return cls(*x[:6], {k: cls.of_plain(y) for k, y in x[6].items()})

    @property
    def d(self) -> int:
        return self.pos.shape[1]

    @property
    def total(self) -> int:
        return int(self.n.sum())

    @classmethod
    def points(cls, x: np.ndarray, n: np.ndarray | None = None) -> Items:
        x = np.asarray(x, float)
        n = np.ones(len(x), np.int64) if n is None else n
        order = np.lexsort(x.T[::-1])
        x, n = x[order], n[order]
        new = np.concatenate(([True], (x[1:] != x[:-1]).any(axis=1))) if len(x) else np.zeros(0, bool)
        at = np.flatnonzero(new)
        return cls(x[at], x[at], x[at], np.add.reduceat(n, at) if len(at) else n[:0])

    @classmethod
    def cells(cls, c: np.ndarray, lo: np.ndarray, hi: np.ndarray, n: np.ndarray, g: int = 0, inner: dict | None = None) -> Items:
        order = np.lexsort(c.T[::-1])
        return cls(c[order].astype(float), lo[order], hi[order], n[order].astype(np.int64), True, g, inner or {})


def window_sides(pos: np.ndarray, s: float, whole: bool) -> np.ndarray:
    """Sides of a closed window of 1/s of the items' extent, of the same shape."""
    ratio = s ** (-1 / pos.shape[1])
    extent = pos.max(axis=0) - pos.min(axis=0)
    if whole:  # cells first to last; at least one
        return np.maximum(np.floor((extent + 1) * ratio), 1) - 1
    return extent * ratio


@dataclass
class Found:
    at: np.ndarray  # members
    lo: np.ndarray
    hi: np.ndarray
    n: int


def sweep(items: Items, s: float, f: float, order: str = "scan", shrink: bool = True, accelerate=ALL, counters: Counter | None = None) -> list[Found]:
    """Disjoint dense windows: sides of 1/s of the volume, at least F/f points, shrunk to their points.

    Axis by axis: an anchor is a coordinate that still has a live item; its strip is what lies in
    ``[anchor, anchor + side]``. Strips below F/f are skipped. On the last axis all windows of a strip are
    counted at once and taken in ascending order; an accepted window's items leave, and the next window
    begins behind it. ``order="densest"`` takes all qualifying windows of the sweep by count instead.
    """
    c = counters if counters is not None else Counter()
    d, out = items.d, []
    if not len(items.n):
        return out
    total, sides = items.total, window_sides(items.pos, s, items.whole)
    alive = np.ones(len(items.n), bool)
    pos, n = items.pos, items.n
    rank = np.empty(len(items.n), np.int64)
    rank[np.lexsort([*(pos[:, k] for k in range(d - 1)), pos[:, d - 1]])] = np.arange(len(rank))  # last axis first
    top, pool = items.hi.max(axis=0), []

    def clear(lo: np.ndarray, hi: np.ndarray, taken: list[Found]) -> np.ndarray:
        """Which of the boxes (m, d) meet none of ``taken``."""
        meets = np.ones((len(lo), len(taken)), bool)
        for k in range(d if taken else 0):
            meets &= (lo[:, k, None] <= [o.hi[k] for o in taken]) & ([o.lo[k] for o in taken] <= hi[:, k, None])
        return ~meets.any(axis=1)

    def last_axis(strip: np.ndarray, corner: list[float]) -> None:
        """strip: live items in ascending order of the last axis."""
        y, w = pos[strip, d - 1], n[strip]
        keys, first = np.unique(y, return_index=True)
        cum = np.concatenate(([0], np.cumsum(w)))
        end = np.searchsorted(y, keys + sides[d - 1], side="right")
        count = cum[end] - cum[first]
        left = cum[-1] - cum[first]
        usable = left * f >= total if "tail_prune" in accelerate else np.ones(len(keys), bool)
        c["anchors_tested"] += int(usable.sum())
        c["anchors_pruned"] += int(len(keys) - usable.sum())
        if "rank_test" not in accelerate:
            c["items_counted"] += int((end - first).sum())
        good = np.flatnonzero(usable & (count * f >= total))
        if not len(good):
            return
        if shrink or items.whole:
            ranges = np.stack((first[good], end[good]), axis=1).ravel()  # every second one lies between windows
            padded = np.append(strip, strip[-1])
            low, high = np.minimum.reduceat(items.lo[padded], ranges)[::2], np.maximum.reduceat(items.hi[padded], ranges)[::2]
        else:  # a window may stick out of the region; the stored box may not
            low = np.column_stack([*(np.full(len(good), x) for x in corner), keys[good]])
            high = np.minimum(low + sides, top)
        before, usable, behind = len(out), order == "densest" or clear(low, high, out), -np.inf
        for i, j in enumerate(good):
            if keys[j] <= behind:
                continue
            c["windows_tested"] += 1
            b = Found(strip[first[j] : end[j]], low[i], high[i], int(count[j]))
            if order == "densest":
                pool.append(b)
                continue
            c["boxes_tested"] += len(out)
            if usable[i] and clear(low[i : i + 1], high[i : i + 1], out[before:])[0]:
                out.append(b)
                alive[b.at] = False
                behind = keys[j] + sides[d - 1]

    def axis(k: int, live: np.ndarray, corner: list[float]) -> None:
        """live: places of items; those that left in the meantime are dropped again at every anchor.

        In order of the axis a strip is a range, so an anchor costs what lies behind it and not all items.
        """
        live = live[alive[live]]
        if k == d - 1:
            last_axis(live[np.argsort(rank[live])] if "strip_filter" in accelerate else _sorted(pos, live, d - 1), corner)
            return
        live = live[np.argsort(pos[live, k], kind="stable")]
        x = pos[live, k]
        anchors, first = np.unique(x, return_index=True)
        behind = np.append(first[1:], len(x))
        ends = np.searchsorted(x, anchors + sides[k], side="right")
        for a, i, same, end in zip(anchors, first, behind, ends, strict=True):
            if not alive[live[i:same]].any():
                continue
            if "tail_prune" in accelerate and (n[live[i:]] * alive[live[i:]]).sum() * f < total:
                c["anchors_pruned"] += 1
                break
            strip = live[i:end]
            strip = strip[alive[strip]]
            c["anchors_tested"] += 1
            if n[strip].sum() * f < total:
                c["strips_skipped"] += 1
                continue
            axis(k + 1, strip, [*corner, a])

    axis(0, np.arange(len(items.n)), [])
    if order == "densest":
        for b in sorted(pool, key=lambda b: (-b.n, *b.lo, *b.hi)):
            c["boxes_tested"] += len(out)
            if clear(b.lo[None], b.hi[None], out)[0]:
                out.append(b)
    return out


def _sorted(pos: np.ndarray, at: np.ndarray, k: int) -> np.ndarray:
    at = np.sort(at)
    return at[np.lexsort([*(pos[at, j] for j in range(pos.shape[1]) if j != k), pos[at, k]])]


# --- skew over a grid of the whole domain


@dataclass
class Grid:
    lo: np.ndarray
    hi: np.ndarray
    g: int

    def cell(self, x: np.ndarray) -> np.ndarray:
        side = np.where(self.hi > self.lo, self.hi - self.lo, 1.0)
        return np.clip(np.floor((x - self.lo) / side * self.g), 0, self.g - 1).astype(np.int64)

    def shares(self, lo: np.ndarray, hi: np.ndarray) -> list[tuple[int, np.ndarray]]:
        """Per axis: the first cell that a box meets, and the share of its side in each cell."""
        out = []
        first, last = self.cell(lo), self.cell(hi)
        for k in range(len(lo)):
            i = np.arange(first[k], last[k] + 1)
            if hi[k] == lo[k] or len(i) == 1:
                out.append((int(first[k]), np.eye(1, len(i))[0]))
                continue
            w = (self.hi[k] - self.lo[k]) / self.g
            a, b = self.lo[k] + i * w, self.lo[k] + (i + 1) * w
            share = np.maximum(np.minimum(b, hi[k]) - np.maximum(a, lo[k]), 0)
            out.append((int(first[k]), share / share.sum()))
        return out


def cells_per_axis(cells: int, d: int) -> int:
    return max(1, round(cells ** (1 / d)))


def skew(items: Items, lo: np.ndarray, hi: np.ndarray, grid: Grid) -> float:
    """Sum over the cells of the box of (count - expected count)^2; empty cells enter in closed form."""
    shares = grid.shares(lo, hi)
    c = grid.cell((items.lo + items.hi) / 2)
    key = np.zeros(len(c), np.int64)
    for k, (first, s) in enumerate(shares):
        c[:, k] = np.clip(c[:, k] - first, 0, len(s) - 1)
        key = key * len(s) + c[:, k]
    keys, inverse = np.unique(key, return_inverse=True)
    n = np.bincount(inverse, weights=items.n, minlength=len(keys))
    at = np.zeros(len(keys), np.int64)
    at[inverse] = np.arange(len(key))
    expect = np.ones(len(keys))
    squares = 1.0
    for k, (_, s) in enumerate(shares):
        expect *= s[c[at, k]]
        squares *= (s**2).sum()
    total = items.total
    return max(0.0, float((n**2 - 2 * n * total * expect).sum() + total**2 * squares))


# --- budgets and trees


def shares_of(weights: list[float], m: int) -> list[int]:
    """Whole parts of m in proportion to the weights, by largest remainder, ties to the first; all weights 0: none."""
    total = float(sum(weights))
    if total <= 0 or m <= 0:
        return [0] * len(weights)
    exact = [m * w / total for w in weights]
    got = [int(np.floor(x + 1e-12)) for x in exact]
    for i in sorted(range(len(exact)), key=lambda i: (-(exact[i] - got[i]), i))[: m - sum(got)]:
        got[i] += 1
    return got


def inner_skew(items: Items, lo: np.ndarray, hi: np.ndarray, grid: Grid) -> float:
    """The skew; of a single crowded cell, which may be finer than the grid, on as many cells of its own."""
    inside = items.opened()
    return skew(items, lo, hi, grid) if inside is items else skew(inside.leaves(), lo, hi, Grid(lo, hi, grid.g))


def divisors(budget: int, k: float = 1.0) -> tuple[float, float]:
    """(s, f): the budget, two at least; k > 1 asks for denser regions."""
    f = float(max(budget, 2))
    return k * f, f


@dataclass
class Box:
    lo: np.ndarray
    hi: np.ndarray
    n: int
    parent: int
    depth: int
    skew: float = 0.0
    children: list = field(default_factory=list)


@dataclass
class Options:
    k: float = 1.0
    policy: str = "skew"  # or "freq", "equal"
    on_empty: str = "leaf"  # or "relax"
    order: str = "scan"
    shrink: bool = True
    accelerate: frozenset = ALL
    detector: str = "sweep"


DETECTORS = {"sweep": sweep}


def register_detector(name: str, fn) -> None:
    """Any function (items, s, f, **options) -> list[Found] of mutually disjoint boxes."""
    DETECTORS[name] = fn


def grow(items: Items, budget: int, grid: Grid, opt: Options, log: Counter | None = None) -> list[Box]:
    """The boxes of one tree, root first; ``budget`` boxes besides the root at most."""
    log = log if log is not None else Counter()
    if not len(items.n):
        return []
    boxes = [Box(items.lo.min(axis=0), items.hi.max(axis=0), items.total, -1, 0)]
    work = [(0, items, budget)]
    while work:
        me, mine, b = work.pop(0)
        mine = mine.opened()
        if b < 1 or len(mine.n) < 2:
            log["unspent"] += max(b, 0)
            continue
        s, f = divisors(b, opt.k)
        found, tries = [], f
        while True:
            log["rounds"] += 1
            found = DETECTORS[opt.detector](mine, max(s, tries * opt.k), tries, order=opt.order, shrink=opt.shrink, accelerate=opt.accelerate, counters=log)
            found = [x for x in found if len(x.at) < len(mine.n)]  # the whole box again is no region
            if found or opt.on_empty != "relax" or tries > 2 * b:
                break
            tries *= 2
        if len(found) > b:
            keep = sorted(range(len(found)), key=lambda i: (-found[i].n, i))[:b]
            found = [found[i] for i in sorted(keep)]
        log["regions"] += len(found)
        rest, places = b - len(found), []
        for x in found:
            part = mine.take(x.at)
            places.append((len(boxes), part))
            boxes.append(Box(x.lo, x.hi, x.n, me, boxes[me].depth + 1, inner_skew(part, x.lo, x.hi, grid)))
        weights = {"skew": [boxes[i].skew for i, _ in places], "freq": [boxes[i].n for i, _ in places], "equal": [1.0] * len(places)}[opt.policy]
        got = shares_of(weights, rest)
        log["unspent"] += rest - sum(got)
        work += [(i, part, g) for (i, part), g in zip(places, got, strict=True) if g >= 1]
    return boxes


# --- segments of the space and their merging


def segment_grid(p: int, d: int) -> list[int]:
    """Parts per axis with a product of at most p, as equal as possible."""
    a = 1
    while (a + 1) ** d <= p:
        a += 1
    parts = [a] * d
    for k in range(d):
        if int(np.prod(parts)) // parts[k] * (parts[k] + 1) <= p:
            parts[k] += 1
    return parts


@dataclass
class Segment:
    first: tuple  # grid box, inclusive
    last: tuple
    items: Items
    skew: float


def segment_numbers(items: Items, domain: Grid, parts: list[int]) -> np.ndarray:
    if items.g:  # whole cells, so that segments stay disjoint
        return np.floor((items.pos + 0.5) * np.array(parts) / items.g).astype(np.int64)
    side = np.where(domain.hi > domain.lo, domain.hi - domain.lo, 1.0)
    mid = (items.lo + items.hi) / 2
    return np.clip(np.floor((mid - domain.lo) / side * np.array(parts)), 0, np.array(parts) - 1).astype(np.int64)


def segments(items: Items, domain: Grid, p: int, extent: str = "tight") -> list[Segment]:
    """The segments that hold items, by grid place."""
    parts = segment_grid(p, items.d)
    place = segment_numbers(items, domain, parts)
    out = []
    _, first, which = np.unique(np.ravel_multi_index(tuple(place.T), parts), return_index=True, return_inverse=True)
    order, ends = np.argsort(which, kind="stable"), np.cumsum(np.bincount(which, minlength=len(first)))
    for at, start, end in zip(first, [0, *ends], ends):
        key, part = tuple(place[at].tolist()), items.take(order[start:end])
        out.append(Segment(key, key, part, _segment_skew(part, key, key, parts, domain, extent)))
    return out


def _segment_skew(items: Items, first: tuple, last: tuple, parts: list[int], domain: Grid, extent: str) -> float:
    if extent == "tight":
        return skew(items, items.lo.min(axis=0), items.hi.max(axis=0), domain)
    w = (domain.hi - domain.lo) / np.array(parts)
    return skew(items, domain.lo + np.array(first) * w, domain.lo + (np.array(last) + 1) * w, domain)


def _union(a: Segment, b: Segment) -> tuple | None:
    """Grid box of both, if it is a box: they share a whole face."""
    differ = [k for k in range(len(a.first)) if (a.first[k], a.last[k]) != (b.first[k], b.last[k])]
    if len(differ) != 1:
        return None
    k = differ[0]
    if a.last[k] + 1 == b.first[k] or b.last[k] + 1 == a.first[k]:
        return tuple(map(min, a.first, b.first)), tuple(map(max, a.last, b.last))
    return None


def join_items(a: Items, b: Items) -> Items:
    return Items(*(np.concatenate((getattr(a, x), getattr(b, x))) for x in ("pos", "lo", "hi", "n")), a.whole, a.g, a.inner)


def merge(segs: list[Segment], domain: Grid, p: int, extent: str = "tight", slack: float = 0.0, strict: bool = False, log: Counter | None = None) -> list[Segment]:
    """Joins neighbours while the union's skew is no more than the sum of theirs, the largest gain first."""
    import heapq

    log = log if log is not None else Counter()
    if not segs:
        return []
    parts = segment_grid(p, segs[0].items.d)
    live = dict(enumerate(segs))
    heap: list = []

    def offer(i: int, j: int) -> None:
        place = _union(live[i], live[j])
        if place is None:
            return
        both = join_items(live[i].items, live[j].items)
        s = _segment_skew(both, *place, parts, domain, extent)
        gain = (1 + slack) * (live[i].skew + live[j].skew) - s
        noise = 1e-9 * (1 + s)  # of floating-point sums
        if gain > noise or gain >= -noise and not strict:
            heapq.heappush(heap, (-gain, min(i, j), max(i, j), s, place))

    starts = sorted(live)
    for a, i in enumerate(starts):
        for j in starts[a + 1 :]:
            offer(i, j)
    after = len(segs)
    while heap:
        _, i, j, s, place = heapq.heappop(heap)
        if i not in live or j not in live:
            continue
        live[after] = Segment(*place, join_items(live[i].items, live[j].items), s)
        del live[i], live[j]
        log["merges"] += 1
        for k in list(live):
            if k != after:
                offer(k, after)
        after += 1
    return sorted(live.values(), key=lambda s: s.first)
