"""Builders of histograms from the bounded summary: box tree, box forest, and the baselines.

Every builder returns rows of the bucket table (``boxes_frame``), of which there are as many as the budget.
The workings of ``min_skew``, ``gen_hist`` and ``hilbert_rtree`` follow the general literature; each
docstring names its simplifications.
"""

from __future__ import annotations

import heapq
import pickle
from collections import Counter
from dataclasses import dataclass
from functools import cached_property, reduce

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import geometry as G
from . import cells
from .kernel import Box, Grid, Items, Options, cells_per_axis, grow, inner_skew, merge, segment_grid, segments, shares_of, skew


@dataclass
class Summary:
    """What one look at the data gives: the domain with the skew grid, and the items."""

    items: Items
    grid: Grid
    d: int

    @cached_property
    def leaves(self) -> Items:
        return self.items.leaves()

    @classmethod
    def of(cls, points: DataFrame, d: int, skew_cells: int = 10_000, fine: int | None = None, exact_limit: int = 0) -> Summary:
        box = cells.bounding_box(points, d).first()
        if not box.freq:
            e = np.zeros((0, d))
            return cls(Items(e, e, e, np.zeros(0, np.int64)), Grid(np.zeros(d), np.zeros(d), 1), d)
        grid = Grid(np.array([box[f"lo{k}"] for k in range(d)]), np.array([box[f"hi{k}"] for k in range(d)]), cells_per_axis(skew_cells, d))
        return cls(cells.summary(points, d, grid, box.freq, fine, exact_limit), grid, d)


def box_tree(s: Summary, budget: int, opt: Options = Options(), count_root: bool = False, log: Counter | None = None) -> list[Box]:
    """One tree over everything; ``count_root``: the root is one of ``budget`` boxes."""
    return grow(s.items, budget - count_root, s.grid, opt, log)


def box_forest(s: Summary, p: int, opt: Options = Options(), extent: str = "tight", slack: float = 0.0, strict: bool = False, count_root: bool = True, log: Counter | None = None) -> list[Box]:
    """A tree per merged segment; what the roots leave of the budget is shared by the segments' skew."""
    log = log if log is not None else Counter()
    if not len(s.items.n):
        return []
    roots = merge(segments(s.items, s.grid, p, extent), s.grid, p, extent, slack, strict, log)
    log["roots"] += len(roots)
    left = max(0, p - len(roots)) if count_root else p
    weights = {"skew": [r.skew if r.items.opened() is r.items else inner_skew(r.items, r.items.lo[0], r.items.hi[0], s.grid) for r in roots], "freq": [r.items.total for r in roots], "equal": [1.0] * len(roots)}[opt.policy]
    out: list[Box] = []
    for r, b in zip(roots, shares_of(weights, left), strict=True):
        base = len(out)
        for x in grow(r.items, b, s.grid, opt, log):
            x.parent = x.parent + base if x.parent >= 0 else -1
            out.append(x)
    return out


def single_box(s: Summary) -> list[Box]:
    return grow(s.items, 0, s.grid, Options())


def equal_width(s: Summary, p: int) -> list[Box]:
    """The grid of at most p equal boxes; empty boxes are left out."""
    parts = np.array(segment_grid(p, s.d))
    if not len(s.items.n):
        return []
    w = (s.grid.hi - s.grid.lo) / parts
    return [Box(s.grid.lo + np.array(g.first) * w, s.grid.lo + (np.array(g.first) + 1) * w, g.items.total, -1, 0) for g in segments(s.items, s.grid, p)]


def equal_width_frame(points: DataFrame, d: int, p: int) -> DataFrame:
    """The same from all points, counted exactly in one aggregation: (bucket_id, lo*, hi*, freq, volume).
    Without points there are no boxes."""
    box = cells.bounding_box(points, d).first()
    parts = segment_grid(p, d)
    lo, hi = ([float(box[f"{side}{k}"] or 0.0) for k in range(d)] for side in ("lo", "hi"))
    w = [(hi[k] - lo[k]) / parts[k] for k in range(d)]
    keys = [cells.cell_number(F.col(f"x{k}"), lo[k], hi[k], parts[k]).alias(f"c{k}") for k in range(d)]
    x = points.groupBy(*keys).agg(F.count("*").alias("freq"))
    number = F.lit(0)
    for k in range(d):
        number = number * parts[k] + F.col(f"c{k}")
        x = x.withColumn(f"lo{k}", F.lit(lo[k]) + F.col(f"c{k}") * F.lit(w[k])).withColumn(f"hi{k}", F.lit(lo[k]) + (F.col(f"c{k}") + 1) * F.lit(w[k]))
    return x.withColumn("bucket_id", number.cast("int")).select("bucket_id", *[f"{s}{k}" for k in range(d) for s in ("lo", "hi")], "freq", G.volume(d).alias("volume"))


def sampling(points: DataFrame, queries: DataFrame, d: int, keep: int, of: int, key) -> DataFrame:
    """(hist_id, qid, est): counts on the rows whose key falls in ``keep`` of ``of`` classes, scaled up."""
    rows = points.where(F.pmod(key, F.lit(of)) < keep)
    j = rows.alias("p").join(F.broadcast(queries.alias("q")), G.holds(d, "q", "p")).groupBy("q.qid").agg(F.count("*").alias("c"))
    got = queries.select("qid").join(j, "qid", "left")
    return got.select(F.lit("sampling").alias("hist_id"), "qid", (F.coalesce("c", F.lit(0)) * F.lit(of / keep)).alias("est"))


def _dense(s: Summary, g: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Counts in a full array of ``g`` cells per axis, with the corner and the sides of a cell."""
    grid = Grid(s.grid.lo, s.grid.hi, g)
    a = np.zeros((g,) * s.d)
    if len(s.items.n):
        np.add.at(a, tuple(grid.cell((s.leaves.lo + s.leaves.hi) / 2).T), s.leaves.n)
    return a, s.grid.lo, (s.grid.hi - s.grid.lo) / g


def _split(a: np.ndarray, starts: list[tuple], p: int) -> list[tuple]:
    """Cuts index boxes of an array of counts, best cut first, until there are p or all boxes are uniform.

    A box whose marginals show no gain but whose cells differ is cut in the middle of its longest axis, after
    all boxes with a gain and by its error, so that a balanced box does not end the search.
    """

    def best(first: tuple, last: tuple):
        view = a[tuple(slice(i, j) for i, j in zip(first, last, strict=True))]
        whole = view.sum() ** 2 / view.size
        top = (0.0, 0.0, None, None)
        for k in range(view.ndim):
            if view.shape[k] < 2:
                continue
            m = view.sum(axis=tuple(j for j in range(view.ndim) if j != k))
            left = np.cumsum(m)[:-1]
            size = view.size / view.shape[k] * np.arange(1, view.shape[k])
            gain = left**2 / size + (m.sum() - left) ** 2 / (view.size - size) - whole
            i = int(np.argmax(gain))
            if gain[i] > top[0] + 1e-9:
                top = (float(gain[i]), 0.0, k, first[k] + i + 1)
        if top[2] is None and view.size > 1 and view.max() > view.min():
            k = int(np.argmax(view.shape))
            top = (0.0, float((view**2).sum() - whole), k, first[k] + view.shape[k] // 2)
        return top

    heap, leaves, after = [], [], 0
    for part in starts:
        b = best(*part)
        heapq.heappush(heap, (-b[0], -b[1], after, part, b[2:]))
        after += 1
    while heap and len(leaves) + len(heap) < p:
        *_, (first, last), (k, at) = heapq.heappop(heap)
        if k is None:
            leaves.append((first, last))
            continue
        for part in ((first, (*last[:k], at, *last[k + 1 :])), ((*first[:k], at, *first[k + 1 :]), last)):
            b = best(*part)
            heapq.heappush(heap, (-b[0], -b[1], after, part, b[2:]))
            after += 1
    return leaves + [x[3] for x in heap]


def _index_boxes(a: np.ndarray, lo: np.ndarray, w: np.ndarray, parts: list[tuple]) -> list[Box]:
    out = [Box(lo + np.array(f) * w, lo + np.array(e) * w, int(a[tuple(slice(i, j) for i, j in zip(f, e, strict=True))].sum()), -1, 0) for f, e in parts]
    return sorted(out, key=lambda b: tuple(b.lo))


def min_skew(s: Summary, p: int, count: int = 10_000) -> list[Box]:
    """Greedy binary splits: cut the box and place that lower the sum of squared errors of cell counts most.

    Simplification: for each box the best cut is sought on the marginal of every axis, with the exact
    variance of the whole cells on both sides (sums and sums of squares), no progressive refinement.
    """
    if not len(s.items.n):
        return []
    a, lo, w = _dense(s, cells_per_axis(count, s.d))
    return _index_boxes(a, lo, w, _split(a, [((0,) * s.d, a.shape)], p))


def refined_min_skew(s: Summary, p: int, count: int = 10_000, refinements: int = 2) -> list[Box]:
    """Progressive refinement: an equal part of the boxes is cut on a coarse grid, then its cells are halved
    and the boxes of the step before are cut on."""
    if not len(s.items.n):
        return []
    coarse = max(1, cells_per_axis(count, s.d) >> refinements)
    parts = [((0,) * s.d, (coarse,) * s.d)]
    for r in range(refinements + 1):
        if r:
            parts = [(tuple(2 * i for i in f), tuple(2 * i for i in e)) for f, e in parts]
        a, lo, w = _dense(s, coarse << r)
        parts = _split(a, parts, max(1, p * (r + 1) // (refinements + 1)))
    return _index_boxes(a, lo, w, parts)


def gen_hist(s: Summary, p: int, count: int = 10_000, per_round: int | None = None) -> list[Box]:
    """Overlapping buckets: dense cells of ever coarser grids hold the excess over their neighbours' mean.

    Simplifications: removed points are weights of cells (the expectation of a random deletion), the grid
    coarsens by a factor of two in volume, and about equal numbers of buckets are taken per round. The rest
    is a bucket over the whole space. Counts are rounded by largest remainder, so they sum to all points.
    """
    if not len(s.items.n):
        return []
    a, lo, w = _dense(s, cells_per_axis(count, s.d))
    hi = s.grid.hi
    g, out = a.shape[0], []
    rounds = max(1, int(np.log2(max(a.size, 2))) - 2)
    per = per_round or max(1, -(-(p - 1) // rounds))
    fine = a.copy()
    while len(out) < p - 1 and g >= 1:
        edges = [np.floor(np.arange(fine.shape[0]) * g / fine.shape[0]).astype(int)] * s.d
        coarse = np.zeros((g,) * s.d)
        np.add.at(coarse, np.ix_(*edges), fine)
        if g == 1:
            break
        sums, seen = np.zeros_like(coarse), np.zeros_like(coarse)
        for shift in np.ndindex((3,) * s.d):
            if all(x == 1 for x in shift):
                continue
            src = tuple(slice(max(0, x - 1), g + min(0, x - 1)) for x in shift)
            dst = tuple(slice(max(0, 1 - x), g + min(0, 1 - x)) for x in shift)
            sums[dst] += coarse[src]
            seen[dst] += 1
        excess = coarse - sums / np.maximum(seen, 1)
        order = np.lexsort((np.arange(excess.size), -excess.ravel()))[: min(per, p - 1 - len(out))]
        for flat in order:
            if excess.ravel()[flat] <= 0.5:
                break
            at = np.unravel_index(flat, coarse.shape)
            take = excess[at]
            members = np.ix_(*[np.flatnonzero(edges[k] == at[k]) for k in range(s.d)])
            first, last = [m.min() for m in members], [m.max() + 1 for m in members]
            out.append((lo + np.array(first) * w, lo + np.array(last) * w, float(take)))
            fine[members] *= 1 - take / coarse[at]
        g = max(1, min(g - 1, int(np.floor(g * 2 ** (-1 / s.d)))))
    out.append((lo, hi, float(fine.sum())))
    counts = [x[2] for x in out]
    whole = shares_of(counts, s.items.total)
    return [Box(a0, b0, n, -1, 0) for (a0, b0, _), n in zip(out, whole, strict=True)]


def hilbert_index(c: np.ndarray, bits: int) -> np.ndarray:
    """Position of integer places on the Hilbert curve (transpose form, any number of axes)."""
    x = c.astype(np.int64).T.copy()
    d = len(x)
    q = 1 << (bits - 1)
    while q > 1:
        low = q - 1
        for i in range(d):
            on = (x[i] & q) > 0
            x[0] = np.where(on, x[0] ^ low, x[0])
            t = np.where(on, 0, (x[0] ^ x[i]) & low)
            x[0] ^= t
            x[i] ^= t
        q >>= 1
    for i in range(1, d):
        x[i] ^= x[i - 1]
    t = np.zeros_like(x[0])
    q = 1 << (bits - 1)
    while q > 1:
        t = np.where((x[d - 1] & q) > 0, t ^ (q - 1), t)
        q >>= 1
    x ^= t
    key = np.zeros_like(x[0])
    for b in range(bits - 1, -1, -1):
        for i in range(d):
            key = key << 1 | (x[i] >> b) & 1
    return key


def hilbert_rtree(s: Summary, p: int, leaves: int | None = None, window: int = 4, grouping: str = "uniform") -> list[Box]:
    """Items in Hilbert order are packed into leaves of equal counts; runs of leaves become p boxes.

    ``uniform``: among the next ``window`` lengths of a run the one is taken whose points are most
    uniform (least skew per point), as long as enough leaves are left. ``equal``: runs of equal length.
    Simplification: the choice looks ahead over a fixed window; leaves are the packed lowest level only.
    """
    if not len(s.items.n) or p < 1:
        return []
    bits = 10 if s.d == 2 else 7
    grid = Grid(s.grid.lo, s.grid.hi, 1 << bits)
    key = hilbert_index(grid.cell((s.leaves.lo + s.leaves.hi) / 2), bits)
    order = np.lexsort([*s.leaves.lo.T, key])
    n = leaves or min(len(order), 4 * p)
    cum = np.cumsum(s.leaves.n[order])
    leaf = np.minimum((cum - 1) * n // cum[-1], n - 1)
    cuts = np.concatenate(([0], np.flatnonzero(np.diff(leaf)) + 1, [len(order)]))
    n_leaves = len(cuts) - 1
    out, at = [], 0
    while at < n_leaves:
        boxes_left = p - len(out)
        if boxes_left == 1:
            run = n_leaves - at
        else:
            mean = -(-(n_leaves - at) // boxes_left)
            options = [mean] if grouping == "equal" else range(max(1, mean - window // 2), mean + window // 2 + 1)
            best = (np.inf, mean)
            for r in options:
                if at + r > n_leaves:
                    continue
                part = s.leaves.take(order[cuts[at] : cuts[at + r]])
                score = skew(part, part.lo.min(axis=0), part.hi.max(axis=0), s.grid) / part.total
                best = min(best, (score, r))
            run = best[1]
        part = s.leaves.take(order[cuts[at] : cuts[min(at + run, n_leaves)]])
        out.append(Box(part.lo.min(axis=0), part.hi.max(axis=0), part.total, -1, 0))
        at += run
    return out


BUILDERS = {
    "box_forest": box_forest,
    "box_tree": lambda s, p: box_tree(s, p, count_root=True),
    "min_skew": min_skew,
    "gen_hist": gen_hist,
    "hilbert_rtree": hilbert_rtree,
    "equal_width": equal_width,
    "single_box": lambda s, p: single_box(s),
}


def _plain(boxes: list[Box]) -> list[tuple]:
    return [(b.lo, b.hi, int(b.n), int(b.parent), int(b.depth), float(b.skew)) for b in boxes]


def built(spark: SparkSession, s: Summary | KeptSummary, jobs: dict) -> dict:
    """{name: boxes} of ``jobs``, functions of the summary, in tasks, as all of them take minutes in one process.

    A kept summary goes from executor to executor, once to a task of several jobs. One in memory is broadcast.
    """
    names = list(jobs)
    if isinstance(s, KeptSummary):
        done = s.run([jobs[n] for n in names])
    else:
        sc = spark.sparkContext
        shared = sc.broadcast((s.items.plain(), vars(s.grid), s.d))

        def run(i):
            items, grid, d = shared.value
            return i, _plain(jobs[names[i]](Summary(Items.of_plain(items), Grid(**grid), d)))

        done = dict(sc.parallelize(range(len(names)), max(1, len(names))).map(run).collect())
        shared.unpersist()
    return {n: [Box(*b) for b in done[i]] for i, n in enumerate(names)}


@dataclass
class KeptSummary:
    """A summary whose cells stay on the executors: the driver knows the domain and the number of points."""

    tables: list[DataFrame]
    n: int
    grid: Grid
    d: int

    @classmethod
    def of(cls, points: DataFrame, d: int, skew_cells: int = 10_000) -> KeptSummary:
        box = cells.bounding_box(points, d).first()
        if not box.freq:
            return cls([], 0, Grid(np.zeros(d), np.zeros(d), 1), d)
        grid = Grid(np.array([box[f"lo{k}"] for k in range(d)]), np.array([box[f"hi{k}"] for k in range(d)]), cells_per_axis(skew_cells, d))
        return cls(cells.kept(points, d, grid, box.freq), box.freq, grid, d)

    def run(self, jobs: list) -> dict:
        """{number of a job: plain boxes}."""
        d, n, grid = self.d, self.n, vars(self.grid)
        if not n:
            e = np.zeros((0, d))
            empty = Summary(Items(e, e, e, np.zeros(0, np.int64)), self.grid, d)
            return {i: _plain(job(empty)) for i, job in enumerate(jobs)}
        depth = len(self.tables)
        slots = min(len(jobs), self.tables[0].sparkSession.sparkContext.defaultParallelism)
        every = reduce(DataFrame.unionByName, [t.withColumn("level", F.lit(i)) for i, t in enumerate(self.tables)])
        dealt = every.withColumn("slot", F.explode(F.sequence(F.lit(0), F.lit(slots - 1)))).repartitionById(slots, "slot")

        def work(batches):
            import pyarrow as pa

            held = list(batches)
            if not held:
                return
            t = pa.Table.from_batches(held).to_pandas()
            held.clear()
            for slot, mine in t.groupby("slot"):
                s = Summary(cells.assembled([mine[mine.level == i] for i in range(depth)], d, n), Grid(**grid), d)
                for i, job in enumerate(jobs):
                    if (i + i // slots) % slots == slot:  # not all of one budget together
                        yield pa.RecordBatch.from_arrays([pa.array([i], pa.int32()), pa.array([pickle.dumps(_plain(job(s)))], pa.binary())], ["job", "boxes"])

        got = {r.job: pickle.loads(r.boxes) for r in dealt.mapInArrow(work, "job int, boxes binary").collect()}
        for t in self.tables:
            t.unpersist()
        return got


def schema(d: int) -> str:
    sides = ", ".join(f"lo{k} double, hi{k} double" for k in range(d))
    return f"hist_id string, bucket_id int, parent_id int, root_id int, depth int, is_leaf boolean, {sides}, freq long, volume double, own_freq long, own_volume double, density_step double, mass double, degenerate boolean, skew double"


def rows_of(name: str, boxes: list[Box], d: int) -> list[tuple]:
    """Bucket rows with own measures and the two coefficients of the flattened estimate.

    estimate = sum over boxes of density_step * volume(box and query) + mass * share(box in query). A box's
    own density counts on it and is taken back on its children. Where no volume is left to a box, its own
    count is spread over all of it; a box without volume carries it as mass.
    """
    n, out = len(boxes), []
    volume = [float(np.prod(b.hi - b.lo)) for b in boxes]
    own, own_volume, root, leaf = [b.n for b in boxes], list(volume), list(range(n)), [True] * n
    for i, b in enumerate(boxes):
        if b.parent >= 0:
            own[b.parent] -= b.n
            own_volume[b.parent] -= volume[i]
            root[i], leaf[b.parent] = root[b.parent], False
    step, mass, back = [0.0] * n, [0.0] * n, [0.0] * n
    for i in range(n):
        if volume[i] == 0:
            mass[i] = float(own[i])
        elif own_volume[i] <= 1e-12 * volume[i]:
            step[i] = own[i] / volume[i]
        else:
            step[i] = back[i] = own[i] / own_volume[i]
    for i, b in enumerate(boxes):
        down = back[b.parent] if b.parent >= 0 and volume[i] > 0 else 0.0
        sides = [float(x) for k in range(d) for x in (b.lo[k], b.hi[k])]
        out.append((name, i, b.parent if b.parent >= 0 else None, root[i], b.depth, leaf[i], *sides, int(b.n), volume[i], int(own[i]), max(own_volume[i], 0.0), step[i] - down, mass[i], volume[i] == 0, float(b.skew)))
    return out


def boxes_frame(spark: SparkSession, histograms: dict[str, list[Box]], d: int) -> DataFrame:
    """The bucket table of one or more histograms; as many rows as boxes."""
    rows = [r for name, boxes in histograms.items() for r in rows_of(name, boxes, d)]
    return spark.createDataFrame(rows, schema(d))
