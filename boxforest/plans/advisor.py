"""Uses of the estimates: selectivity, join sides, balanced partitions, top-k around a point, skylines."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import estimate


class Histogram:
    """A bucket table in memory (at most some thousand rows) for planning."""

    def __init__(self, buckets: DataFrame, d: int):
        self.rows, self.d = [r.asDict() for r in buckets.collect()], d
        self.total = sum(r["freq"] for r in self.rows if r["parent_id"] is None)

    def rows_in(self, lo: list[float], hi: list[float]) -> float:
        return max(0.0, estimate.bottom_up(self.rows, lo, hi)[0])

    def selectivity(self, lo: list[float], hi: list[float]) -> float:
        return self.rows_in(lo, hi) / self.total if self.total else 0.0

    def domain(self) -> tuple[list[float], list[float]]:
        return [min(r[f"lo{k}"] for r in self.rows) for k in range(self.d)], [max(r[f"hi{k}"] for r in self.rows) for k in range(self.d)]


def hint(df: DataFrame, est_rows: float, row_bytes: int, threshold: int = 10 << 20) -> DataFrame:
    """Marks a filtered side for broadcast if its estimated size is below the threshold."""
    return F.broadcast(df) if est_rows * row_bytes <= threshold else df


def join_order(sides: list[tuple[str, float]]) -> list[str]:
    """Names of the inputs, the smallest estimate first."""
    return [n for n, _ in sorted(sides, key=lambda s: (s[1], s[0]))]


def balanced_cuts(h: Histogram, n: int, axis: int = 0, steps: int = 40) -> list[float]:
    """n - 1 places on an axis that cut the estimated count into equal parts; from the histogram alone."""
    lo, hi = h.domain()
    cuts = []
    for i in range(1, n):
        a, b = lo[axis], hi[axis]
        for _ in range(steps):
            m = (a + b) / 2
            up = list(hi)
            up[axis] = m
            a, b = (m, b) if h.rows_in(lo, up) < h.total * i / n else (a, m)
        cuts.append((a + b) / 2)
    return cuts


def balanced(points: DataFrame, h: Histogram, n: int, axis: int = 0) -> DataFrame:
    """The points with their part's number, spread by it: nearly equal tasks without a sampling pass."""
    part = F.lit(0)
    for c in balanced_cuts(h, n, axis):
        part = part + (F.col(f"x{axis}") >= c).cast("int")
    return points.withColumn("part", part).repartition(n, "part")


def top_k(points: DataFrame, h: Histogram, target: list[float], k: int) -> DataFrame:
    """The k points nearest to the target (Euclidean): an estimated box first, exact distances inside it, wider
    boxes until the k-th distance fits into the box."""
    lo, hi = h.domain()
    reach = max(b - a for a, b in zip(lo, hi, strict=True)) or 1.0
    side = reach
    for _ in range(60):
        if h.rows_in([t - side / 2 for t in target], [t + side / 2 for t in target]) < 2 * k:
            break
        side /= 2
    side *= 2
    dist = sum(((F.col(f"x{i}") - t) * (F.col(f"x{i}") - t) for i, t in enumerate(target)), F.lit(0.0))
    order = ["dist", *[f"x{i}" for i in range(h.d)]]
    while True:
        inside = F.lit(True)
        for i, t in enumerate(target):
            inside = inside & F.col(f"x{i}").between(t - side / 2, t + side / 2)
        got = points.where(inside).withColumn("dist", F.sqrt(dist)).orderBy(*order).limit(k)
        rows = got.select("dist").collect()  # k rows
        far = max(reach, *(abs(t - x) for t, x in zip(target, [*lo, *hi][: h.d], strict=True)))
        if len(rows) == k and rows[-1].dist <= side / 2 or side > 4 * far + 4 * reach:
            return got
        side *= 2


def estimate_dominated(h: Histogram, point: list[float]) -> float:
    """Estimated number of points that are no smaller in any coordinate."""
    return h.rows_in(point, [max(a, b) for a, b in zip(h.domain()[1], point, strict=True)])


def skyline(points: DataFrame, d: int) -> DataFrame:
    """Points that no other point dominates (smaller is better): local skylines first, then an anti join."""

    def local(batches):
        import numpy as np
        import pandas as pd

        best = np.zeros((0, d))
        for t in batches:
            x = np.unique(np.concatenate((best, t.to_numpy(float))), axis=0)
            keep: list = []
            for row in x:  # in ascending order of the first coordinate: only earlier ones can dominate
                if not any((k <= row).all() and (k < row).any() for k in keep):
                    keep.append(row)
            best = np.array(keep).reshape(-1, d)
        yield pd.DataFrame(best, columns=[f"x{k}" for k in range(d)])

    s = points.select(*[f"x{k}" for k in range(d)]).mapInPandas(local, ", ".join(f"x{k} double" for k in range(d))).distinct()
    a, b = s.alias("a"), s.alias("b")
    weak, strict = F.lit(True), F.lit(False)
    for k in range(d):
        weak, strict = weak & (F.col(f"b.x{k}") <= F.col(f"a.x{k}")), strict | (F.col(f"b.x{k}") < F.col(f"a.x{k}"))
    return a.join(b, weak & strict, "left_anti")


def union_estimate(h: Histogram, one: tuple, two: tuple) -> float:
    """Rows in either of two boxes (inclusion and exclusion)."""
    lo, hi = [max(a, b) for a, b in zip(one[0], two[0], strict=True)], [min(a, b) for a, b in zip(one[1], two[1], strict=True)]
    both = h.rows_in(lo, hi) if all(a <= b for a, b in zip(lo, hi, strict=True)) else 0.0
    return h.rows_in(*one) + h.rows_in(*two) - both


def volume_share(lo: list[float], hi: list[float], h: Histogram) -> float:
    a, b = h.domain()
    return math.prod((y - x) / (q - p) for x, y, p, q in zip(lo, hi, a, b, strict=True) if q > p)
