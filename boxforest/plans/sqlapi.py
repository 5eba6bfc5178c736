"""The engine from SQL: views, a SQL function per histogram, table functions."""

from __future__ import annotations

import re

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from ..operators import estimate
from ..operators.kernel import Grid, Items, sweep


def register_estimate(spark: SparkSession, name: str, buckets: DataFrame, d: int) -> None:
    """``name(lo0, hi0, lo1, hi1, ..)``: the estimate as a SQL function whose body is one expression."""
    if not re.fullmatch(r"[a-z_][a-z0-9_]*", name):
        raise ValueError(f"not a function name: {name}")
    rows = [r.asDict() for r in buckets.collect()]
    args = ", ".join(f"lo{k} DOUBLE, hi{k} DOUBLE" for k in range(d))
    body = estimate.as_sql(rows, d, [f"lo{k}" for k in range(d)], [f"hi{k}" for k in range(d)])
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS DOUBLE RETURN {body}")


#: Up to so many points a partition is swept point by point; the sweep is quadratic. Larger ones are swept on
#: the cells of a grid over their points, as ``detect.cell_sweep`` does: all points count, and counts are exact.
POINTWISE = 5_000


def _items(x: np.ndarray, g: int = 1024) -> Items:
    if len(x) <= POINTWISE:
        return Items.points(x)
    c = Grid(x.min(axis=0), x.max(axis=0), g).cell(x)
    _, first, of = np.unique(c @ (g ** np.arange(x.shape[1])), return_index=True, return_inverse=True)
    lo, hi = np.full((len(first), x.shape[1]), np.inf), np.full((len(first), x.shape[1]), -np.inf)
    np.minimum.at(lo, of, x)
    np.maximum.at(hi, of, x)
    return Items.cells(c[first], lo, hi, np.bincount(of))


class _HotRegions:
    """hot_regions(TABLE(points) [PARTITION BY ..], s, f): the regions of each partition's points (x0, x1)."""

    def __init__(self):
        from array import array

        self.x, self.s, self.f = array("d"), 2.0, 2.0

    def eval(self, row, s: float, f: float):
        x, y = row["x0"], row["x1"]
        if x is not None and y is not None:
            self.x.append(x)
            self.x.append(y)
        self.s, self.f = s, f

    def terminate(self):
        x = np.frombuffer(self.x, float).reshape(-1, 2) if self.x else np.zeros((0, 2))
        x = x[np.isfinite(x).all(axis=1)]
        if len(x):
            for i, b in enumerate(sweep(_items(x), float(self.s), float(self.f))):
                yield i, float(b.lo[0]), float(b.hi[0]), float(b.lo[1]), float(b.hi[1]), int(b.n)


def register(spark: SparkSession) -> None:
    fn = udtf(_HotRegions, returnType="region_id int, lo0 double, hi0 double, lo1 double, hi1 double, freq long")
    spark.udtf.register("hot_regions", fn)
