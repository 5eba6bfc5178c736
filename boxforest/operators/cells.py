"""The cell table: counts and extreme coordinates per cell of an equal-width grid; one scan of the points.

It is the bounded summary from which every histogram is built: at most ``g**d`` rows, whatever the number
of points. Partial aggregation collapses a hot cell inside every task. A crowded cell (over ``1/CROWDED`` of
all points, and not all equal) is cut again by a grid over its own points, level by level, so the resolution
follows the data: an outlier or a dense cluster does not hide what is inside a cell.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .kernel import Grid, Items

#: Cells per axis of the summary, and of the grid inside a crowded cell, by number of dimensions.
FINE = {1: 65536, 2: 1024, 3: 96}
INNER = {1: 256, 2: 16, 3: 6}
#: A cell with over one in so many points is crowded: there are fewer such cells than this on a level.
CROWDED = 4096


def bounding_box(points: DataFrame, d: int) -> DataFrame:
    """One row: lo0, hi0, ..., freq."""
    return points.agg(*[f(F.col(f"x{k}")).alias(f"{n}{k}") for k in range(d) for f, n in ((F.min, "lo"), (F.max, "hi"))], F.count("*").alias("freq"))


def domain(points: DataFrame, d: int, g: int) -> Grid | None:
    r = bounding_box(points, d).first()
    if not r.freq:
        return None
    return Grid(np.array([r[f"lo{k}"] for k in range(d)]), np.array([r[f"hi{k}"] for k in range(d)]), g)


def inner_number(x: Column, lo: Column, hi: Column, g: int) -> Column:
    """Cell number inside a crowded cell whose points span ``lo`` to ``hi``."""
    return F.when(hi > lo, F.greatest(F.lit(0), F.least(F.lit(g - 1), F.floor((x - lo) / (hi - lo) * F.lit(float(g)))))).otherwise(0).cast("int")


def cell_number(x: Column, lo: float, hi: float, g: int) -> Column:
    side = hi - lo if hi > lo else 1.0
    return F.greatest(F.lit(0), F.least(F.lit(g - 1), F.floor((x - F.lit(float(lo))) / F.lit(float(side)) * F.lit(float(g))))).cast("int")


def cell_table(points: DataFrame, d: int, grid: Grid, keep: list[str] = ()) -> DataFrame:
    """(keep..., c0.., cnt, mn0, mx0, ..) of the occupied cells."""
    keys = [cell_number(F.col(f"x{k}"), grid.lo[k], grid.hi[k], grid.g).alias(f"c{k}") for k in range(d)]
    return points.groupBy(*keep, *keys).agg(F.count("*").alias("cnt"), *[f(F.col(f"x{k}")).alias(f"{n}{k}") for k in range(d) for f, n in ((F.min, "mn"), (F.max, "mx"))])


def to_items(t, d: int, g: int = 0, inner: dict | None = None) -> Items:
    """Items of a cell table in memory (an Arrow table or a pandas frame)."""
    col = lambda n: np.asarray(t[n].to_numpy() if hasattr(t[n], "to_numpy") else t[n])
    stack = lambda n: np.stack([col(f"{n}{k}") for k in range(d)], axis=1).astype(float)
    return Items.cells(stack("c"), stack("mn"), stack("mx"), col("cnt"), g, inner)


def _crowded(t, d: int, n: int):
    """The crowded ones of the cells ``t`` (a pandas frame), in the order of their numbers."""
    wide = np.any([t[f"mx{k}"] > t[f"mn{k}"] for k in range(d)], axis=0)
    return t[wide & (t.cnt > max(1, n // CROWDED)).to_numpy()].sort_values(["cell", *(f"c{k}" for k in range(d))]).reset_index(drop=True)


def _levels(points: DataFrame, d: int, grid: Grid, fine: int | None, look):
    """The cell table of each level, one scan a level. ``look``: takes the table's frame and gives its crowded cells."""
    g, cs = fine or FINE[d], [f"c{k}" for k in range(d)]
    keys = [cell_number(F.col(f"x{k}"), grid.lo[k], grid.hi[k], g).alias(f"c{k}") for k in range(d)]
    rows = points.select(*[f"x{k}" for k in range(d)], F.lit(0).alias("cell"), *keys)
    ends = [f(F.col(f"x{k}")).alias(f"{m}{k}") for k in range(d) for f, m in ((F.min, "mn"), (F.max, "mx"))]
    while True:
        crowded = look(rows.groupBy("cell", *cs).agg(F.count("*").alias("cnt"), *ends))
        if fine or not len(crowded):
            return
        spans = [f"{m}{k}" for k in range(d) for m in ("mn", "mx")]
        known = points.sparkSession.createDataFrame([(i, int(r.cell), *(int(r[c]) for c in cs), *(float(r[x]) for x in spans)) for i, r in crowded.iterrows()], ", ".join(["inner int, cell int", *(f"{c} int" for c in cs), *(f"{x} double" for x in spans)]))
        at = [inner_number(F.col(f"x{k}"), F.col(f"mn{k}"), F.col(f"mx{k}"), INNER[d]).alias(f"c{k}") for k in range(d)]
        rows = rows.join(F.broadcast(known), ["cell", *cs]).select(*[f"x{k}" for k in range(d)], F.col("inner").alias("cell"), *at)


def assembled(levels: list, d: int, n: int, fine: int | None = None) -> Items:
    """Items of the levels' cell tables (pandas frames), the deepest level first inside its crowded cells."""
    cs = [f"c{k}" for k in range(d)]
    below: dict[int, Items] = {}
    for level in range(len(levels) - 1, -1, -1):
        own: dict[int, dict] = {}
        if below:
            for i, r in enumerate(_crowded(levels[level], d, n)[["cell", *cs]].itertuples(index=False)):
                own.setdefault(int(r[0]), {})[tuple(map(int, r[1:]))] = below[i]
        below = {int(c): to_items(part, d, INNER[d] if level else fine or FINE[d], own.get(int(c))) for c, part in levels[level].groupby("cell")}
    return below[0]


def summary(points: DataFrame, d: int, grid: Grid, n: int, fine: int | None = None, exact_limit: int = 0) -> Items:
    """The fine cell table with the grids of its crowded cells, one scan a level; all points up to ``exact_limit``."""
    if n <= exact_limit:
        t = points.toArrow()
        return Items.points(np.stack([t[f"x{k}"].to_numpy() for k in range(d)], axis=1) if len(t) else np.zeros((0, d)))
    levels = []

    def look(table: DataFrame):
        levels.append(table.toArrow().to_pandas())  # toPandas makes a Python object of each value
        return _crowded(levels[-1], d, n)

    _levels(points, d, grid, fine, look)
    return assembled(levels, d, n, fine)


def kept(points: DataFrame, d: int, grid: Grid, n: int) -> list[DataFrame]:
    """The tables of ``summary``, level by level, kept on the executors' disks: of the cells only the crowded ones,
    under ``CROWDED`` a level, come to the driver."""
    tables: list[DataFrame] = []
    wide = reduce(Column.__or__, [F.col(f"mx{k}") > F.col(f"mn{k}") for k in range(d)])

    def look(table: DataFrame):
        tables.append(table.persist(StorageLevel.DISK_ONLY))
        return _crowded(tables[-1].where(wide & (F.col("cnt") > max(1, n // CROWDED))).toArrow().to_pandas(), d, n)

    _levels(points, d, grid, None, look)
    return tables
