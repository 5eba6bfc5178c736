"""Detection of hot regions on point tables.

``sweep`` runs the kernel once per group of a table (boxes of one level at once); ``cell_sweep`` first
reduces each group to the cells of a local grid, which bounds a group whatever its number of points. The
rest are the method's parts as relational operators: projected frequencies, the two window tests, and the
exhaustive search.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .cells import cell_number, cell_table
from .kernel import Grid, Items, Options, cells_per_axis, grow, sweep as sweep_items
from .histograms import rows_of, schema


def _region_schema(d: int) -> str:
    return "box_id long, region_id int, " + ", ".join(f"lo{k} double, hi{k} double" for k in range(d)) + ", freq long"


def sweep(points: DataFrame, d: int, s: float, f: float, group: str = "box_id", **options) -> DataFrame:
    """(box_id, region_id, lo*, hi*, freq) of every group's hot regions; a group is one task's work, so
    groups should be bounded (see ``cell_sweep``)."""
    if not s > 1 or s < f:
        raise ValueError("the size divisor must be over 1 and no less than the frequency divisor")

    def run(t):
        items = Items.points(t[[f"x{k}" for k in range(d)]].to_numpy())
        return _regions(int(t[group].iloc[0]), sweep_items(items, s, f, **options), d)

    return points.groupBy(group).applyInPandas(run, _region_schema(d))


def _regions(box_id: int, found: list, d: int):
    import pandas as pd

    rows = [(box_id, i, *[float(v) for k in range(d) for v in (b.lo[k], b.hi[k])], int(b.n)) for i, b in enumerate(found)]
    return pd.DataFrame(rows, columns=["box_id", "region_id", *[f"{n}{k}" for k in range(d) for n in ("lo", "hi")], "freq"])


def cell_sweep(points: DataFrame, d: int, s: float, f: float, domain: Grid, g: int = 1024, group: str = "box_id", **options) -> DataFrame:
    """The same on whole cells of a grid: counts are exact, windows are unions of cells."""
    table = cell_table(points, d, Grid(domain.lo, domain.hi, g), [group])

    def run(t):
        stack = lambda n: np.stack([t[f"{n}{k}"].to_numpy() for k in range(d)], axis=1).astype(float)
        return _regions(int(t[group].iloc[0]), sweep_items(Items.cells(stack("c"), stack("mn"), stack("mx"), t["cnt"].to_numpy()), s, f, **options), d)

    return table.groupBy(group).applyInPandas(run, _region_schema(d))


def grow_trees(points: DataFrame, d: int, domain: Grid, budgets: dict[int, int], skew_cells: int = 10_000, local: int | None = None, group: str = "root_id", opt: Options = Options(), name: str = "box_forest") -> DataFrame:
    """A tree per group of points, all at once: points are reduced to ``local`` cells per axis of the domain
    (all distinct points if None), then one task grows a group's tree. Bucket ids are per group."""
    grid = Grid(domain.lo, domain.hi, cells_per_axis(skew_cells, d))
    if local:
        table = cell_table(points, d, Grid(domain.lo, domain.hi, local), [group])
    else:
        table = points.groupBy(group, *[f"x{k}" for k in range(d)]).agg(F.count("*").alias("cnt"))

    def run(t):
        import pandas as pd

        root = int(t[group].iloc[0])
        stack = lambda n: np.stack([t[f"{n}{k}"].to_numpy() for k in range(d)], axis=1).astype(float)
        items = Items.cells(stack("c"), stack("mn"), stack("mx"), t["cnt"].to_numpy()) if local else Items.points(stack("x"), t["cnt"].to_numpy())
        rows = rows_of(name, grow(items, budgets.get(root, 0), grid, opt), d)
        out = pd.DataFrame(rows, columns=[c.split()[0] for c in schema(d).split(", ")])
        out["root_id"] = root
        return out

    return table.groupBy(group).applyInPandas(run, schema(d))


#: Stretches of an axis whose running counts are made apart.
PARTS = 1024


def window_width(points: DataFrame, k: int, d: int, s: float) -> float:
    r = points.agg(F.min(f"x{k}").alias("lo"), F.max(f"x{k}").alias("hi")).first()
    return float(r.hi - r.lo) * s ** (-1 / d) if r.lo is not None else 0.0  # no points


def projected_frequency(points: DataFrame, axis: int, width: float, group: str | None = None) -> DataFrame:
    """(anchor, n): for every coordinate, how many points lie within ``width`` above it on the axis.

    Distinct coordinates with counts are windowed, not points. A running count over coordinates and window
    ends together gives the points up to either, so the work is linear in the coordinates whatever the width;
    it runs apart in ``PARTS`` stretches of the axis, to which the counts of the stretches before are added.
    """
    x = F.col(f"x{axis}")
    keys = [group] if group else []
    counts = points.groupBy(*keys, x.alias("anchor")).agg(F.count("*").alias("m"))
    ends = counts.agg(F.min("anchor").alias("lo"), F.max("anchor").alias("hi")).first()
    lo, hi = (0.0, 0.0) if ends.lo is None else (float(ends.lo), float(ends.hi) + width)
    start = counts.select(*keys, "anchor", F.col("anchor").alias("at"), F.lit(0).alias("end"), "m")
    stop = counts.select(*keys, "anchor", (F.col("anchor") + F.lit(float(width))).alias("at"), F.lit(1).alias("end"), F.lit(0).cast("long").alias("m"))
    rows = start.unionByName(stop).withColumn("part", cell_number(F.col("at"), lo, hi, PARTS))
    sums = rows.groupBy(*keys, "part").agg(F.sum("m").alias("s"))
    before = sums.select(*keys, "part", (F.sum("s").over(Window.partitionBy(*keys or [F.lit(0)]).orderBy("part").rowsBetween(Window.unboundedPreceding, 0)) - F.col("s")).alias("before"))
    run = Window.partitionBy(*keys, "part").orderBy("at", "end").rowsBetween(Window.unboundedPreceding, 0)
    upto = rows.withColumn("c", F.sum("m").over(run)).join(before, [*keys, "part"]).withColumn("c", F.col("c") + F.col("before"))
    return upto.groupBy(*keys, "anchor").agg(F.sum(F.when(F.col("end") == 1, F.col("c")).otherwise(F.col("m") - F.col("c"))).alias("n"))


def mpf_survivors(points: DataFrame, d: int, s: float, f: float) -> DataFrame:
    """(axis, anchor, n): anchors whose projected frequency reaches F/f, the necessary condition."""
    total = points.count()
    parts = [projected_frequency(points, k, window_width(points, k, d, s)).where(F.col("n") * f >= total).select(F.lit(k).alias("axis"), "anchor", "n") for k in range(d)]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def rank_test_survivors(points: DataFrame, d: int, s: float, f: float) -> DataFrame:
    """(axis, anchor): the same anchors by position: the point that completes F/f is near enough."""
    total = points.count()
    need = -(-total // int(f)) if float(f).is_integer() else int(np.ceil(total / f))
    parts = []
    for k in range(d):
        width = window_width(points, k, d, s)
        x = F.col(f"x{k}")
        ahead = F.lead(x, max(need - 1, 0)).over(Window.partitionBy(F.lit(0)).orderBy(x))
        near = points.select(x.alias("anchor"), ahead.alias("ahead")).groupBy("anchor").agg(F.min("ahead").alias("ahead"))
        parts.append(near.where(F.col("ahead") <= F.col("anchor") + F.lit(width)).select(F.lit(k).alias("axis"), "anchor"))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def exhaustive(points: DataFrame, d: int, s: float, f: float) -> DataFrame:
    """(lo*, hi*, freq): every window of 1/s of the volume at any x by any y value with at least F/f points.

    The naive search, cubic in the number of points: a check for small sets.
    """
    box = points.agg(*[m(F.col(f"x{k}")).alias(f"{n}{k}") for k in range(d) for m, n in ((F.min, "a"), (F.max, "b"))], F.count("*").alias("n")).first()
    sides = [float(box[f"b{k}"] - box[f"a{k}"]) * s ** (-1 / d) for k in range(d)]
    corners = points.select(F.col("x0").alias("lo0")).distinct()
    for k in range(1, d):
        corners = corners.crossJoin(points.select(F.col(f"x{k}").alias(f"lo{k}")).distinct())
    for k in range(d):
        corners = corners.withColumn(f"hi{k}", F.col(f"lo{k}") + F.lit(sides[k]))
    names = [f"{n}{k}" for k in range(d) for n in ("lo", "hi")]
    inside = F.lit(True)
    for k in range(d):
        inside = inside & F.col(f"x{k}").between(F.col(f"lo{k}"), F.col(f"hi{k}"))
    got = corners.join(F.broadcast(points), inside).groupBy(*names).agg(F.count("*").alias("freq"))
    return got.where(F.col("freq") * f >= box.n)
