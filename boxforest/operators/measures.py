"""Densities, the hot-region test, skew, budget shares and invariants as relational operators."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import geometry as G
from .cells import cell_number
from .kernel import Grid


def density(freq: Column, volume: Column) -> Column:
    return freq / F.nullif(volume, F.lit(0.0))


def relative_density(buckets: DataFrame) -> DataFrame:
    """(hist_id, bucket_id, relative_density) against the parent, the nearest enclosing box."""
    p = buckets.select("hist_id", F.col("bucket_id").alias("parent_id"), F.col("freq").alias("pf"), F.col("volume").alias("pv"))
    j = buckets.join(p, ["hist_id", "parent_id"])
    return j.select("hist_id", "bucket_id", (density(F.col("freq"), F.col("volume")) / density(F.col("pf"), F.col("pv"))).alias("relative_density"))


def is_hot_region(parent: tuple[Column, Column], child: tuple[Column, Column], s: float, f: float, same_shape: Column) -> Column:
    """struct(size_ok, freq_ok, shape_ok, hot) for (frequency, size) of the box and of the sub-box."""
    if not s > 1 or s < f:
        raise ValueError("the size divisor must be over 1 and no less than the frequency divisor")
    size_ok, freq_ok = child[1] * s <= parent[1], child[0] * f >= parent[0]
    return F.struct(size_ok.alias("size_ok"), freq_ok.alias("freq_ok"), same_shape.alias("shape_ok"), (size_ok & freq_ok & same_shape).alias("hot"))


def overlapping_siblings(buckets: DataFrame, d: int) -> DataFrame:
    """Pairs of children of one box (or of roots) that have a point in common."""
    a, b = buckets.alias("a"), buckets.alias("b")
    same = (F.col("a.hist_id") == F.col("b.hist_id")) & (F.coalesce("a.parent_id", F.lit(-1)) == F.coalesce("b.parent_id", F.lit(-1))) & (F.col("a.bucket_id") < F.col("b.bucket_id"))
    return a.join(b, same & G.meets(d, "a", "b")).select("a.hist_id", F.col("a.bucket_id").alias("a"), F.col("b.bucket_id").alias("b"))


def skew_of_boxes(points: DataFrame, boxes: DataFrame, d: int, grid: Grid) -> DataFrame:
    """(bucket_id, skew): sum over all cells of a box of (count - uniform expectation)^2, in one pass.

    Empty cells enter in closed form, so the work follows the occupied cells. A cell's share of a box's side
    is the overlap of both; a degenerate side lies in its one cell.
    """
    w = [(grid.hi[k] - grid.lo[k]) / grid.g for k in range(d)]
    j = points.alias("p").join(F.broadcast(boxes.alias("b")), G.holds(d, "b", "p"))
    cells = [cell_number(F.col(f"p.x{k}"), grid.lo[k], grid.hi[k], grid.g).alias(f"c{k}") for k in range(d)]
    occupied = j.groupBy("b.bucket_id", *cells).agg(F.count("*").alias("n"))
    sides = [f"{s}{k}" for k in range(d) for s in ("lo", "hi")]
    x = occupied.join(F.broadcast(boxes.select("bucket_id", "freq", *sides)), "bucket_id")

    def share(k: int, c: Column) -> Column:
        a = F.lit(float(grid.lo[k])) + c * F.lit(float(w[k]))
        length = F.greatest(F.lit(0.0), F.least(a + F.lit(float(w[k])), F.col(f"hi{k}")) - F.greatest(a, F.col(f"lo{k}")))
        return F.when(F.col(f"hi{k}") == F.col(f"lo{k}"), 1.0).otherwise(length / F.nullif(F.col(f"hi{k}") - F.col(f"lo{k}"), F.lit(0.0)))

    expect = F.col("freq") * G.product([share(k, F.col(f"c{k}")) for k in range(d)])
    occupied = x.groupBy("bucket_id").agg(F.sum(F.col("n") * F.col("n") - 2 * F.col("n") * expect).alias("part"))
    squares = boxes
    for k in range(d):
        first, last = (cell_number(F.col(f"{s}{k}"), grid.lo[k], grid.hi[k], grid.g) for s in ("lo", "hi"))
        squares = squares.withColumn(f"sq{k}", _squares(k, first, last, share))
    full = F.col("freq") * F.col("freq") * G.product([F.col(f"sq{k}") for k in range(d)])
    return squares.join(occupied, "bucket_id", "left").select("bucket_id", F.greatest(F.lit(0.0), F.coalesce("part", F.lit(0.0)) + full).alias("skew"))


def _squares(k: int, first: Column, last: Column, share) -> Column:
    def add(acc: Column, c: Column) -> Column:
        return acc + share(k, c) * share(k, c)

    return F.aggregate(F.sequence(first, last), F.lit(0.0), add)


def budget_shares(children: DataFrame, m: int, weight: str = "skew") -> DataFrame:
    """(parent_id, bucket_id, budget): whole parts of m by largest remainder within each parent."""
    w = Window.partitionBy("parent_id")
    total = F.sum(weight).over(w)
    x = children.withColumn("exact", F.when(total > 0, F.lit(float(m)) * F.col(weight) / F.nullif(total, F.lit(0.0))).otherwise(0.0))
    x = x.withColumn("base", F.floor("exact")).withColumn("place", F.row_number().over(w.orderBy(F.desc(F.col("exact") - F.col("base")), "bucket_id")))
    left = F.when(total > 0, F.lit(m) - F.sum("base").over(w)).otherwise(0)
    return x.withColumn("left", left).select("parent_id", "bucket_id", (F.col("base") + (F.col("place") <= F.col("left")).cast("int")).cast("long").alias("budget"))


def check_histogram(buckets: DataFrame, points: DataFrame, d: int, budget: int, nested: bool = True, recount: bool = True, roots_free: bool = False) -> DataFrame:
    """(rule, violations), all to be 0: nesting, disjoint siblings, child sums, recounts, totals, budget."""
    b = buckets.alias("b")
    p = buckets.alias("p")
    up = b.join(p, (F.col("b.hist_id") == F.col("p.hist_id")) & (F.col("b.parent_id") == F.col("p.bucket_id")))
    one = lambda df, rule: df.agg(F.lit(rule).alias("rule"), F.count("*").alias("violations"))
    parts = []
    if nested:
        parts += [one(up.where(~G.contains(d, "p", "b")), "nested"), one(overlapping_siblings(buckets, d), "siblings_disjoint")]
    kids = buckets.where("parent_id is not null").groupBy("hist_id", F.col("parent_id").alias("bucket_id")).agg(F.sum("freq").alias("kids"))
    parts.append(one(buckets.join(kids, ["hist_id", "bucket_id"]).where("kids > freq"), "child_sum"))
    if recount:
        hit = points.alias("x").join(F.broadcast(b), G.holds(d, "b", "x")).groupBy("b.hist_id", "b.bucket_id").agg(F.count("*").alias("n"))
        parts.append(one(buckets.join(hit, ["hist_id", "bucket_id"], "left").where(F.coalesce("n", F.lit(0)) != F.col("freq")), "recount"))
    total = points.agg(F.count("*").alias("n"))
    roots = buckets.where("parent_id is null").groupBy("hist_id").agg(F.sum("freq").alias("f"))
    parts.append(one(roots.crossJoin(F.broadcast(total)).where("f <> n"), "total"))
    counted = buckets.where("parent_id is not null") if roots_free else buckets
    parts.append(one(counted.groupBy("hist_id").agg(F.count("*").alias("c")).where(F.col("c") > budget), "budget"))
    out = parts[0]
    for x in parts[1:]:
        out = out.unionByName(x)
    return out


def describe(buckets: DataFrame) -> DataFrame:
    """Per histogram and depth: boxes, leaves, points, volume."""
    return buckets.groupBy("hist_id", "depth").agg(F.count("*").alias("boxes"), F.sum(F.col("is_leaf").cast("long")).alias("leaves"), F.sum("freq").alias("points"), F.sum("volume").alias("volume"))


def layout(buckets: DataFrame, d: int) -> DataFrame:
    """Boxes as JSON, for drawing."""
    low, high = F.array(*[f"lo{k}" for k in range(d)]), F.array(*[f"hi{k}" for k in range(d)])
    return buckets.select("hist_id", "bucket_id", "depth", F.to_json(F.struct(low.alias("lo"), high.alias("hi"), F.col("freq"))).alias("box"))
