"""Mixing sources to target weights by entropy balancing, in DataFrame operations only.

*Targets.* Sources by code point, null last, weigh 5, 2, 1, repeating, and share all words. A target stops
at ``CAP`` times its source's words; the excess is shared again by weight among the others until none is
above. The result is ``min(CAP * words, level * weight)`` with one level for all, which a sort finds.

*Rates.* A document's rate minimises the relative entropy to one copy of every document subject to its
source's token total and to rates of at most ``CAP``: the minimiser is ``min(CAP, exp(tilt * size))``, an
exponential tilt by size, and ``tilt`` is the multiplier of the source's token constraint in the convex
dual. Newton steps, kept inside a bracket that halves when a step leaves it, solve all sources at once;
gradient and curvature are distributed sums. Rates depend on source and size alone, so the sums run over
the counts of (source, size), made once with map-side aggregation.

*Copies.* Per source, sizes in descending order, the tokens owed so far are rounded to whole documents of
the cell's size and the difference is handed on, so what remains is about half of a smallest document.
(One list per source, as long as it has different sizes.) Inside a cell every document gets the quotient, and those with the smallest hashes one
more. The hash threshold is found on counts per hash bucket, so no cell is ever sorted in one task.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD_RE, Workspace

WEIGHTS, CAP, STEPS = (5.0, 2.0, 1.0), 3, 40
FAR = 1e9
BUCKET_SHIFT = 51  # of a 63-bit hash: 4,096 buckets


def targets(sources: DataFrame, weights: tuple = WEIGHTS, cap: int = CAP) -> DataFrame:
    """From (source, source_size): adds target. ``sources`` has one row per source, a small table."""
    order = Window.partitionBy(F.lit(0)).orderBy(F.col("source").isNull(), F.col("source").cast("binary"))
    cycle = F.array(*[F.lit(w) for w in weights])
    x = sources.withColumn("weight", F.element_at(cycle, (F.pmod(F.row_number().over(order) - 1, F.lit(len(weights))) + 1).cast("int")))
    x = x.withColumn("ratio", F.lit(float(cap)) * F.col("source_size") / F.col("weight"))
    # sources reach their limit in order of limit over weight: the level after the first i have is the rest over their weights
    up = Window.partitionBy(F.lit(0)).orderBy("ratio", F.col("source").isNull(), F.col("source"))
    before, after = up.rowsBetween(Window.unboundedPreceding, -1), up.rowsBetween(0, Window.unboundedFollowing)
    everything = Window.partitionBy(F.lit(0))
    x = x.withColumn("total", F.sum("source_size").over(everything)).withColumn("place", F.row_number().over(up))
    x = x.withColumn("level", (F.col("total") - F.coalesce(F.sum(F.lit(float(cap)) * F.col("source_size")).over(before), F.lit(0.0))) / F.sum("weight").over(after))
    x = x.withColumn("chosen", F.min(F.when(F.col("level") <= F.col("ratio"), F.struct("place", "level"))).over(everything)["level"])
    return x.select("source", "source_size", F.least(F.lit(float(cap)) * F.col("source_size"), F.coalesce(F.col("chosen"), F.lit(0.0)) * F.col("weight")).cast("double").alias("target"))


def tilts(cells: DataFrame, goal: DataFrame, work: Workspace, cap: int = CAP) -> DataFrame:
    """Per source the multiplier: (source, tilt), for sizes scaled by the source's largest size.

    A source whose target is its limit has every rate at the cap and needs no solution.
    """
    scaled = cells.where("size > 0").join(goal.where(F.col("target") < (1 - 1e-9) * cap * F.col("source_size")), F.expr("cells_source <=> source"))
    scaled = work.write(scaled.select("source", "source_size", "target", (F.col("size") / F.col("largest")).alias("x"), (F.col("n") * F.col("size")).alias("words")), "scaled")
    mean = F.sum(F.col("words") * F.col("x")) / F.first("source_size")
    start = F.log(F.greatest(F.first("target"), F.lit(1e-9)) / F.first("source_size")) / mean
    state = work.write(scaled.groupBy("source").agg(start.alias("tilt")).select("source", "tilt", F.lit(-FAR).alias("low"), F.lit(FAR).alias("high")), "tilt-0")
    limit = F.log(F.lit(float(cap)))
    for step in range(1, STEPS + 1):
        z = F.col("tilt") * F.col("x")
        rate = F.exp(F.least(z, limit))
        sums = scaled.join(state.withColumnRenamed("source", "s"), F.expr("source <=> s")).groupBy("source", "target", "tilt", "low", "high").agg(
            F.sum(F.col("words") * rate).alias("have"), F.sum(F.when(z < limit, F.col("words") * F.col("x") * rate).otherwise(0.0)).alias("slope"))
        gap, tilt = F.col("target") - F.col("have"), F.col("tilt")
        low, high = F.when(gap > 0, tilt).otherwise(F.col("low")), F.when(gap < 0, tilt).otherwise(F.col("high"))
        reach = 10 + 2 * F.abs(tilt)
        newton = tilt + F.greatest(-reach, F.least(reach, F.coalesce(gap / F.nullif(F.col("slope"), F.lit(0.0)), F.signum(gap) * reach)))
        near = F.abs(gap) <= 1e-6 * F.col("target") + 0.5
        moved = F.when(near, tilt).when((newton > low) & (newton < high), newton).otherwise((low + high) / 2)
        state = work.write(sums.select("source", moved.alias("tilt"), low.alias("low"), high.alias("high"), near.alias("near")), f"tilt-{step}")
        if state.where("not near").isEmpty():
            break
        state = state.drop("near")
    return state.select("source", "tilt")


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights: tuple = WEIGHTS, cap: int = CAP) -> DataFrame:
    """Per input row: doc_id, size, source, source_size, target, copies, taken (= copies * size).

    Null and empty texts have size 0 and one copy (they add nothing). A null source is a source of its own,
    the last. Rows that repeat id and text are treated alike, so a cell of such rows may miss its count by
    their number; reruns agree. An empty table gives an empty result. A source without words has target 0.
    Other columns are not read.
    """
    work = Workspace(docs.sparkSession, "mixing")
    rows = work.write(docs.select(*_row_columns(id_col, text_col, source_col)), "rows")
    plan, goal = _plan(rows, work, weights, cap)
    x = rows.join(plan, F.expr(ON), "left").select("doc_id", "size", "source", copies_of_row().alias("copies"))
    full = x.join(goal.select(F.col("source").alias("gs"), "source_size", "target"), F.expr("source <=> gs"))
    return full.select("doc_id", "size", "source", "source_size", "target", "copies", (F.col("copies") * F.col("size")).alias("taken"))


def resampled(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights: tuple = WEIGHTS, cap: int = CAP) -> DataFrame:
    """The rows of ``docs``, all columns, as often as the mix takes them; rows without words once."""
    work = Workspace(docs.sparkSession, "mixing")
    rows = work.write(docs.select(*_row_columns(id_col, text_col, source_col)), "rows")
    plan, _ = _plan(rows, work, weights, cap)
    whole = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("whole")
    x = docs.select(whole, *_row_columns(id_col, text_col, source_col)).join(plan, F.expr(ON), "left").select("whole", copies_of_row().alias("copies"))
    return x.where("copies > 0").select("whole", F.explode(F.sequence(F.lit(1).cast("long"), "copies"))).select("whole.*")


def _row_columns(id_col: str, text_col: str, source_col: str) -> list:
    text, doc_id = F.col(text_col).cast("string"), F.col(id_col).cast("long")
    size = F.coalesce(F.regexp_count(text, F.lit(WORD_RE)), F.lit(0)).cast("long")
    h = F.xxhash64(doc_id, text, F.lit(29)).bitwiseAND(F.lit((1 << 63) - 1))
    return [doc_id.alias("doc_id"), F.col(source_col).cast("string").alias("source"), size.alias("size"), h.alias("h")]


ON = "source <=> ps and size = pz"


def copies_of_row():
    return F.when(F.col("size") == 0, F.lit(1)).otherwise(F.coalesce("each", F.lit(0)) + F.coalesce(F.col("h") <= F.col("last"), F.lit(False)).cast("int")).cast("long")


def _plan(rows: DataFrame, work: Workspace, weights: tuple, cap: int) -> tuple[DataFrame, DataFrame]:
    """(ps, pz, each, last): copies of a cell's documents, and the hash up to which they get one more; the goals."""
    cells = work.write(rows.groupBy(F.col("source").alias("cells_source"), "size").agg(F.count("*").alias("n")), "cells")
    per = cells.groupBy(F.col("cells_source").alias("source")).agg(F.sum(F.col("n") * F.col("size")).alias("source_size"), F.max("size").alias("largest"))
    per = work.write(per, "sources")
    goal = per.select("source", "largest").withColumnRenamed("source", "s").join(targets(per.select("source", "source_size"), weights, cap), F.expr("source <=> s")).drop("s")
    goal = work.write(goal, "goal")
    tilt = tilts(cells, goal, work, cap)
    # rounding over the sizes of a source, largest first
    g = goal.join(tilt.withColumnRenamed("source", "t"), F.expr("source <=> t"), "left").drop("t")
    plan = cells.where("size > 0").join(g, F.expr("cells_source <=> source"))
    z = F.coalesce(F.col("tilt") * F.col("size") / F.col("largest"), F.lit(FAR))  # no tilt: at the cap
    rate = F.exp(F.least(z, F.log(F.lit(float(cap)))))
    each = F.struct("size", "n", (F.col("n") * rate).alias("want"))
    lists = plan.groupBy("source").agg(F.sort_array(F.collect_list(each), asc=False).alias("cells"))
    start = F.struct(F.lit(0.0).alias("due"), F.array().cast("array<bigint>").alias("k"))

    def place(acc, cell):  # due: tokens owed so far; a cell takes what rounds to them
        due = acc["due"] + cell["want"] * cell["size"]
        k = F.greatest(F.lit(0).cast("long"), F.least(F.round(due / cell["size"]).cast("long"), F.lit(cap).cast("long") * cell["n"]))
        return F.struct((due - k * cell["size"]).alias("due"), F.concat(acc["k"], F.array(k)).alias("k"))

    lists = lists.select("source", F.explode(F.arrays_zip("cells", F.aggregate("cells", start, place)["k"].alias("k"))).alias("c"))
    plan = lists.select("source", F.col("c.cells.size").alias("size"), F.col("c.cells.n").alias("n"), F.col("c.k").alias("k"))
    plan = plan.select("source", "size", F.floor(F.col("k") / F.col("n")).cast("long").alias("each"), (F.col("k") % F.col("n")).alias("extra"))
    plan = work.write(plan, "plan")
    # the hash up to which documents of a cell get one more: counts per hash bucket, then the one bucket that is cut
    bucket = F.shiftright("h", BUCKET_SHIFT)
    need = plan.where("extra > 0").select(F.col("source").alias("ps"), F.col("size").alias("pz"), "extra")
    counts = rows.join(need, F.expr(ON)).groupBy("source", "size", "extra", bucket.alias("bucket")).agg(F.count("*").alias("c"))
    upto = F.sum("c").over(Window.partitionBy("source", "size").orderBy("bucket").rowsBetween(Window.unboundedPreceding, 0))
    cut = counts.withColumn("upto", upto).where("upto >= extra and upto - c < extra").select(F.col("source").alias("ps"), F.col("size").alias("pz"), F.col("bucket").alias("cut"), (F.col("extra") - F.col("upto") + F.col("c")).alias("left"))
    tied = rows.join(cut, F.expr(ON)).where(bucket == F.col("cut")).groupBy("source", "size", "cut", "left", "h").agg(F.count("*").alias("c"))
    upto = F.sum("c").over(Window.partitionBy("source", "size").orderBy("h").rowsBetween(Window.unboundedPreceding, 0))
    below = F.shiftleft("cut", BUCKET_SHIFT) - 1
    last = tied.withColumn("upto", upto).groupBy(F.col("source").alias("ps"), F.col("size").alias("pz"), "cut").agg(F.max(F.when(F.col("upto") <= F.col("left"), F.col("h"))).alias("h"))
    last = last.select("ps", "pz", F.coalesce("h", below).alias("last"))
    plan = work.write(plan.select("source", "size", "each").join(last, F.expr(ON), "left").select(F.col("source").alias("ps"), F.col("size").alias("pz"), "each", F.coalesce("last", F.lit(-1)).alias("last")), "copies")
    return plan, goal
