"""Query sets, their true counts, and measures of accuracy."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import geometry as G
from . import estimate
from .cells import cell_number, cell_table
from .kernel import Grid
from .rangecount import count

PRIME = 2147483647
#: Multiplier and shift of one generator per axis.
STEPS = [(48271, 12345), (69621, 54321), (39373, 98765)]


def _unit(k: int, seed: int):
    a, c = STEPS[k]
    x = (F.col("qid") + seed + 1) * a % PRIME
    x = (x + c) * a % PRIME
    return ((x * 16807) % PRIME) / F.lit(float(PRIME))


def queries(spark: SparkSession, domain: Grid, size: float, n: int, seed: int = 42) -> DataFrame:
    """n boxes (qid, lo0, hi0, ..) of ``size`` of the domain's volume and of its shape, inside it."""
    d = len(domain.lo)
    side = (domain.hi - domain.lo) * size ** (1 / d)
    low = [F.lit(float(domain.lo[k])) + _unit(k, seed) * F.lit(float(domain.hi[k] - domain.lo[k] - side[k])) for k in range(d)]
    q = spark.range(n).select(F.col("id").alias("qid"), *[low[k].alias(f"lo{k}") for k in range(d)])
    return q.select("qid", *[c for k in range(d) for c in (F.col(f"lo{k}"), (F.col(f"lo{k}") + F.lit(float(side[k]))).alias(f"hi{k}"))])


def boxes(domain: Grid, sizes: tuple[float, ...], n: int, seed: int = 42) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(qid, lo, hi) of ``queries`` in numpy, to the last bit; the ids of the i-th size begin at i * n."""
    d = len(domain.lo)
    lo, hi = np.empty((2, len(sizes) * n, d))
    x0 = np.arange(n, dtype=np.int64) + seed + 1
    for k, (a, c) in enumerate(STEPS[:d]):
        unit = (((x0 * a % PRIME + c) * a % PRIME) * 16807 % PRIME) / float(PRIME)
        for i, size in enumerate(sizes):
            side = ((domain.hi - domain.lo) * size ** (1 / d))[k]
            lo[i * n : (i + 1) * n, k] = domain.lo[k] + unit * (domain.hi[k] - domain.lo[k] - side)
            hi[i * n : (i + 1) * n, k] = lo[i * n : (i + 1) * n, k] + side
    return np.arange(len(lo), dtype=np.int64), lo, hi


def truth_nested(points: DataFrame, queries: DataFrame, d: int) -> DataFrame:
    """(qid, actual) by a nested loop over the broadcast queries: for checks and small sets."""
    j = points.alias("p").join(F.broadcast(queries.alias("q")), G.holds(d, "q", "p"))
    got = j.groupBy("q.qid").agg(F.count("*").alias("actual"))
    return queries.select("qid").join(got, "qid", "left").select("qid", F.coalesce("actual", F.lit(0)).alias("actual"))


#: Cells per axis of the truth grid: interiors come from prefix sums of this many cells to the power d.
TRUTH_GRID = {1: 65536, 2: 512, 3: 48}


def truth(points: DataFrame, queries: DataFrame, d: int, domain: Grid, g: int | None = None) -> DataFrame:
    """(qid, actual) for many queries over many points, in one scan for the cells and one for border cells.

    Cells fully inside a query are counted by prefix sums over the bounded cell table; only points in cells
    that a query's border cuts are compared, after an equi-join on the cell.
    """
    g = g or TRUTH_GRID[d]
    grid = Grid(domain.lo, domain.hi, g)
    table = cell_table(points, d, grid).select(*[f"c{k}" for k in range(d)], "cnt").toArrow()
    sums = np.zeros((g + 1,) * d, np.int64)
    if len(table):
        sums[tuple(table[f"c{k}"].to_numpy() + 1 for k in range(d))] = table["cnt"].to_numpy()
    for k in range(d):
        sums = np.cumsum(sums, axis=k)
    spark = points.sparkSession
    shared = spark.sparkContext.broadcast(sums)
    cells = [F.struct(cell_number(F.col(f"lo{k}"), grid.lo[k], grid.hi[k], g).alias("a"), cell_number(F.col(f"hi{k}"), grid.lo[k], grid.hi[k], g).alias("b")).alias(f"r{k}") for k in range(d)]
    q = queries.select("*", *cells)
    flat = q.select("qid", *[F.col(f"r{k}.{x}").alias(f"{x}{k}") for k in range(d) for x in "ab"])

    def inside(batches):
        import pyarrow as pa

        s = shared.value
        for batch in batches:
            a = [batch.column(f"a{k}").to_numpy() + 1 for k in range(d)]  # first and last cell are cut
            b = [np.maximum(batch.column(f"b{k}").to_numpy(), a[k]) for k in range(d)]
            total = np.zeros(batch.num_rows, np.int64)
            for corner in np.ndindex((2,) * d):
                total += (-1) ** (d - sum(corner)) * s[tuple(b[k] if corner[k] else a[k] for k in range(d))]
            yield pa.RecordBatch.from_arrays([batch.column("qid"), pa.array(total)], ["qid", "n"])

    inner = flat.mapInArrow(inside, "qid long, n long")
    every = [F.explode(F.sequence(f"r{k}.a", f"r{k}.b")) for k in range(d)]
    border = q
    for k in range(d):
        border = border.withColumn(f"c{k}", every[k])
    on_edge = F.lit(False)
    for k in range(d):
        on_edge = on_edge | (F.col(f"c{k}") == F.col(f"r{k}.a")) | (F.col(f"c{k}") == F.col(f"r{k}.b"))
    keys = [f"c{k}" for k in range(d)]
    border = border.where(on_edge).select("qid", *keys, *[f"{s}{k}" for k in range(d) for s in ("lo", "hi")])
    placed = points.select("*", *[cell_number(F.col(f"x{k}"), grid.lo[k], grid.hi[k], g).alias(f"c{k}") for k in range(d)])
    hit = border.join(placed, keys).where(G.holds(d, "", ""))
    edge = hit.groupBy("qid").agg(F.count("*").alias("n"))
    return inner.unionByName(edge).groupBy("qid").agg(F.sum("n").alias("actual"))


#: Points that a task counts at once: its memory is bounded, whatever the size of its part of the input.
CHUNK = 1 << 20


def _sides(batch, d: int) -> tuple[np.ndarray, np.ndarray]:
    return tuple(np.stack([batch.column(f"{s}{k}").to_numpy() for k in range(d)], axis=1) for s in ("lo", "hi"))


def truth_ranked(points: DataFrame, queries: DataFrame, d: int, made=None) -> DataFrame:
    """(qid, actual) for a large workload, in one scan without a join: every task counts its own points in all
    queries by ranks and sends a row per query that holds any. ``made``: a function that gives (qid, lo, hi) of
    the same queries, for tasks to make them themselves; without it they are collected and broadcast."""
    if not made:
        table = queries.toArrow()
        shared = points.sparkSession.sparkContext.broadcast((table.column("qid").to_numpy(), *_sides(table, d)))
        made = lambda: shared.value
    names = [f"x{k}" for k in range(d)]

    def run(batches):
        import pyarrow as pa

        qid, lo, hi = made()
        total, held, size = np.zeros(len(qid), np.int64), [], 0
        for batch in batches:
            held.append(np.stack([batch.column(x).to_numpy() for x in names], axis=1))
            size += batch.num_rows
            if size >= CHUNK:
                total += count(np.concatenate(held), lo, hi)
                held, size = [], 0
        if held:
            total += count(np.concatenate(held), lo, hi)
        some = np.flatnonzero(total)
        for at in range(0, len(some), 10_000):
            part = some[at : at + 10_000]
            yield pa.RecordBatch.from_arrays([pa.array(qid[part]), pa.array(total[part])], ["qid", "n"])

    found = points.select(*names).mapInArrow(run, "qid long, n long")
    return found.unionByName(queries.select("qid", F.lit(0).cast("long").alias("n"))).groupBy("qid").agg(F.sum("n").alias("actual"))


# --- accuracy


def average_errors(actual: DataFrame, queries: DataFrame, rows: dict[str, list[tuple]], d: int, *by: str) -> DataFrame:
    """(hist_id, by.., n_queries, e_rel) of many histograms: a task estimates its queries with every one and
    sends a sum per histogram. ``rows``: bucket rows by hist_id (``histograms.rows_of``); ``by``: string columns of ``queries``."""
    spark = queries.sparkSession
    shared = spark.sparkContext.broadcast({name: estimate.arrays(r, d) for name, r in rows.items()})
    dealt = queries.join(actual, "qid").repartition(4 * max(1, spark.sparkContext.defaultParallelism), "qid")
    kept = dealt.select(*by, "actual", *[f"{s}{k}" for k in range(d) for s in ("lo", "hi")])

    def run(batches):
        import pandas as pd
        import pyarrow as pa

        sums: dict[tuple, list] = {}
        for batch in batches:
            lo, hi = _sides(batch, d)
            n = batch.column("actual").to_numpy()
            key = pd.MultiIndex.from_arrays([batch.column(b).to_pandas() for b in by]) if by else None
            code, keys = key.factorize() if by else (np.zeros(batch.num_rows, np.int64), [()])
            for name, h in shared.value.items():
                err = np.abs(n - estimate.of_arrays(h, lo, hi)) / np.maximum(1, n)
                for k, (m, e) in enumerate(zip(np.bincount(code, minlength=len(keys)), np.bincount(code, err, len(keys)), strict=True)):
                    s = sums.setdefault((name, *keys[k]), [0, 0.0])
                    s[0] += int(m)
                    s[1] += float(e)
        cols = list(zip(*[(*k, *v) for k, v in sums.items()], strict=True))
        if cols:
            kinds = [pa.string()] * (1 + len(by)) + [pa.int64(), pa.float64()]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], ["hist_id", *by, "m", "err"])

    parts = kept.mapInArrow(run, ", ".join(["hist_id string", *(f"{b} string" for b in by), "m long", "err double"]))
    return parts.groupBy("hist_id", *by).agg(F.sum("m").alias("n_queries"), F.sum("err").alias("err")).select("hist_id", *by, "n_queries", (F.col("err") / F.col("n_queries")).alias("e_rel"))


def errors(actual: DataFrame, est: DataFrame) -> DataFrame:
    """(hist_id, qid, actual, est, abs_err, rel_err); relative to at least one point."""
    x = est.join(actual, "qid")
    err = F.abs(F.col("actual") - F.col("est"))
    return x.select("hist_id", "qid", "actual", "est", err.alias("abs_err"), (err / F.greatest(F.lit(1), F.col("actual"))).alias("rel_err"))


def average_relative_error(results: DataFrame, *by: str) -> DataFrame:
    return results.groupBy("hist_id", *by).agg(F.avg("rel_err").alias("e_rel"))


def accuracy_summary(results: DataFrame) -> DataFrame:
    """Per histogram: mean errors, quantiles, the worst query, the share of empty queries."""
    q = F.percentile("rel_err", F.array(F.lit(0.5), F.lit(0.9), F.lit(0.99)))
    return results.groupBy("hist_id").agg(
        F.avg("rel_err").alias("e_rel"), F.avg("abs_err").alias("e_abs"), q[0].alias("q50"), q[1].alias("q90"), q[2].alias("q99"),
        F.max_by("qid", F.struct("rel_err", "qid")).alias("worst_qid"), F.avg((F.col("actual") == 0).cast("double")).alias("empty_share"))


def space(buckets: DataFrame, d: int) -> DataFrame:
    """Boxes and bytes of each histogram: two corners and a count per box."""
    return buckets.groupBy("hist_id").agg(F.count("*").alias("boxes"), (F.count("*") * (16 * d + 8)).alias("bytes"))


def leaderboard(e_rel: DataFrame, by: list[str], base: str = "box_forest") -> DataFrame:
    """Ranks of the methods per setting, and their error over that of ``base``."""
    w = Window.partitionBy(*by)
    mine = F.max(F.when(F.col("hist_id") == base, F.col("e_rel"))).over(w)
    return e_rel.select(*by, "hist_id", "e_rel", F.rank().over(w.orderBy("e_rel")).alias("place"), (F.col("e_rel") / F.nullif(mine, F.lit(0.0))).alias("ratio"), *(["boxes"] if "boxes" in e_rel.columns else []))
