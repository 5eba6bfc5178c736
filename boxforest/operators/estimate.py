"""Estimates of range counts from bucket tables, as joins with a broadcast of the (small) histogram."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import geometry as G


def flat(buckets: DataFrame, queries: DataFrame, d: int) -> DataFrame:
    """Sum of overlap share times count over a flat list of buckets: (hist_id, qid, est)."""
    j = queries.alias("q").join(F.broadcast(buckets.alias("b")), G.meets(d, "b", "q"))
    sums = j.groupBy("b.hist_id", "q.qid").agg(F.sum(G.fraction(d, "b", "q") * F.col("b.freq")).alias("est"))
    return _with_zeros(sums, buckets, queries)


def flattened(buckets: DataFrame, queries: DataFrame, d: int) -> DataFrame:
    """The nested estimate as one sum over boxes with signed weights: (hist_id, qid, est)."""
    j = queries.alias("q").join(F.broadcast(buckets.alias("b")), G.meets(d, "b", "q"))
    part = F.col("b.density_step") * G.overlap(d, "b", "q") + F.when(F.col("b.mass") != 0, F.col("b.mass") * G.fraction(d, "b", "q")).otherwise(0.0)
    return _with_zeros(j.groupBy("b.hist_id", "q.qid").agg(F.sum(part).alias("est")), buckets, queries)


def arrays(rows: list[tuple], d: int) -> tuple[np.ndarray, ...]:
    """(lo, hi, density_step, mass) of bucket rows (``histograms.rows_of``), for ``of_arrays``."""
    t = np.array([[float(x) for x in (*r[6 : 6 + 2 * d], r[10 + 2 * d], r[11 + 2 * d])] for r in rows]).reshape(-1, 2 * d + 2)
    return t[:, 0 : 2 * d : 2], t[:, 1 : 2 * d : 2], t[:, 2 * d], t[:, 2 * d + 1]


#: Queries whose overlaps with all boxes are held at once, for the processor's cache.
AT_ONCE = 128


def of_arrays(histogram: tuple[np.ndarray, ...], q_lo: np.ndarray, q_hi: np.ndarray) -> np.ndarray:
    """The flattened estimate of many queries in numpy: the same sum as ``flattened``."""
    lo, hi, step, mass = histogram
    out = np.zeros(len(q_lo))
    dense, heavy = np.flatnonzero(step), np.flatnonzero(mass)
    for at in range(0, len(out), AT_ONCE):
        a, b = q_lo[at : at + AT_ONCE], q_hi[at : at + AT_ONCE]
        for pick, weight, share in ((dense, step, False), (heavy, mass, True)):
            if not len(pick):
                continue
            part = None
            for k in range(lo.shape[1]):
                low, high = lo[pick, k], hi[pick, k]
                cut = np.minimum(b[:, k, None], high)
                cut -= np.maximum(a[:, k, None], low)
                np.maximum(cut, 0, out=cut)
                if share:
                    flat = high == low
                    cut /= np.where(flat, 1.0, high - low)
                    cut[:, flat] = (a[:, k, None] <= low[flat]) & (low[flat] <= b[:, k, None])
                part = cut if part is None else np.multiply(part, cut, out=part)
            out[at : at + AT_ONCE] += part @ weight[pick]
    return out


def _with_zeros(sums: DataFrame, buckets: DataFrame, queries: DataFrame) -> DataFrame:
    every = queries.select("qid").crossJoin(F.broadcast(buckets.select("hist_id").distinct()))  # a row per query and histogram
    return every.join(sums, ["hist_id", "qid"], "left").select("hist_id", "qid", F.coalesce("est", F.lit(0.0)).alias("est"))


def hierarchical(buckets: DataFrame, queries: DataFrame, d: int) -> DataFrame:
    """Every node's estimate: (hist_id, bucket_id, parent_id, qid, own_est, est), from the deepest level up.

    A node's own share is its overlap without its children's, over its own volume. One join per level.
    """
    b = buckets.alias("b")
    base = queries.alias("q").crossJoin(F.broadcast(b)).select(
        "b.hist_id", "b.bucket_id", "b.parent_id", "b.depth", "q.qid", "b.own_freq", "b.own_volume", "b.volume",
        G.overlap(d, "b", "q").alias("cut"), G.fraction(d, "b", "q").alias("share"))
    kids = base.where("parent_id is not null").groupBy("hist_id", F.col("parent_id").alias("bucket_id"), "qid").agg(F.sum("cut").alias("kids_cut"))
    x = base.join(kids, ["hist_id", "bucket_id", "qid"], "left")
    own = F.when((F.col("volume") == 0) | (F.col("own_volume") <= 1e-12 * F.col("volume")), F.col("share") * F.col("own_freq")).otherwise(
        (F.col("cut") - F.coalesce("kids_cut", F.lit(0.0))) / F.nullif(F.col("own_volume"), F.lit(0.0)) * F.col("own_freq"))
    x = x.select("hist_id", "bucket_id", "parent_id", "depth", "qid", own.alias("own_est"), own.alias("est"))
    deepest = buckets.agg(F.max("depth")).first()[0] or 0
    for level in range(deepest, 0, -1):
        up = x.where(F.col("depth") == level).groupBy("hist_id", F.col("parent_id").alias("bucket_id"), "qid").agg(F.sum("est").alias("more"))
        x = x.join(up, ["hist_id", "bucket_id", "qid"], "left").withColumn("est", F.col("est") + F.coalesce("more", F.lit(0.0))).drop("more")
    return x.select("hist_id", "bucket_id", "parent_id", "qid", "own_est", "est")


def bottom_up(rows: list, lo: list[float], hi: list[float], early_stop: bool = True) -> tuple[float, int]:
    """One query on a histogram in memory: (estimate, nodes visited), leaves first.

    Stops early only where that is exact: at a single pending node that holds the whole query.
    """
    d = len(lo)

    def cut(r) -> float:
        v = 1.0
        for k in range(d):
            v *= max(0.0, min(r[f"hi{k}"], hi[k]) - max(r[f"lo{k}"], lo[k]))
        return v

    def share(r) -> float:
        v = 1.0
        for k in range(d):
            a, b = r[f"lo{k}"], r[f"hi{k}"]
            v *= float(lo[k] <= a <= hi[k]) if a == b else max(0.0, min(b, hi[k]) - max(a, lo[k])) / (b - a)
        return v

    by_id = {r["bucket_id"]: r for r in rows}
    kids: dict = {}
    for r in rows:
        kids.setdefault(r["parent_id"], []).append(r["bucket_id"])
    touches = lambda r: all(r[f"lo{k}"] <= hi[k] and lo[k] <= r[f"hi{k}"] for k in range(d))
    est: dict = {}
    for r in sorted((r for r in rows if touches(r)), key=lambda r: (-r["depth"], r["bucket_id"])):
        mine = kids.get(r["bucket_id"], [])
        if r["volume"] == 0 or r["own_volume"] <= 1e-12 * r["volume"]:
            own = share(r) * r["own_freq"]
        else:
            own = (cut(r) - sum(cut(by_id[c]) for c in mine)) / r["own_volume"] * r["own_freq"]
        est[r["bucket_id"]] = own + sum(est.get(c, 0.0) for c in mine)
        if early_stop and all(r[f"lo{k}"] <= lo[k] and hi[k] <= r[f"hi{k}"] for k in range(d)):
            roots = [x for x in rows if x["parent_id"] is None and touches(x)]
            if len(roots) == 1:  # nothing of the query lies outside this node
                return est[r["bucket_id"]], len(est)
    return sum(est[i] for i in est if by_id[i]["parent_id"] is None), len(est)


def as_column(rows: list, d: int, lo: list[str], hi: list[str]) -> Column:
    """The estimate as one expression of the query's columns, for plans and SQL functions."""
    return F.expr(as_sql(rows, d, lo, hi))


def as_sql(rows: list, d: int, lo: list[str], hi: list[str]) -> str:
    parts = []
    for r in rows:
        cuts = " * ".join(f"greatest(0D, least({hi[k]}, {r[f'hi{k}']!r}D) - greatest({lo[k]}, {r[f'lo{k}']!r}D))" for k in range(d))
        if r["density_step"]:
            parts.append(f"{r['density_step']!r}D * {cuts}")
        if r["mass"]:
            shares = [f"CASE WHEN {r[f'lo{k}']!r}D BETWEEN {lo[k]} AND {hi[k]} THEN 1D ELSE 0D END" if r[f"lo{k}"] == r[f"hi{k}"] else f"greatest(0D, least({hi[k]}, {r[f'hi{k}']!r}D) - greatest({lo[k]}, {r[f'lo{k}']!r}D)) / {r[f'hi{k}'] - r[f'lo{k}']!r}D" for k in range(d)]
            parts.append(f"{r['mass']!r}D * {' * '.join(shares)}")
    return " + ".join(parts) or "0D"


def overlap_profile(buckets: DataFrame, queries: DataFrame, d: int) -> DataFrame:
    """Per histogram and query: boxes inside the query, cut by it, not touched."""
    j = queries.alias("q").join(F.broadcast(buckets.alias("b")), G.meets(d, "b", "q"))
    inside = G.contains(d, "q", "b").cast("long")
    got = j.groupBy("b.hist_id", "q.qid").agg(F.sum(inside).alias("inside"), F.sum(1 - inside).alias("cut"))
    size = F.broadcast(buckets.groupBy("hist_id").agg(F.count("*").alias("boxes")))
    every = queries.select("qid").crossJoin(size).join(got, ["hist_id", "qid"], "left")
    inside, cut = F.coalesce("inside", F.lit(0)), F.coalesce("cut", F.lit(0))
    return every.select("hist_id", "qid", inside.alias("inside"), cut.alias("cut"), (F.col("boxes") - inside - cut).alias("untouched"))
