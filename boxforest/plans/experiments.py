"""The experiments, re-expressed on the given tables: every sweep returns rows, one per method and setting.

One look at a point set gives the summary from which all methods and budgets are built; all histograms of a
set are estimated in one join and share one truth.
"""

from __future__ import annotations

import time
from collections import Counter
from concurrent.futures import ThreadPoolExecutor
from functools import partial, reduce

from pyspark import inheritable_thread_target
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import estimate, histograms as H, measures, workload
from ..operators.kernel import ALL, Options, grow, sweep
from ..sources.points import PointSet, point_set

METHODS = ("box_forest", "box_tree", "min_skew", "gen_hist", "hilbert_rtree", "equal_width", "single_box")
BUDGETS, SIZES = (50, 100, 250, 500, 750, 1000), (0.01, 0.02, 0.05, 0.10, 0.15, 0.20)
QUERIES = 100_000  # of the paper's workload


def _union(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def _of_sets(one, sets) -> DataFrame:
    """The rows of ``one(set)`` for all sets; three sets are prepared at a time, as a single one leaves cores idle."""
    with ThreadPoolExecutor(3) as pool:
        return _union(list(pool.map(inheritable_thread_target(one), sets)))


def jobs(budgets, methods=METHODS) -> dict:
    return {f"{m}|{p}": partial(H.BUILDERS[m], p=p) for m in methods for p in sorted(budgets, reverse=True)}


def build(summary: H.Summary, budgets, methods=METHODS) -> dict:
    """{'method|p': boxes}; a builder that cannot spend its budget returns fewer boxes."""
    return {name: job(summary) for name, job in jobs(budgets, methods).items()}


def _with_boxes(df: DataFrame, made: dict) -> DataFrame:
    """Adds ``boxes``, the number of boxes that were built under a hist_id."""
    sizes = df.sparkSession.createDataFrame([(k, len(v)) for k, v in made.items()], "hist_id string, boxes int")
    return df.join(F.broadcast(sizes), "hist_id", "left")


def _named(df: DataFrame, name: str, size: float | Column) -> DataFrame:
    parts = F.split("hist_id", r"\|")
    return df.select(F.lit(name).alias("point_set"), parts[0].alias("hist_id"), parts[1].cast("int").alias("budget"), (F.lit(size) if isinstance(size, float) else size).alias("query_size"), "e_rel", *(["boxes"] if "boxes" in df.columns else []))


def _errors(ps: PointSet, q: DataFrame, domain: H.Grid, sizes: tuple[float, ...], n_queries: int, made: dict, *by: str) -> DataFrame:
    """Average errors of all histograms on one workload, ``n_queries`` of each size."""
    if n_queries * len(sizes) <= 500:
        actual = workload.truth_nested(ps.df, q, ps.d)
    else:
        actual = workload.truth_ranked(ps.df, q, ps.d, partial(workload.boxes, domain, sizes, n_queries))
    return workload.average_errors(actual, q, {k: H.rows_of(k, v, ps.d) for k, v in made.items()}, ps.d, *by)


def sweep_set(spark: SparkSession, ps: PointSet, budgets, sizes, n_queries: int, methods=METHODS) -> DataFrame:
    s = H.KeptSummary.of(ps.df, ps.d)
    made = H.built(spark, s, jobs(budgets, methods))
    # the workloads of all sizes are counted in one scan
    q = _union([workload.queries(spark, s.grid, size, n_queries).withColumn("qid", F.col("qid") + i * n_queries).withColumn("query_size", F.lit(repr(float(size)))) for i, size in enumerate(sizes)])
    return _named(_with_boxes(_errors(ps, q, s.grid, tuple(sizes), n_queries, made, "query_size"), made), ps.name, F.col("query_size").cast("double"))


def bucket_sweep(spark: SparkSession, sf_dir: str, sets=("P1", "P2", "P3", "P4", "P5", "P6", "P7", "P8"), budgets=BUDGETS, n_queries: int = QUERIES) -> DataFrame:
    """Error against the number of boxes, at a query size of 5 %."""
    return _of_sets(lambda n: sweep_set(spark, point_set(spark, sf_dir, n), budgets, (0.05,), n_queries), sets)


def size_sweep(spark: SparkSession, sf_dir: str, sets=("P1", "P2", "P3", "P4", "P5", "P6", "P7", "P8"), sizes=SIZES, n_queries: int = QUERIES) -> DataFrame:
    """Error against the query size, at 500 boxes."""
    return _of_sets(lambda n: sweep_set(spark, point_set(spark, sf_dir, n), (500,), sizes, n_queries), sets)


def layouts(spark: SparkSession, sf_dir: str, name: str = "P3", p: int = 50) -> DataFrame:
    """Boxes of every method with 50 boxes on one set."""
    ps = point_set(spark, sf_dir, name)
    return measures.layout(H.boxes_frame(spark, build(H.Summary.of(ps.df, ps.d), (p,)), ps.d), ps.d)


def grid_resolution(spark: SparkSession, sf_dir: str, sets=("P2", "P7", "P8"), p: int = 500, n_queries: int = QUERIES) -> DataFrame:
    """min_skew on 10^4 against 10^6 cells, in three dimensions."""
    parts = []
    for n in sets:
        ps = point_set(spark, sf_dir, n)
        s = H.KeptSummary.of(ps.df, ps.d)
        made = H.built(spark, s, {f"min_skew|{c}": partial(H.min_skew, p=p, count=c) for c in (10_000, 1_000_000)})
        q = workload.queries(spark, s.grid, 0.05, n_queries)
        parts.append(_with_boxes(_errors(ps, q, s.grid, (0.05,), n_queries, made), made).select(F.lit(n).alias("point_set"), F.split("hist_id", r"\|")[1].cast("int").alias("grid_cells"), "e_rel", "boxes"))
    return _union(parts)


def uniform_control(spark: SparkSession, sf_dir: str, sets=("C1", "C2", "C3"), n_queries: int = QUERIES) -> DataFrame:
    """On uniform sets the forest should not lose to the equal-width grid."""
    return _union([sweep_set(spark, point_set(spark, sf_dir, n), (100, 500), (0.05,), n_queries, ("box_forest", "equal_width")) for n in sets])


def gap_queries(spark: SparkSession, sf_dir: str, sets=("P1", "P3"), p: int = 100, n_queries: int = QUERIES) -> DataFrame:
    """Tree against forest, on queries that touch hot regions of the tree and on those in the gap."""
    parts = []
    for n in sets:
        ps = point_set(spark, sf_dir, n)
        s = H.KeptSummary.of(ps.df, ps.d)
        made = H.built(spark, s, {"box_tree": partial(H.box_tree, budget=p, count_root=True), "box_forest": partial(H.box_forest, p=p)})
        buckets = H.boxes_frame(spark, made, ps.d)
        q = workload.queries(spark, s.grid, 0.005, n_queries)
        hot = buckets.where("hist_id = 'box_tree' and depth = 1").alias("b")
        near = q.alias("q").join(F.broadcast(hot), estimate.G.meets(ps.d, "b", "q")).select("q.qid").distinct().withColumn("place", F.lit("hot"))
        q = q.join(near, "qid", "left").withColumn("place", F.coalesce("place", F.lit("gap")))
        parts.append(_errors(ps, q, s.grid, (0.005,), n_queries, made, "place").select("hist_id", "place", "e_rel", "n_queries", F.lit(n).alias("point_set")))
    return _union(parts)


def overlap_diagnosis(spark: SparkSession, sf_dir: str, sets=("P1", "P3"), sizes=SIZES, n_queries: int = QUERIES) -> DataFrame:
    """How many boxes a query holds, cuts, misses; the share held should grow with the query size."""
    parts = []
    for n in sets:
        ps = point_set(spark, sf_dir, n)
        s = H.Summary.of(ps.df, ps.d)
        made = build(s, (500,), ("box_forest", "min_skew"))
        buckets = H.boxes_frame(spark, made, ps.d)
        for size in sizes:
            o = estimate.overlap_profile(buckets, workload.queries(spark, s.grid, size, n_queries), ps.d)
            parts.append(_with_boxes(o.groupBy("hist_id").agg(F.sum("inside").alias("inside"), F.sum("cut").alias("cut")), made).select(F.lit(n).alias("point_set"), "hist_id", F.lit(size).alias("query_size"), (F.col("inside") / F.nullif(F.col("inside") + F.col("cut"), F.lit(0))).alias("inside_share"), "boxes"))
    return _union(parts)


def detection_ablation(spark: SparkSession, sf_dir: str, name: str = "P3", budget: int = 16, limit_cells: int = 64) -> DataFrame:
    """Regions and work of one detection: shortcuts on and off, no shrinking, k, order."""
    ps = point_set(spark, sf_dir, name)
    items = H.Summary.of(ps.df, ps.d, fine=limit_cells, exact_limit=0).items
    rows = []
    settings = [("all", {}), ("no_rank_test", {"accelerate": ALL - {"rank_test"}}), ("no_strip_filter", {"accelerate": ALL - {"strip_filter"}}), ("no_tail_prune", {"accelerate": ALL - {"tail_prune"}}), ("none", {"accelerate": frozenset()}), ("no_shrink", {"shrink": False}), ("densest", {"order": "densest"})]
    for label, kw in settings:
        c: Counter = Counter()
        found = sweep(items, budget, budget, counters=c, **kw)
        rows.append((label, 1.0, len(found), sum(b.n for b in found), c["anchors_tested"], c["anchors_pruned"], c["items_counted"]))
    for k in (1.5, 2.0, 4.0):
        c = Counter()
        found = sweep(items, k * budget, budget, counters=c)
        rows.append(("all", k, len(found), sum(b.n for b in found), c["anchors_tested"], c["anchors_pruned"], c["items_counted"]))
    return spark.createDataFrame(rows, "setting string, k double, regions long, points long, anchors_tested long, anchors_pruned long, items_counted long")


def policy_ablation(spark: SparkSession, sf_dir: str, sets=("P1", "P3", "P5"), p: int = 100, n_queries: int = QUERIES) -> DataFrame:
    """Budgets by skew, by frequency, equally; the two extents of segments; slack in merging."""
    parts = []
    for n in sets:
        ps = point_set(spark, sf_dir, n)
        s = H.KeptSummary.of(ps.df, ps.d)
        forest = {x: {"opt": Options(policy=x)} for x in ("skew", "freq", "equal")} | {"grid_extent": {"extent": "grid"}, "slack": {"slack": 0.1}, "relax": {"opt": Options(on_empty="relax")}}
        made = H.built(spark, s, {f"{x}|{p}": partial(H.box_forest, p=p, **kw) for x, kw in forest.items()})
        q = workload.queries(spark, s.grid, 0.05, n_queries)
        parts.append(_named(_errors(ps, q, s.grid, (0.05,), n_queries, made), n, 0.05))
    return _union(parts)


def scaling(spark: SparkSession, sf_dir: str, name: str = "P3", grids=(64, 128, 256, 512, 1024, 2048), budget: int = 50) -> DataFrame:
    """Work of a whole tree on all points of a set, as cells of growing resolution; ``grid`` 0: the summary
    that the builders use, crowded cells cut again."""
    ps = point_set(spark, sf_dir, name)
    rows = []
    for g in (*grids, 0):
        s = H.Summary.of(ps.df, ps.d, fine=g or None)
        c: Counter = Counter()
        t0 = time.time()
        boxes = grow(s.items, budget, s.grid, Options(), c)
        rows.append((g, s.items.total, len(s.leaves.n), len(boxes), c["anchors_tested"], c["windows_tested"], c["rounds"], time.time() - t0))
    return spark.createDataFrame(rows, "grid int, points long, n long, boxes long, anchors_tested long, windows_tested long, rounds long, seconds double")


def leaderboard(spark: SparkSession, sf_dir: str, sets=("P1", "P3", "P5", "P7"), budgets=(50, 250), n_queries: int = QUERIES) -> DataFrame:
    return workload.leaderboard(bucket_sweep(spark, sf_dir, sets, budgets, n_queries), ["point_set", "budget"])


def baseline_variants(spark: SparkSession, sf_dir: str, sets=("P1", "P3", "P8"), p: int = 200, n_queries: int = QUERIES) -> DataFrame:
    """Variants of the baselines and of the tree: refined splits, equal runs, bucket numbers per round, k > 1."""
    parts = []
    for n in sets:
        ps = point_set(spark, sf_dir, n)
        s = H.KeptSummary.of(ps.df, ps.d)
        made = {
            "min_skew": partial(H.min_skew, p=p), "min_skew_refined": partial(H.refined_min_skew, p=p),
            "gen_hist": partial(H.gen_hist, p=p), "gen_hist_5_per_round": partial(H.gen_hist, p=p, per_round=5),
            "hilbert_uniform": partial(H.hilbert_rtree, p=p), "hilbert_equal": partial(H.hilbert_rtree, p=p, grouping="equal"),
            "forest": partial(H.box_forest, p=p), "forest_k2": partial(H.box_forest, p=p, opt=Options(k=2.0, on_empty="relax")), "forest_densest": partial(H.box_forest, p=p, opt=Options(order="densest")),
        }
        made = H.built(spark, s, {f"{k}|{p}": job for k, job in made.items()})
        q = workload.queries(spark, s.grid, 0.05, n_queries)
        parts.append(_named(_errors(ps, q, s.grid, (0.05,), n_queries, made), n, 0.05))
    return _union(parts)
