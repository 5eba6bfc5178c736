"""The engine against brute force and its own invariants."""

import itertools
from collections import Counter

import numpy as np
import pytest

from boxforest.operators import estimate, histograms as H, measures, workload
from boxforest.operators.detect import exhaustive
from boxforest.operators.kernel import ALL, Grid, Items, Options, divisors, grow, merge, segment_grid, segments, shares_of, skew, sweep, window_sides
from boxforest.plans import experiments
from boxforest.sources.points import PointSet, point_set


def points(seed, n=120, d=2):
    rng = np.random.default_rng(seed)
    x = rng.random((n, d))
    x[: n // 2] = 0.3 + 0.05 * x[: n // 2]
    return np.round(x, 2)  # ties


def brute_windows(x, s, f):
    """All windows at any corner of coordinates, by plain loops."""
    sides = (x.max(0) - x.min(0)) * s ** (-1 / x.shape[1])
    for corner in itertools.product(*(sorted(set(x[:, k])) for k in range(x.shape[1]))):
        at = [p for p in x if all(c <= v <= c + w for v, c, w in zip(p, corner, sides))]
        if len(at) * f >= len(x):
            yield corner, np.array(at)


@pytest.mark.parametrize("d", [1, 2, 3])
@pytest.mark.parametrize("seed", range(3))
def test_sweep_boxes_are_tight_disjoint_and_among_all_windows(d, seed):
    x = points(seed, 60, d)
    found = sweep(Items.points(x), 8, 8)
    all_boxes = {(tuple(a.min(0)), tuple(a.max(0)), len(a)) for _, a in brute_windows(x, 8, 8)}
    assert len(found) <= 8
    for b in found:
        inside = ((x >= b.lo) & (x <= b.hi)).all(axis=1).sum()
        assert inside == b.n and b.n * 8 >= len(x)
    for a, b in itertools.combinations(found, 2):
        assert not ((a.lo <= b.hi).all() and (b.lo <= a.hi).all())
    if found:
        first = found[0]
        assert (tuple(first.lo), tuple(first.hi), first.n) in all_boxes
    else:
        assert not all_boxes


@pytest.mark.parametrize("d", [2, 3])
def test_shortcuts_change_no_box(d):
    items = Items.points(points(7, 100, d))
    want = [(tuple(b.lo), tuple(b.hi), b.n) for b in sweep(items, 10, 10)]
    for off in [*ALL, *[ALL]]:
        acc = frozenset() if off is ALL else ALL - {off}
        c = Counter()
        assert [(tuple(b.lo), tuple(b.hi), b.n) for b in sweep(items, 10, 10, accelerate=acc, counters=c)] == want
        assert c["windows_tested"] >= len(want)


def test_order_of_rows_does_not_matter():
    x = points(3)
    grid = Grid(x.min(0), x.max(0), 20)
    a = [(tuple(b.lo), b.n, b.parent) for b in grow(Items.points(x), 12, grid, Options())]
    b = [(tuple(b.lo), b.n, b.parent) for b in grow(Items.points(x[::-1]), 12, grid, Options())]
    assert a == b


def test_four_corners():
    c = np.array([[0, 0], [0, 1], [1, 0], [1, 1]], float)
    x = np.concatenate([p + 0.001 * np.random.default_rng(i).random((50, 2)) for i, p in enumerate(c)])
    assert len(sweep(Items.points(x), 4, 4)) == 4
    assert len(sweep(Items.points(x), 2, 2)) == 0 and len(sweep(Items.points(x), 3, 3)) == 0


@pytest.mark.parametrize("x", [np.zeros((0, 2)), np.ones((1, 2)), np.ones((9, 2)), np.array([[i, 5.0] for i in range(20)]), np.array([[0, 0], [1, 1.0]])])
def test_degenerate_sets(spark, x):
    items = Items.points(x)
    grid = Grid(x.min(0), x.max(0), 10) if len(x) else Grid(np.zeros(2), np.zeros(2), 1)
    s = H.Summary(items, grid, 2)
    for name, build in H.BUILDERS.items():
        for budget in (1, 2, 50):
            boxes = build(s, budget)
            assert sum(b.n for b in boxes if b.parent < 0) == len(x), name
            for r in H.rows_of(name, boxes, 2):
                assert np.isfinite(r[14]) and np.isfinite(r[15])


def test_skew_closed_form():
    x = points(5, 200)
    grid = Grid(x.min(0), x.max(0), 10)
    items = Items.points(x)
    w = (grid.hi - grid.lo) / 10
    full = 0.0
    c = grid.cell(x)
    for i in range(10):
        for j in range(10):
            full += (((c == (i, j)).all(axis=1)).sum() - len(x) / 100) ** 2
    assert np.isclose(skew(items, grid.lo, grid.hi, grid), full)
    assert w.min() > 0


def test_shares_and_divisors():
    assert shares_of([9000.0, 40.0], 2) == [2, 0] and shares_of([0.0, 0.0], 3) == [0, 0] and sum(shares_of([1, 1, 1], 7)) == 7
    assert divisors(1) == (2.0, 2.0) and divisors(5) == (5.0, 5.0) and divisors(5, 2) == (10.0, 5.0)
    assert segment_grid(50, 2) == [7, 7] and segment_grid(500, 2) == [22, 22] and segment_grid(1000, 2) == [32, 31] and segment_grid(500, 3) == [8, 8, 7]
    assert np.allclose(window_sides(np.array([[0, 0], [8, 4.0]]), 4, False), [4, 2])


def test_uniform_lattice_forest_is_the_grid():
    x = np.array([[i, j] for i in range(20) for j in range(20)], float)
    s = H.Summary(Items.points(x), Grid(x.min(0), x.max(0), 20), 2)
    strict = H.box_forest(s, 16, extent="grid", strict=True)
    roots = [b for b in strict if b.parent < 0]
    assert len(roots) == len(H.equal_width(s, 16)) == 16 and {b.n for b in roots} == {25}
    assert len(merge(segments(s.items, s.grid, 16, "grid"), s.grid, 16, "grid")) <= 16


def test_trees_nest_and_count(spark):
    for seed, d in ((1, 2), (2, 3)):
        x = points(seed, 400, d)
        s = H.Summary(Items.points(x), Grid(x.min(0), x.max(0), 10), d)
        for boxes in (H.box_tree(s, 20), H.box_forest(s, 20)):
            for b in boxes:
                assert ((x >= b.lo) & (x <= b.hi)).all(axis=1).sum() == b.n
                if b.parent >= 0:
                    p = boxes[b.parent]
                    assert (p.lo <= b.lo).all() and (b.hi <= p.hi).all()


def test_three_ways_to_estimate_agree(spark):
    x = points(11, 500)
    s = H.Summary(Items.points(x), Grid(x.min(0), x.max(0), 20), 2)
    b = H.boxes_frame(spark, {"t": H.box_tree(s, 15)}, 2)
    q = workload.queries(spark, s.grid, 0.1, 20)
    flat = {r.qid: r.est for r in estimate.flattened(b, q, 2).collect()}
    nested = {r.qid: r.est for r in estimate.hierarchical(b, q, 2).where("parent_id is null").collect()}
    rows = [r.asDict() for r in b.collect()]
    for r in q.collect():
        up, _ = estimate.bottom_up(rows, [r.lo0, r.lo1], [r.hi0, r.hi1])
        assert np.isclose(flat[r.qid], nested[r.qid]) and np.isclose(up, flat[r.qid])


def test_truth_by_grid_is_exact(spark):
    x = points(4, 300, 3)
    p = spark.createDataFrame([tuple(map(float, r)) for r in x], "x0 double, x1 double, x2 double")
    g = Grid(x.min(0), x.max(0), 1)
    q = workload.queries(spark, g, 0.2, 30)
    fast = {r.qid: r.actual for r in workload.truth(p, q, 3, g, 8).collect()}
    slow = {r.qid: r.actual for r in workload.truth_nested(p, q, 3).collect()}
    assert fast == slow


def test_exhaustive_matches_loops(spark):
    x = points(9, 40)
    p = spark.createDataFrame([tuple(map(float, r)) for r in x], "x0 double, x1 double")
    got = {(r.lo0, r.lo1, r.freq) for r in exhaustive(p, 2, 8, 8).collect()}
    assert got == {(c[0], c[1], len(a)) for c, a in brute_windows(x, 8, 8)}


def test_hilbert_is_a_curve():
    c = np.array([[i, j] for i in range(8) for j in range(8)])
    order = np.argsort(H.hilbert_index(c, 3))
    assert sorted(H.hilbert_index(c, 3)) == list(range(64))
    assert (np.abs(np.diff(c[order], axis=0)).sum(axis=1) == 1).all()


def test_crowded_cells_are_cut_again(spark):
    """A far outlier puts 6,000 points of four clusters into one cell; the forest still tells them apart."""
    rows = [(float(c % 2 * 10 + i % 40 / 100), float(c // 2 * 10 + i // 40 / 100)) for c in range(4) for i in range(1500)] + [(1e9, 1e9)]
    points = spark.createDataFrame(rows, "x0 double, x1 double")
    s = H.Summary.of(points, 2)
    assert s.items.total == s.leaves.n.sum() == 6001 and len(s.items.n) == 2 and len(s.leaves.n) > 1000
    boxes = H.box_forest(s, 60)
    assert sum(b.n == 1500 and (b.hi - b.lo < 1).all() for b in boxes) == 4
    bad = measures.check_histogram(H.boxes_frame(spark, {"f": boxes}, 2), points, 2, 60).where("violations > 0").collect()
    assert not bad


def test_budgets_are_built_as_asked(spark):
    """30 points, a budget of 20: no quarter of the items, and the rows tell how many boxes there are."""
    points = spark.createDataFrame([(float(i), float(i * 7 % 30)) for i in range(30)], "x0 double, x1 double")
    s = H.Summary.of(points, 2)
    made = experiments.build(s, (20,), ("hilbert_rtree", "min_skew", "equal_width"))
    assert all(10 < len(b) <= 20 for b in made.values())
    got = experiments.sweep_set(spark, PointSet("t", points, 2), (20,), (0.05,), 10, ("min_skew",)).collect()
    assert [r.boxes for r in got] == [len(made["min_skew|20"])]


def test_experiments_run_the_whole_workload(monkeypatch):
    """The registered sweeps ask for 100,000 queries on every set."""
    from boxforest.queries import Q

    asked = []
    monkeypatch.setattr(experiments, "point_set", lambda *a: None)
    monkeypatch.setattr(experiments, "_union", lambda parts: None)
    monkeypatch.setattr(experiments, "sweep_set", lambda spark, ps, budgets, sizes, n, *a: asked.append(n))
    for name in ("experiment_bucket_sweep", "experiment_size_sweep"):
        Q[name](None, "")
    assert asked == [100_000] * 16


def test_queries_read_all_rows(spark, tmp_path):
    """sql_hot_regions sees every event and holds a region against its own partition; no cut query is registered."""
    from boxforest.queries import Q
    from boxforest.queries_relational import Q as all_queries

    rows = [(i, p, float(i % 7)) for p, n in enumerate((40, 60, 80, 400)) for i in range(n)]
    spark.createDataFrame([(4 * k + 1, u, v) for k, (_, u, v) in enumerate(rows)], "event_id long, user_id long, value double").write.parquet(f"{tmp_path}/events.parquet")
    got = all_queries["sql_hot_regions"](spark, str(tmp_path)).collect()
    assert got[0].violations == 0 and spark.table("bf_points").count() == len(rows)
    assert "exhaustive_embeddings" not in Q


def test_scaling_takes_whole_inputs(spark, monkeypatch):
    """9,000 points, more than any prefix of old: every row is about all of them, at growing resolution."""
    df = spark.range(9000).selectExpr("cast(id % 97 as double) x0", "cast(id as double) x1")
    monkeypatch.setattr(experiments, "point_set", lambda *a: PointSet("t", df, 2))
    got = experiments.scaling(spark, "").collect()
    assert all(r.points == 9000 for r in got) and max(r.n for r in got) > 8000 and got[0].n < got[3].n


def test_no_option_without_effect():
    with pytest.raises(TypeError):
        Options(redistribute=True)


def test_greedy_splits_go_on_where_marginals_are_flat():
    """Two diagonal blocks: no single cut lowers the error, two do."""
    a = np.zeros((8, 8))
    a[:4, :4] = a[4:, 4:] = 5
    for p in (1, 2, 3, 4, 6):
        parts = H._split(a, [((0, 0), a.shape)], p)
        assert len(parts) == min(p, 4)
        seen = np.zeros_like(a)
        for (x0, y0), (x1, y1) in parts:
            seen[x0:x1, y0:y1] += 1
        assert (seen == 1).all()
    assert all(np.ptp(a[x0:x1, y0:y1]) == 0 for (x0, y0), (x1, y1) in H._split(a, [((0, 0), a.shape)], 4))


def test_greedy_splits_spend_the_budget_on_a_saw_tooth(spark, sf):
    ps = point_set(spark, sf, "P5")
    s = H.Summary.of(ps.df, ps.d)
    made = H.min_skew(s, 60)
    assert len(made) == 60 and sum(b.n for b in made) == ps.df.count()


def test_executors_need_no_copy_of_the_package(tmp_path):
    """The table function in a session whose Python workers cannot import the package."""
    import os
    import subprocess
    import sys

    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    code = f"""
import sys
sys.path.insert(0, {root!r})
from pyspark.sql import SparkSession
from boxforest.plans import sqlapi
s = SparkSession.builder.master("local[2]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "2").getOrCreate()
sqlapi.register(s)
s.createDataFrame([(float(i % 5), float(i % 3)) for i in range(40)] + [(100.0, 100.0)], "x0 double, x1 double").createOrReplaceTempView("pts")
print("rows", len(s.sql("select * from hot_regions(table(pts), 2.0, 2.0)").collect()))
"""
    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    out = subprocess.run([sys.executable, "-c", code], capture_output=True, text=True, cwd=tmp_path, env=env, timeout=300)
    assert "rows" in out.stdout, out.stderr[-2000:]


@pytest.mark.parametrize("d", [1, 2, 3])
def test_no_points(spark, d):
    """Empty sets: no boxes from any builder, estimates and counts of zero."""
    from boxforest.operators import detect

    none = spark.createDataFrame([], ", ".join(f"x{k} double" for k in range(d)))
    s = H.Summary.of(none, d)
    made = {name: build(s, 10) for name, build in H.BUILDERS.items()}
    assert not any(b.n for boxes in made.values() for b in boxes)
    assert H.equal_width_frame(none, d, 10).collect() == [] and detect.window_width(none, 0, d, 2.0) == 0.0
    assert detect.projected_frequency(none, 0, 1.0).collect() == []
    q = workload.queries(spark, s.grid, 0.05, 5)
    assert [r.actual for r in workload.truth_nested(none, q, d).collect()] == [0] * 5
    assert [r.actual for r in workload.truth(none, q, d, s.grid).collect()] == [0] * 5


def test_density_of_hot_regions():
    """A region that passes the test has a relative density of s / f or more, and a box holds at most f of them."""
    x = points(4, 200)
    items = Items.points(x)
    side = x.max(axis=0) - x.min(axis=0)
    for s, f in ((4, 2), (8, 4), (16, 5)):
        found = sweep(items, s, f)
        assert len(found) <= f
        for b in found:
            assert (b.n / len(x)) / np.prod(side * s ** -0.5 / side) >= s / f - 1e-9


@pytest.mark.parametrize("d", [1, 2, 3])
def test_counts_by_ranks_match_the_nested_loop(spark, monkeypatch, d):
    """Ties, points on the sides of boxes, empty and inverted boxes, several chunks in a task."""
    monkeypatch.setattr(workload, "CHUNK", 150)
    rng = np.random.default_rng(d)
    x = np.round(rng.random((700, d)), 1 if d == 1 else 2)
    lo = np.round(rng.random((300, d)), 2) - 0.1
    hi = lo + np.round(rng.random((300, d)) * 0.6 - 0.05, 2)
    p = spark.createDataFrame(x.tolist(), [f"x{k}" for k in range(d)]).repartition(2)
    q = spark.createDataFrame([(i, *(float(v) for k in range(d) for v in (lo[i, k], hi[i, k]))) for i in range(300)], ", ".join(["qid long", *(f"lo{k} double, hi{k} double" for k in range(d))]))
    want = {r.qid: r.actual for r in workload.truth_nested(p, q, d).collect()}
    assert {r.qid: r.actual for r in workload.truth_ranked(p, q, d).collect()} == want and any(want.values())
    assert set(r.actual for r in workload.truth_ranked(p.limit(0), q, d).collect()) == {0}


def test_average_errors_match_the_joins(spark):
    """Points on lines give boxes without volume; both ways to estimate and to average agree."""
    rows = [(float(i % 7), float(i * 37 % 100)) for i in range(500)] + [(i / 90, i / 50) for i in range(300)]
    p = spark.createDataFrame(rows, "x0 double, x1 double")
    s = H.Summary.of(p, 2)
    made = H.built(spark, s, experiments.jobs((5, 60)))
    assert {k: [(tuple(b.lo), tuple(b.hi), b.n, b.parent) for b in v] for k, v in made.items()} == {k: [(tuple(b.lo), tuple(b.hi), b.n, b.parent) for b in v] for k, v in experiments.build(s, (5, 60)).items()}
    q = workload.queries(spark, s.grid, 0.05, 200)
    slow = workload.errors(workload.truth_nested(p, q, 2), estimate.flattened(H.boxes_frame(spark, made, 2), q, 2))
    want = {r.hist_id: r.e_rel for r in workload.average_relative_error(slow).collect()}
    got = {r.hist_id: (r.e_rel, r.n_queries) for r in workload.average_errors(workload.truth_ranked(p, q, 2), q, {k: H.rows_of(k, v, 2) for k, v in made.items()}, 2).collect()}
    assert got.keys() == want.keys() and all(np.isclose(e, want[k]) and n == 200 for k, (e, n) in got.items())
    assert any(b.n and (b.hi == b.lo).any() for v in made.values() for b in v)


@pytest.mark.parametrize("d", [2, 3])
def test_kept_summaries_build_what_summaries_in_memory_do(spark, d, monkeypatch):
    """Crowded cells inside crowded cells, more jobs than tasks; of the cells only crowded ones reach the driver."""
    rows = [tuple(float(i * p % 101) for p in (37, 53, 71)[:d]) for i in range(900)] + [tuple(1e-5 * (i * p % 13) for p in (3, 5, 7)[:d]) for i in range(400)] + [(0.5,) * d] * 50 + [(1e6,) * d]
    p = spark.createDataFrame(rows, ", ".join(f"x{k} double" for k in range(d)))
    plain = lambda made: {k: [(tuple(b.lo), tuple(b.hi), b.n, b.parent, b.skew) for b in v] for k, v in made.items()}
    s = H.Summary.of(p, d)
    assert s.items.inner
    want = plain(experiments.build(s, (5, 60)))
    fetched, to_arrow = [], type(p).toArrow
    monkeypatch.setattr(type(p), "toArrow", lambda df: fetched.append(t := to_arrow(df)) or t)
    k = H.KeptSummary.of(p, d)
    assert (k.grid.lo == s.grid.lo).all() and k.grid.g == s.grid.g
    assert plain(H.built(spark, k, experiments.jobs((5, 60)))) == want
    assert fetched and sum(map(len, fetched)) < len(s.leaves.n) and all(x > 1 for t in fetched for x in t["cnt"].to_pylist())
    none = H.built(spark, H.KeptSummary.of(p.limit(0), d), experiments.jobs((5,)))
    assert none == {n: job(H.Summary.of(p.limit(0), d)) for n, job in experiments.jobs((5,)).items()}


def test_experiments_keep_the_cells_on_the_executors(spark, sf, monkeypatch):
    monkeypatch.setattr(H.Summary, "of", None)
    for f in (experiments.grid_resolution, experiments.uniform_control, experiments.policy_ablation, experiments.baseline_variants):
        sets = {"sets": ("P8",)} if f is experiments.grid_resolution else {"sets": ("P3",)}
        assert f(spark, sf, n_queries=50, **sets).count()


@pytest.mark.parametrize("name", ["gap_queries", "uniform_control", "baseline_variants", "bucket_sweep", "grid_resolution", "leaderboard", "policy_ablation", "size_sweep"])
def test_large_workloads_list_no_pairs(spark, sf, monkeypatch, name):
    """Neither the border cells of all queries nor all pairs of queries and boxes become rows, and no table goes
    to the driver as Python objects."""
    from pyspark.sql.classic.dataframe import DataFrame

    def no(*a, **k):
        raise AssertionError("rows for every pair")

    for where, what in ((workload, "truth"), (estimate, "flattened"), (DataFrame, "toPandas")):
        monkeypatch.setattr(where, what, no)
    kw = {"sets": ("P5",) if name != "grid_resolution" else ("P7",), "n_queries": 600}
    assert getattr(experiments, name)(spark, sf, **kw).count() > 0


def test_projected_counts_are_running_counts(spark):
    """Ties, groups and a single place; no frame that is summed anew for every anchor."""
    from boxforest.operators import detect

    x = np.round(np.random.default_rng(5).random(400) * 9, 1)
    p = spark.createDataFrame([(float(v), i % 3) for i, v in enumerate(x)], "x0 double, g int")
    for width in (0.0, 0.5, 3.0, 20.0):
        got = detect.projected_frequency(p, 0, width)
        assert "RangeFrame" not in got._jdf.queryExecution().toString()
        assert {r.anchor: r.n for r in got.collect()} == {a: int(((x >= a) & (x <= a + width)).sum()) for a in set(x.tolist())}
    of = np.arange(400) % 3
    assert {(r.g, r.anchor): r.n for r in detect.projected_frequency(p, 0, 0.5, "g").collect()} == {(int(k), a): int(((x >= a) & (x <= a + 0.5) & (of == k)).sum()) for k in range(3) for a in set(x[of == k].tolist())}
    same = spark.createDataFrame([(2.0,)] * 5, "x0 double")
    assert [tuple(r) for r in detect.projected_frequency(same, 0, 0.0).collect()] == [(2.0, 5)]


def test_two_ways_to_a_tree_are_bounded(spark, sf, monkeypatch):
    """Neither way holds all points: both grow on cells."""
    from boxforest import queries

    seen = []
    grow_trees, of = queries.detect.grow_trees, H.Summary.of
    monkeypatch.setattr(queries.detect, "grow_trees", lambda *a, **k: seen.append(k.get("local")) or grow_trees(*a, **k))
    monkeypatch.setattr(H.Summary, "of", lambda *a, **k: seen.append(not k.get("exact_limit")) or of(*a, **k))
    assert queries.Q["tree_two_ways"](spark, sf).first().violations == 0
    assert len(seen) == 2 and all(seen)


def test_table_function_on_large_partitions(spark):
    """A partition of 30,000 points: regions are disjoint, hold what they say, and have their share."""
    from boxforest.plans import sqlapi

    rng = np.random.default_rng(1)
    x = np.concatenate((rng.random((20_000, 2)), 0.4 + 0.1 * rng.random((10_000, 2))))
    items = sqlapi._items(x)
    assert items.whole and items.total == len(x)
    sqlapi.register(spark)
    spark.createDataFrame(x.tolist(), "x0 double, x1 double").createOrReplaceTempView("bf_large")
    got = spark.sql("SELECT * FROM hot_regions(TABLE(SELECT * FROM bf_large) WITH SINGLE PARTITION, 8, 8)").collect()
    assert got
    for r in got:
        assert ((x >= (r.lo0, r.lo1)) & (x <= (r.hi0, r.hi1))).all(axis=1).sum() == r.freq and r.freq * 8 >= len(x)
    for a, b in itertools.combinations(got, 2):
        assert a.lo0 > b.hi0 or b.lo0 > a.hi0 or a.lo1 > b.hi1 or b.lo1 > a.hi1


def test_published_worked_examples(spark):
    """The operators give the paper's numbers; the registered queries do the same jobs on events."""
    from pyspark.sql import functions as F

    from boxforest.operators import detect
    from boxforest.operators.kernel import Box

    box = lambda *s: spark.createDataFrame([(0, *map(float, s))], "qid long, " + ", ".join(f"lo{k} double, hi{k} double" for k in range(len(s) // 2)))
    flat = spark.createDataFrame([("e", 0, 0.0, 50.0, 100), ("e", 1, 50.0, 80.0, 40), ("e", 2, 80.0, 100.0, 60)], "hist_id string, bucket_id int, lo0 double, hi0 double, freq long")
    assert np.isclose(estimate.flat(flat, box(30, 90), 1).first().est, 110)
    one = spark.createDataFrame([("e", 0, 0.0, 1.0, 0.0, 1.0, 30)], "hist_id string, bucket_id int, lo0 double, hi0 double, lo1 double, hi1 double, freq long")
    actual = spark.createDataFrame([(0, 2)], "qid long, actual long")
    assert np.isclose(workload.errors(actual, estimate.flat(one, box(2 / 3, 1, 0, 1), 2)).first().rel_err, 4)
    x = spark.createDataFrame([(40, 16.0, 20, 4.0)], "f long, s double, cf long, cs double")
    assert x.select((measures.density(F.col("cf"), F.col("cs")) / measures.density(F.col("f"), F.col("s"))).alias("r")).first().r == 2
    x = spark.createDataFrame([("alpha", 22, 8.0, True), ("beta", 7, 8.0, True), ("gamma", 16, 6.0, False)], "region string, f long, s double, same boolean")
    hot = measures.is_hot_region((F.lit(32), F.lit(32.0)), (F.col("f"), F.col("s")), 4, 2, F.col("same"))
    assert {r.region: tuple(r.g) for r in x.select("region", hot.alias("g")).collect()} == {"alpha": (True, True, True, True), "beta": (True, False, True, False), "gamma": (True, True, False, False)}
    rows = [(4 + i % 4, 4 + i // 8) for i in range(22)] + [(4.5, 15), (6, 16)] + [(12 + i, 5) for i in range(6)] + [(0, 0), (20, 20)]
    p = spark.createDataFrame([tuple(map(float, r)) for r in rows], "x0 double, x1 double")
    assert [detect.projected_frequency(p, k, 3.0).agg(F.max("n")).first()[0] for k in range(2)] == [24, 28]
    x = spark.createDataFrame([(0, 1, 9000.0), (0, 2, 40.0)], "parent_id int, bucket_id int, skew double")
    assert {r.bucket_id: r.budget for r in measures.budget_shares(x, 2).collect()} == {1: 2, 2: 0}
    v = lambda *x: np.array(x, float)
    tree = [Box(v(0, 0), v(100, 60), 100, -1, 0), Box(v(5, 25), v(45, 50), 40, 0, 1), Box(v(55, 10), v(95, 35), 36, 0, 1), Box(v(15, 39), v(29, 48), 8, 1, 2), Box(v(21, 27), v(35, 36), 6, 1, 2)]
    b, q = H.boxes_frame(spark, {"e": tree}, 2), box(25, 67, 5, 55)
    nodes = {r.bucket_id: (round(r.own_est, 4), round(r.est, 4)) for r in estimate.hierarchical(b, q, 2).collect()}
    assert nodes == {0: (7.8, 38.1714), 1: (13.0, 19.5714), 2: (10.8, 10.8), 3: (2.2857, 2.2857), 4: (4.2857, 4.2857)}
    assert np.isclose(estimate.flattened(b, q, 2).first().est, 38.171429)
    assert np.isclose(q.select(estimate.as_column(b.collect(), 2, ["lo0", "lo1"], ["hi0", "hi1"]).alias("e")).first().e, 38.171429)


@pytest.mark.parametrize("name", ["example_1_flat", "example_2_density", "example_3_predicate", "example_4_mpf", "example_5_split", "example_6_expression", "example_6_nodes", "example_6_total", "fig1_motivation"])
def test_worked_examples_read_events(spark, sf, tmp_path, name):
    from boxforest.queries import Q

    assert Q[name](spark, sf).count() > 0
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        Q[name](spark, str(tmp_path)).collect()


def test_detection_tests_windows_of_a_strip_at_once():
    import cProfile
    import pstats

    rng = np.random.default_rng(5)
    c = np.stack(np.unravel_index(np.sort(rng.choice(30**3, 9_000, replace=False)), (30,) * 3), axis=1)
    items = Items.cells(c, c + 0.1, c + 0.9, rng.integers(1, 100, len(c)), 30)
    log, run = Counter(), cProfile.Profile()
    found = run.runcall(sweep, items, 300.0, 900.0, counters=log)
    assert len(found) > 20 and log["boxes_tested"] > 30 * log["windows_tested"]
    for i, a in enumerate(found):  # disjoint, counts of their members, dense enough
        assert a.n == items.n[a.at].sum() and a.n * 900 >= items.total
        assert (a.lo == items.lo[a.at].min(axis=0)).all() and (a.hi == items.hi[a.at].max(axis=0)).all()
        assert not any((a.lo <= b.hi).all() and (b.lo <= a.hi).all() for b in found[:i])
    assert pstats.Stats(run).total_calls < 40 * log["windows_tested"]


@pytest.mark.parametrize("d", [2, 3])
def test_tasks_make_the_queries_of_a_workload(spark, monkeypatch, d):
    """To the last bit those of the frame, which is neither collected nor broadcast then."""
    lo = np.array([-3.7, 1 / 3, 1e6])[:d]
    domain = Grid(lo, lo + np.array([1e3 / 7, 0.0, 12345.678])[:d], 8)
    qid, low, high = workload.boxes(domain, (0.05, 0.2), 700)
    for i, size in enumerate((0.05, 0.2)):
        t = workload.queries(spark, domain, size, 700).orderBy("qid").toPandas()
        at = slice(i * 700, (i + 1) * 700)
        assert (qid[at] == t.qid + i * 700).all()
        for k in range(d):
            assert (low[at, k] == t[f"lo{k}"]).all() and (high[at, k] == t[f"hi{k}"]).all()
    ps = point_set(spark, "/root/testdata/sf0.001", "P3" if d == 2 else "P8")
    sent = []
    monkeypatch.setattr(type(spark.sparkContext), "broadcast", lambda self, x, f=type(spark.sparkContext).broadcast: sent.append(x) or f(self, x))
    got = experiments.sweep_set(spark, ps, (20,), (0.05, 0.1), 600, ("equal_width",)).collect()
    assert len(got) == 2 and not any(isinstance(y, np.ndarray) and len(y) >= 600 for x in sent if isinstance(x, tuple) for y in x[:1])
