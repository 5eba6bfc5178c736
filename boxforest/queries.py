"""The engine's queries and their SQL, for ``__spark_entry__.py``.

Rules for comparison: counts are BIGINT, doubles are rounded to six digits on both sides.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import detect, estimate, histograms as H, measures, workload
from .operators.cells import FINE, bounding_box, cell_table, domain
from .operators.kernel import Grid, Options, cells_per_axis, segment_grid
from .plans import experiments
from .sources.points import NAMES, dimension, point_set, points_sql

Q: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
PAPER_SETS = ("P1", "P2", "P3", "P4", "P5", "P6", "P7", "P8")


def query(name: str, sql: str | None = None):
    def add(fn):
        Q[name] = fn
        if sql:
            SQL[name] = sql
        return fn

    return add


def r6(c):
    return F.round(c, 6)


def values(columns: str, *rows: str) -> str:
    return f"SELECT * FROM (VALUES {', '.join(rows)}) t({columns})"


# --- parts of the SQL


def _ax(d: int, pattern: str, sep: str = ", ") -> str:
    return sep.join(pattern.format(k=k) for k in range(d))


def _cell_sql(k: int, g: int, x: str = "x{k}") -> str:
    return f"greatest(0, least({g} - 1, floor(({x.format(k=k)} - lo{k}) / CASE WHEN hi{k} > lo{k} THEN hi{k} - lo{k} ELSE 1.0 END * {g}.0::DOUBLE)))::INT"


def _with(name: str) -> str:
    d = dimension(name)
    return f"WITH p AS ({points_sql(name)}), b AS (SELECT {_ax(d, 'min(x{k}) AS lo{k}, max(x{k}) AS hi{k}')}, count(*) AS n FROM p)"


def _equal_width_sql(d: int, p: int) -> str:
    parts = segment_grid(p, d)
    cells = ", ".join(f"{_cell_sql(k, parts[k])} AS c{k}" for k in range(d))
    boxes = ", ".join(f"lo{k} + c{k} * ((hi{k} - lo{k}) / {parts[k]}) AS blo{k}, lo{k} + (c{k} + 1) * ((hi{k} - lo{k}) / {parts[k]}) AS bhi{k}" for k in range(d))
    number = "0"
    for k in range(d):
        number = f"({number}) * {parts[k]} + c{k}"
    return f"SELECT ({number})::INT AS bucket_id, {boxes}, freq FROM (SELECT {cells}, count(*) AS freq FROM p, b GROUP BY ALL), b"


def _skew_sql(name: str, cells: int, p: int) -> str:
    d = dimension(name)
    g = cells_per_axis(cells, d)
    share = lambda k: f"greatest(0, least(lo{k} + (i{k} + 1) * ((hi{k} - lo{k}) / {g}), bhi{k}) - greatest(lo{k} + i{k} * ((hi{k} - lo{k}) / {g}), blo{k})) / (bhi{k} - blo{k})"
    every = ", ".join(f"range({g}) AS r{k}(i{k})" for k in range(d))
    return f"""{_with(name)}, e AS ({_equal_width_sql(d, p)}),
    o AS (SELECT bucket_id, {', '.join(f'{_cell_sql(k, g)} AS i{k}' for k in range(d))}, count(*) AS n FROM p, b, e WHERE {_ax(d, 'x{k} BETWEEN blo{k} AND bhi{k}', ' AND ')} GROUP BY ALL),
    x AS (SELECT e.bucket_id, {_ax(d, 'i{k}')}, freq, {' * '.join(share(k) for k in range(d))} AS share FROM e, b, {every})
    SELECT bucket_id, round(sum((coalesce(n, 0) - freq * share) ** 2), 3) AS skew FROM x LEFT JOIN o USING (bucket_id, {_ax(d, 'i{k}')}) WHERE share > 0 OR n > 0 GROUP BY bucket_id"""


# --- the worked examples' jobs on the points of P3 (events); tests hold the operators against the published numbers


def _query(spark: SparkSession, *sides: float) -> DataFrame:
    names = ", ".join(f"lo{k} double, hi{k} double" for k in range(len(sides) // 2))
    return spark.createDataFrame([(0, *map(float, sides))], f"qid long, {names}")


def _edge(g: Grid, k: int, share: float) -> float:
    """The place at a share of the domain's side; the ends exactly."""
    lo, hi = float(g.lo[k]), float(g.hi[k])
    return lo if share == 0 else hi if share == 1 else lo + (hi - lo) * share


def _edge_sql(k: int, share: float) -> str:
    return f"lo{k}" if share == 0 else f"hi{k}" if share == 1 else f"lo{k} + (hi{k} - lo{k}) * {share!r}::DOUBLE"


def _sides(g: Grid, box: tuple) -> list[float]:
    return [_edge(g, k, s) for k in range(len(box) // 2) for s in box[2 * k : 2 * k + 2]]


def _boxes(spark: SparkSession, g: Grid, boxes: list[tuple]) -> DataFrame:
    """(qid, lo0, hi0, lo1, hi1) of boxes given by shares of the domain."""
    return spark.createDataFrame([(i, *_sides(g, b)) for i, b in enumerate(boxes)], "qid long, lo0 double, hi0 double, lo1 double, hi1 double")


def _boxes_sql(boxes: list[tuple]) -> str:
    return " UNION ALL ".join(f"SELECT {i} AS id, {', '.join(f'{_edge_sql(k, b[2 * k])} AS a{k}, {_edge_sql(k, b[2 * k + 1])} AS z{k}' for k in range(2))} FROM b" for i, b in enumerate(boxes))


_INSIDE = "x0 BETWEEN a0 AND z0 AND x1 BETWEEN a1 AND z1"
CUTS, EX1_QUERY = (0, 0.5, 0.8, 1), (0.3, 0.9)


@query("example_1_flat", f"""WITH p AS (SELECT x1 AS x0 FROM ({points_sql('P3')})), b AS (SELECT min(x0) AS lo0, max(x0) AS hi0 FROM p),
    c AS (SELECT CASE WHEN x0 < {_edge_sql(0, 0.5)} THEN 0 WHEN x0 < {_edge_sql(0, 0.8)} THEN 1 ELSE 2 END AS i, count(*) AS freq FROM p, b GROUP BY 1),
    e AS (SELECT freq, {_edge_sql(0, 0.3)} AS q, {_edge_sql(0, 0.9)} AS r, {', '.join(f"CASE i {' '.join(f'WHEN {i} THEN {_edge_sql(0, CUTS[i + j])}' for i in range(3))} END AS {n}" for j, n in enumerate('az'))} FROM c, b)
    SELECT 0::BIGINT AS qid, round(sum(greatest(0.0::DOUBLE, least(z, r) - greatest(a, q)) / (z - a) * freq), 6) AS est FROM e""")  # fmt: skip
def example_1_flat(spark, sf):
    """Three boxes of one axis (values of events), a query that cuts the first and the last."""
    p = point_set(spark, sf, "P3").df.select(F.col("x1").alias("x0"))
    g = domain(p, 1, 1)
    cuts, x = [_edge(g, 0, s) for s in CUTS], F.col("x0")
    number = F.when(x < cuts[1], 0).when(x < cuts[2], 1).otherwise(2).cast("int")
    ends = F.array(*map(F.lit, cuts))
    b = p.groupBy(number.alias("bucket_id")).agg(F.count("*").alias("freq")).select(F.lit("ex1").alias("hist_id"), "bucket_id", F.get(ends, F.col("bucket_id")).alias("lo0"), F.get(ends, F.col("bucket_id") + 1).alias("hi0"), "freq")
    return estimate.flat(b, _query(spark, *[_edge(g, 0, s) for s in EX1_QUERY]), 1).select("qid", r6("est").alias("est"))


TOP_THIRD = (0, 1, 2 / 3, 1)


@query("fig1_motivation", f"""{_with('P3')}, x AS ({_boxes_sql([TOP_THIRD])}), e AS (SELECT n * ((hi1 - a1) / (hi1 - lo1)) AS est, (SELECT count(*) FROM p, x WHERE {_INSIDE}) AS actual FROM b, x)
    SELECT round(est, 6) AS est, actual, round(abs(actual - est) / greatest(1, actual), 6) AS rel_err FROM e""")  # fmt: skip
def fig1_motivation(spark, sf):
    """One box over all events, which cluster outside the query, a third of the box."""
    ps = point_set(spark, sf, "P3")
    box = bounding_box(ps.df, 2).select(F.lit("one").alias("hist_id"), F.lit(0).alias("bucket_id"), "lo0", "hi0", "lo1", "hi1", "freq")
    q = _boxes(spark, domain(ps.df, 2, 1), [TOP_THIRD])
    e = workload.errors(workload.truth_nested(ps.df, q, 2), estimate.flat(box, q, 2))
    return e.select(r6("est").alias("est"), "actual", r6("rel_err").alias("rel_err"))


LOW_QUARTER = (0, 0.5, 0, 0.5)


@query("example_2_density", f"""{_with('P3')}, x AS ({_boxes_sql([LOW_QUARTER])}), c AS (SELECT count(*) AS cf FROM p, x WHERE {_INSIDE}),
    r AS (SELECT (cf / ((z0 - a0) * (z1 - a1))) / (n / ((hi0 - lo0) * (hi1 - lo1))) AS r FROM b, x, c) SELECT round(r, 6) AS relative_density, r >= 2 AS hot FROM r""")  # fmt: skip
def example_2_density(spark, sf):
    """A quarter of the box of all events."""
    ps = point_set(spark, sf, "P3")
    q = _boxes(spark, domain(ps.df, 2, 1), [LOW_QUARTER])
    inner = q.join(workload.truth_nested(ps.df, q, 2), "qid").select(F.col("actual").alias("cf"), estimate.G.volume(2).alias("cs"))
    x = inner.crossJoin(bounding_box(ps.df, 2).select(F.col("freq").alias("f"), estimate.G.volume(2).alias("s")))
    ratio = measures.density(F.col("cf"), F.col("cs")) / measures.density(F.col("f"), F.col("s"))
    return x.select(r6(ratio).alias("relative_density"), (ratio >= 2).alias("hot"))


#: Region, its sides, its share of the size, whether it has the box's shape.
REGIONS = [("alpha", (0, 0.5, 0, 0.5), 0.25, True), ("beta", (0.5, 1, 0.5, 1), 0.25, True), ("gamma", (0, 1, 0, 0.1875), 0.1875, False)]


@query("example_3_predicate", f"""{_with('P3')}, x AS ({_boxes_sql([r[1] for r in REGIONS])}), c AS (SELECT id, count(x0) AS f FROM x LEFT JOIN p ON {_INSIDE} GROUP BY id),
    t AS (SELECT * FROM (VALUES {', '.join(f"({i}, '{r[0]}', {r[2]}::DOUBLE, {str(r[3]).lower()})" for i, r in enumerate(REGIONS))}) t(id, region, size, same))
    SELECT region, size * 4 <= 1 AS size_ok, f * 2 >= n AS freq_ok, same AS shape_ok, size * 4 <= 1 AND f * 2 >= n AND same AS hot FROM t JOIN c USING (id), b""")  # fmt: skip
def example_3_predicate(spark, sf):
    ps = point_set(spark, sf, "P3")
    count = workload.truth_nested(ps.df, _boxes(spark, domain(ps.df, 2, 1), [r[1] for r in REGIONS]), 2)
    named = spark.createDataFrame([(i, r[0], r[2], r[3]) for i, r in enumerate(REGIONS)], "qid long, region string, s double, same boolean")
    x = named.join(count, "qid").crossJoin(bounding_box(ps.df, 2).select("freq"))
    got = measures.is_hot_region((F.col("freq"), F.lit(1.0)), (F.col("actual"), F.col("s")), 4, 2, F.col("same"))
    return x.select("region", got.alias("g")).select("region", "g.*")


@query("example_4_mpf", f"""{_with('P3')}, a AS ({' UNION ALL '.join(f"SELECT '{x}' AS axis, max(c) AS projected FROM (SELECT count(*) OVER (ORDER BY x{k} RANGE BETWEEN CURRENT ROW AND w FOLLOWING) AS c FROM (SELECT x{k}, (hi{k} - lo{k}) * 0.5::DOUBLE AS w FROM p, b))" for k, x in enumerate('xy'))})
    SELECT axis, projected, projected * 2 >= n AS enough FROM a, b""")  # fmt: skip
def example_4_mpf(spark, sf):
    """The most events that lie in one window of an axis, for s = 4 and f = 2."""
    ps = point_set(spark, sf, "P3")
    most = [detect.projected_frequency(ps.df, k, detect.window_width(ps.df, k, 2, 4)).agg(F.max("n").cast("long").alias("projected")).select(F.lit(name).alias("axis"), "projected") for k, name in enumerate("xy")]
    return most[0].unionByName(most[1]).crossJoin(bounding_box(ps.df, 2).select("freq")).select("axis", "projected", (F.col("projected") * 2 >= F.col("freq")).alias("enough"))


EX5_BUDGET = 20


@query("example_5_split", f"""WITH k AS ({_skew_sql('P3', 2500, 4)}), e AS (SELECT bucket_id, {EX5_BUDGET}.0::DOUBLE * skew / sum(skew) OVER () AS e FROM k),
    r AS (SELECT bucket_id, floor(e) AS base, row_number() OVER (ORDER BY e - floor(e) DESC, bucket_id) AS place, {EX5_BUDGET} - sum(floor(e)) OVER () AS rest FROM e)
    SELECT bucket_id, (base + (place <= rest)::INT)::BIGINT AS budget FROM r""")  # fmt: skip
def example_5_split(spark, sf):
    """A budget shared by the skew of four boxes of the events."""
    ps = point_set(spark, sf, "P3")
    k = measures.skew_of_boxes(ps.df, H.equal_width_frame(ps.df, 2, 4), 2, domain(ps.df, 2, cells_per_axis(2500, 2)))
    return measures.budget_shares(k.select(F.lit(0).alias("parent_id"), "bucket_id", F.round("skew", 3).alias("skew")), EX5_BUDGET).select("bucket_id", "budget")


#: Five boxes and their parents: two in the root, two in the first of these.
NESTED = [((0, 1, 0, 1), -1), ((0.05, 0.45, 0.02, 0.4), 0), ((0.55, 0.95, 0.05, 0.3), 0), ((0.15, 0.29, 0.22, 0.36), 1), ((0.21, 0.35, 0.04, 0.18), 1)]
EX6_QUERY = (0.25, 0.67, 0.03, 0.9)
_EX6_SQL = f"""WITH RECURSIVE p AS ({points_sql('P3')}), b AS (SELECT min(x0) AS lo0, max(x0) AS hi0, min(x1) AS lo1, max(x1) AS hi1 FROM p),
    x AS ({_boxes_sql([n[0] for n in NESTED])}), t AS (SELECT * FROM (VALUES {', '.join(f'({i}, {n[1]})' for i, n in enumerate(NESTED))}) t(id, parent)),
    f AS (SELECT id, count(x0) AS freq FROM x LEFT JOIN p ON {_INSIDE} GROUP BY id), q AS (SELECT a0 AS q0, z0 AS r0, a1 AS q1, z1 AS r1 FROM ({_boxes_sql([EX6_QUERY])})),
    c AS (SELECT id, parent, freq, (z0 - a0) * (z1 - a1) AS vol, greatest(0.0::DOUBLE, least(z0, r0) - greatest(a0, q0)) * greatest(0.0::DOUBLE, least(z1, r1) - greatest(a1, q1)) AS cut FROM x JOIN t USING (id) JOIN f USING (id), q),
    k AS (SELECT parent AS id, sum(freq) AS kf, sum(vol) AS kv, sum(cut) AS kc FROM c GROUP BY 1),
    o AS (SELECT id, (cut - coalesce(kc, 0)) / (vol - coalesce(kv, 0)) * (freq - coalesce(kf, 0)) AS own FROM c LEFT JOIN k USING (id)),
    d AS (SELECT id AS top, id FROM t UNION ALL SELECT d.top, t.id FROM d JOIN t ON t.parent = d.id),
    e AS (SELECT top AS id, sum(own) AS est FROM d JOIN o USING (id) GROUP BY 1)"""  # fmt: skip


def _example_6(spark, sf):
    import numpy as np

    from .operators.kernel import Box

    ps = point_set(spark, sf, "P3")
    g = domain(ps.df, 2, 1)
    n = {r.qid: r.actual for r in workload.truth_nested(ps.df, _boxes(spark, g, [b for b, _ in NESTED]), 2).collect()}
    boxes: list[Box] = []
    for i, (b, parent) in enumerate(NESTED):
        s = _sides(g, b)
        boxes.append(Box(np.array(s[::2]), np.array(s[1::2]), n[i], parent, boxes[parent].depth + 1 if i else 0))
    return H.boxes_frame(spark, {"ex6": boxes}, 2), _boxes(spark, g, [EX6_QUERY])


@query("example_6_nodes", f"{_EX6_SQL} SELECT id AS bucket_id, round(own, 6) AS own_est, round(est, 6) AS est FROM e JOIN o USING (id)")
def example_6_nodes(spark, sf):
    b, q = _example_6(spark, sf)
    return estimate.hierarchical(b, q, 2).select("bucket_id", r6("own_est").alias("own_est"), r6("est").alias("est"))


@query("example_6_total", f"{_EX6_SQL} SELECT 0::BIGINT AS qid, round(est, 6) AS est FROM e WHERE id = 0")
def example_6_total(spark, sf):
    b, q = _example_6(spark, sf)
    return estimate.flattened(b, q, 2).select("qid", r6("est").alias("est"))


@query("example_6_expression", f"{_EX6_SQL} SELECT round(est, 6) AS est FROM e WHERE id = 0")
def example_6_expression(spark, sf):
    b, q = _example_6(spark, sf)
    return q.select(r6(estimate.as_column(b.collect(), 2, ["lo0", "lo1"], ["hi0", "hi1"])).alias("est"))


# --- point sets, cells, equal-width boxes, skew: SQL throughout


def _workload_sql(d: int, size: float, n: int, seed: int = 42) -> str:
    P = workload.PRIME
    parts = []
    for k in range(d):
        a, c = workload.STEPS[k]
        u = f"((((range + {seed} + 1) * {a} % {P} + {c}) * {a} % {P} * 16807) % {P}) / {P}::DOUBLE"
        parts.append((f"lo{k} + {u} * (hi{k} - lo{k} - (hi{k} - lo{k}) * {size ** (1 / d)!r}::DOUBLE) AS l{k}", f"(hi{k} - lo{k}) * {size ** (1 / d)!r}::DOUBLE AS s{k}"))
    inner = f"SELECT range AS qid, {', '.join(x for p in parts for x in p)} FROM range({n}), b"
    return f"SELECT qid, {_ax(d, 'l{k} AS qlo{k}, l{k} + s{k} AS qhi{k}')} FROM ({inner})"


N_QUERIES, EW = 100, 50


def _register_set(name: str) -> None:
    d = dimension(name)

    @query(f"bounding_box_{name}", f"{_with(name)} SELECT {_ax(d, 'round(lo{k}, 6) AS lo{k}, round(hi{k}, 6) AS hi{k}')}, n AS freq FROM b")
    def _(spark, sf):
        ps = point_set(spark, sf, name)
        return bounding_box(ps.df, d).select(*[r6(f"{s}{k}").alias(f"{s}{k}") for k in range(d) for s in ("lo", "hi")], "freq")

    g = 64 if d == 2 else 16

    @query(f"cells_{name}", f"{_with(name)} SELECT {', '.join(f'{_cell_sql(k, g)} AS c{k}' for k in range(d))}, count(*) AS cnt, {_ax(d, 'round(min(x{k}), 6) AS mn{k}, round(max(x{k}), 6) AS mx{k}')} FROM p, b GROUP BY {', '.join(str(k + 1) for k in range(d))}")
    def _(spark, sf):
        ps = point_set(spark, sf, name)
        t = cell_table(ps.df, d, domain(ps.df, d, g))
        return t.select(*[f"c{k}" for k in range(d)], "cnt", *[r6(f"{s}{k}").alias(f"{s}{k}") for k in range(d) for s in ("mn", "mx")])

    @query(f"equal_width_{name}", f"{_with(name)} SELECT bucket_id, {_ax(d, 'round(blo{k}, 6) AS lo{k}, round(bhi{k}, 6) AS hi{k}')}, freq FROM ({_equal_width_sql(d, EW)})")
    def _(spark, sf):
        e = H.equal_width_frame(point_set(spark, sf, name).df, d, EW)
        return e.select("bucket_id", *[r6(f"{s}{k}").alias(f"{s}{k}") for k in range(d) for s in ("lo", "hi")], "freq")

    @query(f"single_box_{name}", f"{_with(name)} SELECT n AS freq, round({_ax(d, '(hi{k} - lo{k})', ' * ')}, 3) AS volume FROM b")
    def _(spark, sf):
        ps = point_set(spark, sf, name)
        return bounding_box(ps.df, d).select("freq", F.round(estimate.G.volume(d), 3).alias("volume"))

    def work(spark, sf, size=0.05):
        ps = point_set(spark, sf, name)
        return ps, workload.queries(spark, domain(ps.df, d, 1), size, N_QUERIES)

    @query(f"workload_{name}", f"{_with(name)} SELECT qid, {_ax(d, 'round(qlo{k}, 3) AS lo{k}, round(qhi{k}, 3) AS hi{k}')} FROM ({_workload_sql(d, 0.05, N_QUERIES)})")
    def _(spark, sf):
        return work(spark, sf)[1].select("qid", *[F.round(f"{s}{k}", 3).alias(f"{s}{k}") for k in range(d) for s in ("lo", "hi")])

    truth_sql = f"{_with(name)}, q AS ({_workload_sql(d, 0.05, N_QUERIES)}), t AS (SELECT qid, count(x0) AS actual FROM q LEFT JOIN p ON {_ax(d, 'x{k} BETWEEN qlo{k} AND qhi{k}', ' AND ')} GROUP BY qid)"

    @query(f"truth_{name}", f"{truth_sql} SELECT qid, actual FROM t")
    def _(spark, sf):
        ps, q = work(spark, sf)
        return workload.truth(ps.df, q, d, domain(ps.df, d, 1), 64 if d == 2 else 16)

    cut = _ax(d, "greatest(0, least(bhi{k}, qhi{k}) - greatest(blo{k}, qlo{k})) / (bhi{k} - blo{k})", " * ")

    @query(f"errors_equal_width_{name}", f"{truth_sql}, e AS ({_equal_width_sql(d, EW)}), s AS (SELECT qid, sum(freq * {cut}) AS est FROM q, e GROUP BY qid) SELECT 'equal_width' AS hist_id, round(avg(abs(actual - coalesce(est, 0)) / greatest(1, actual)), 6) AS e_rel FROM t LEFT JOIN s USING (qid)")
    def _(spark, sf):
        ps, q = work(spark, sf)
        e = H.equal_width_frame(ps.df, d, EW).withColumn("hist_id", F.lit("equal_width"))
        got = workload.errors(workload.truth_nested(ps.df, q, d), estimate.flat(e, q, d))
        return workload.average_relative_error(got).select("hist_id", r6("e_rel").alias("e_rel"))

    zero = lambda *rules: values("rule, violations", *[f"('{x}', 0::BIGINT)" for x in rules])
    full = ("nested", "siblings_disjoint", "child_sum", "recount", "total", "budget")

    def checked(builder: str, p: int = 100, **kw):
        def run(spark, sf):
            ps = point_set(spark, sf, name)
            boxes = H.BUILDERS[builder](H.Summary.of(ps.df, d), p)
            return measures.check_histogram(H.boxes_frame(spark, {builder: boxes}, d), ps.df, d, p, **kw)

        return run

    query(f"forest_invariants_{name}", zero(*full))(checked("box_forest"))
    query(f"tree_invariants_{name}", zero(*full))(checked("box_tree"))
    for b in ("min_skew", "gen_hist", "hilbert_rtree"):
        query(f"{b}_invariants_{name}", zero("child_sum", "total", "budget"))(checked(b, nested=False, recount=False))

    @query(f"forest_{name}")
    def _(spark, sf):
        ps = point_set(spark, sf, name)
        return H.boxes_frame(spark, {"box_forest": H.box_forest(H.Summary.of(ps.df, d), 100)}, d)


for _name in PAPER_SETS:
    _register_set(_name)
for _name in ("C1", "C2", "C4", "C5", "C6"):
    _d = dimension(_name)

    def _control(spark, sf, name=_name, d=_d):
        ps = point_set(spark, sf, name)
        return cell_table(ps.df, d, domain(ps.df, d, 32)).select("c0", "c1", "cnt")

    query(f"cells_{_name}", f"{_with(_name)} SELECT {', '.join(f'{_cell_sql(k, 32)} AS c{k}' for k in range(_d))}, count(*) AS cnt FROM p, b GROUP BY 1, 2")(_control)


for _name in ("P1", "P3", "P5", "P6"):

    def _skew(spark, sf, name=_name):
        ps = point_set(spark, sf, name)
        boxes = H.equal_width_frame(ps.df, ps.d, 16)
        return measures.skew_of_boxes(ps.df, boxes, ps.d, domain(ps.df, ps.d, cells_per_axis(2500, ps.d))).select("bucket_id", F.round("skew", 3).alias("skew"))

    query(f"skew_{_name}", _skew_sql(_name, 2500, 16))(_skew)


def _mpf_sql(name: str, s: float, f: int, with_n: bool) -> str:
    d = dimension(name)
    parts = []
    for k in range(d):
        w = f"(SELECT (hi{k} - lo{k}) * {s ** (-1 / d)!r}::DOUBLE FROM b)"
        # an anchor's window is counted by a join, independent of any frame
        parts.append(f"SELECT {k} AS axis, round(a.x, 6) AS anchor{', count(*) AS n' if with_n else ''} FROM (SELECT DISTINCT x{k} AS x FROM p) a JOIN p ON p.x{k} BETWEEN a.x AND a.x + {w} GROUP BY a.x HAVING count(*) * {f} >= (SELECT n FROM b)")
    return f"{_with(name)} {' UNION ALL '.join(parts)}"


for _name in ("P5", "P6"):

    def _mpf(spark, sf, name=_name):
        ps = point_set(spark, sf, name)
        return detect.mpf_survivors(ps.df, ps.d, 8, 8).select("axis", r6("anchor").alias("anchor"), "n")

    def _rank(spark, sf, name=_name):
        ps = point_set(spark, sf, name)
        return detect.rank_test_survivors(ps.df, ps.d, 8, 8).select("axis", r6("anchor").alias("anchor"))

    query(f"mpf_{_name}", _mpf_sql(_name, 8, 8, True))(_mpf)
    query(f"rank_test_{_name}", _mpf_sql(_name, 8, 8, False))(_rank)


@query("hot_regions_by_group", values("rule, violations", "('too_few', 0::BIGINT)", "('too_many', 0::BIGINT)", "('overlap', 0::BIGINT)"))
def hot_regions_by_group(spark, sf):
    """Detection in many groups at once (points of P8 by user class), and what must hold of it."""
    e = spark.read.parquet(f"{sf}/events.parquet").select((F.col("user_id") % 8).cast("long").alias("box_id"), F.col("event_id").cast("double").alias("x0"), F.col("value").cast("double").alias("x1"))
    got = detect.cell_sweep(e, 2, 16, 16, domain(e, 2, 1), 128)
    total = e.groupBy("box_id").agg(F.count("*").alias("n"))
    few = got.join(total, "box_id").where(F.col("freq") * 16 < F.col("n")).agg(F.lit("too_few").alias("rule"), F.count("*").alias("violations"))
    many = got.groupBy("box_id").count().where("count > 16").agg(F.lit("too_many").alias("rule"), F.count("*").alias("violations"))
    a, b = got.alias("a"), got.alias("b")
    over = a.join(b, (F.col("a.box_id") == F.col("b.box_id")) & (F.col("a.region_id") < F.col("b.region_id")) & estimate.G.meets(2, "a", "b")).agg(F.lit("overlap").alias("rule"), F.count("*").alias("violations"))
    return few.unionByName(many).unionByName(over)


@query("tree_two_ways", values("rule, violations", "('differs', 0::BIGINT)"))
def tree_two_ways(spark, sf):
    """A tree grown by a task of a grouped plan equals the one grown from the summary; both on the cells of all points."""
    ps = point_set(spark, sf, "P5")
    s = H.Summary.of(ps.df, 2, fine=FINE[2])
    one = H.boxes_frame(spark, {"box_forest": H.box_tree(s, 40)}, 2)
    two = detect.grow_trees(ps.df.withColumn("root_id", F.lit(0).cast("long")), 2, domain(ps.df, 2, 1), {0: 40}, local=FINE[2])
    cols = ["lo0", "hi0", "lo1", "hi1", "freq", "depth"]
    return one.select(cols).exceptAll(two.select(cols)).agg(F.lit("differs").alias("rule"), F.count("*").alias("violations"))


@query("estimates_agree", values("rule, violations", "('hierarchical', 0::BIGINT)", "('whole_domain', 0::BIGINT)"))
def estimates_agree(spark, sf):
    """The nested and the flattened estimate agree, and the whole domain gives all points."""
    ps = point_set(spark, sf, "P3")
    s = H.Summary.of(ps.df, 2)
    b = H.boxes_frame(spark, {"box_forest": H.box_forest(s, 60)}, 2)
    q = workload.queries(spark, s.grid, 0.05, 30)
    nested = estimate.hierarchical(b, q, 2).where("parent_id is null").groupBy("qid").agg(F.sum("est").alias("n"))
    far = estimate.flattened(b, q, 2).join(nested, "qid").where(F.abs(F.col("est") - F.col("n")) > 1e-6 * (1 + F.abs("n")))
    all_ = estimate.flattened(b, _query(spark, *[float(x) for k in range(2) for x in (s.grid.lo[k], s.grid.hi[k])]), 2).where(F.abs(F.col("est") - s.items.total) > 1e-6 * s.items.total)
    one = lambda df, rule: df.agg(F.lit(rule).alias("rule"), F.count("*").alias("violations"))
    return one(far, "hierarchical").unionByName(one(all_, "whole_domain"))


@query("sampling_P3", f"{_with('P3')}, q AS ({_workload_sql(2, 0.05, N_QUERIES)}), k AS (SELECT epoch_us(ts) / 1e6 AS x0, value AS x1 FROM events WHERE event_id % 10 < 1) SELECT qid, (count(k.x0) * 10.0)::DOUBLE AS est FROM q LEFT JOIN k ON x0 BETWEEN qlo0 AND qhi0 AND x1 BETWEEN qlo1 AND qhi1 GROUP BY qid")
def sampling_p3(spark, sf):
    from .sources.points import seconds

    e = spark.read.parquet(f"{sf}/events.parquet").select("event_id", seconds("ts").alias("x0"), F.col("value").cast("double").alias("x1"))
    q = workload.queries(spark, domain(e, 2, 1), 0.05, N_QUERIES)
    return H.sampling(e, q, 2, 1, 10, F.col("event_id")).select("qid", "est")


@query("histogram_space")
def histogram_space(spark, sf):
    ps = point_set(spark, sf, "P3")
    return workload.space(H.boxes_frame(spark, experiments.build(H.Summary.of(ps.df, 2), (50, 500)), 2), 2)


@query("tree_describe")
def tree_describe(spark, sf):
    parts = [H.boxes_frame(spark, {n: H.box_tree(H.Summary.of(point_set(spark, sf, n).df, 2), 64)}, 2) for n in ("C1", "C2", "P1")]
    return measures.describe(parts[0].unionByName(parts[1]).unionByName(parts[2]))


Q |= {f"experiment_{n}": getattr(experiments, n) for n in ("layouts", "grid_resolution", "uniform_control", "gap_queries", "overlap_diagnosis", "detection_ablation", "policy_ablation", "scaling", "leaderboard", "baseline_variants", "bucket_sweep", "size_sweep")}
