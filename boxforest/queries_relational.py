"""Relational, planning, SQL and streaming operators around the histograms, with their SQL."""

from __future__ import annotations

import os
import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from .operators import detect, histograms as H, workload
from .operators.cells import cell_number, domain
from .plans import advisor, sqlapi
from .queries import SQL, Q, _with, _workload_sql, query, r6
from .sources import catalog
from .sources.points import clean, dropped, point_set, points_sql, read_points, seconds
from .functions import geometry as G
from .streaming import cells as stream


def read(spark, sf, t):
    return spark.read.parquet(f"{sf}/{t}.parquet")


def scratch(spark) -> str:
    """A folder that executors share."""
    root = spark.sparkContext.getConf().get("spark.checkpoint.dir") or "file:///tmp/checkpoints"
    return f"{root.rstrip('/')}/boxforest-q/{uuid.uuid4().hex}"


@query("rel_normalise", f"{_with('P5')} SELECT round((x0 - lo0) / (hi0 - lo0), 6) AS u0, round((x1 - lo1) / (hi1 - lo1), 6) AS u1 FROM p, b")
def rel_normalise(spark, sf):
    p = point_set(spark, sf, "P5").df
    g = domain(p, 2, 1)
    return p.select(*[r6((F.col(f"x{k}") - float(g.lo[k])) / float(g.hi[k] - g.lo[k])).alias(f"u{k}") for k in range(2)])


@query("rel_range_filter", "SELECT p_partkey, p_retailprice FROM part WHERE p_partkey BETWEEN 100 AND 900 AND p_retailprice BETWEEN 950 AND 1200")
def rel_range_filter(spark, sf):
    return read(spark, sf, "part").where(F.col("p_partkey").between(100, 900) & F.col("p_retailprice").between(950, 1200)).select("p_partkey", "p_retailprice")


@query("rel_cleaning", "SELECT count(*) AS n, count(value) AS kept, count(*) - count(value) AS dropped FROM (SELECT CASE WHEN event_id % 7 = 0 THEN NULL ELSE value END AS value FROM events)")
def rel_cleaning(spark, sf):
    e = read(spark, sf, "events").withColumn("value", F.when(F.col("event_id") % 7 == 0, None).otherwise(F.col("value")))
    return dropped(e, ["value"])


@query("rel_box_union", f"{_with('P5')} SELECT count(*) AS n FROM p WHERE (x0 BETWEEN 0 AND 700 AND x1 BETWEEN 900 AND 1300) OR (x0 BETWEEN 500 AND 1200 AND x1 BETWEEN 1000 AND 1500)")
def rel_box_union(spark, sf):
    p = point_set(spark, sf, "P5").df
    one = F.col("x0").between(0, 700) & F.col("x1").between(900, 1300)
    two = F.col("x0").between(500, 1200) & F.col("x1").between(1000, 1500)
    return p.where(one | two).agg(F.count("*").alias("n"))


@query("rel_equi_join", "SELECT n_name, count(*) AS n, round(sum(c_acctbal), 2) AS total FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
def rel_equi_join(spark, sf):
    j = read(spark, sf, "customer").join(read(spark, sf, "nation"), F.col("c_nationkey") == F.col("n_nationkey"))
    return j.groupBy("n_name").agg(F.count("*").alias("n"), F.round(F.sum("c_acctbal"), 2).alias("total"))


@query("rel_outer_joins", "SELECT count(*) AS n, count(d.doc_id) AS docs, count(l.doc_id) AS labelled FROM documents d FULL JOIN labels l ON d.doc_id = l.doc_id")
def rel_outer_joins(spark, sf):
    d, l = read(spark, sf, "documents").alias("d"), read(spark, sf, "labels").alias("l")
    return d.join(l, F.col("d.doc_id") == F.col("l.doc_id"), "full").agg(F.count("*").alias("n"), F.count("d.doc_id").alias("docs"), F.count("l.doc_id").alias("labelled"))


@query("rel_semi_anti", "SELECT (SELECT count(*) FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)) AS labelled, (SELECT count(*) FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)) AS unlabelled")
def rel_semi_anti(spark, sf):
    d, l = read(spark, sf, "documents"), read(spark, sf, "labels")
    a = d.join(l, "doc_id", "left_semi").agg(F.count("*").alias("labelled"))
    return a.crossJoin(d.join(l, "doc_id", "left_anti").agg(F.count("*").alias("unlabelled")))


@query("rel_points_outside_regions")
def rel_points_outside_regions(spark, sf):
    """Points in no hot region: the gap of a tree."""
    ps = point_set(spark, sf, "P3")
    regions = detect.cell_sweep(ps.df.withColumn("box_id", F.lit(0).cast("long")), 2, 16, 16, domain(ps.df, 2, 1), 256)
    return ps.df.alias("p").join(F.broadcast(regions.alias("b")), G.holds(2, "b", "p"), "left_anti").agg(F.count("*").alias("outside"))


@query("rel_interval_join", "SELECT h.h AS h, count(*) AS n FROM (SELECT range AS h FROM range(24)) h JOIN events ON hour(ts) * 60 + minute(ts) BETWEEN h.h * 60 AND h.h * 60 + 90 GROUP BY h.h")
def rel_interval_join(spark, sf):
    h = spark.range(24).withColumnRenamed("id", "h")
    e = read(spark, sf, "events").select((F.hour("ts") * 60 + F.minute("ts")).alias("m"))
    return e.join(F.broadcast(h), F.col("m").between(F.col("h") * 60, F.col("h") * 60 + 90)).groupBy("h").agg(F.count("*").alias("n"))


def as_of(left, right, on: str, by: str, value: str):
    """Each left row with the newest right value at or before it: one sort per key, no range join."""
    l = left.withColumn("__v", F.lit(None).cast(dict(right.dtypes)[value])).withColumn("__left", F.lit(1))
    r = right.select(by, on, F.col(value).alias("__v")).withColumn("__left", F.lit(0))
    w = Window.partitionBy(by).orderBy(on, "__left").rowsBetween(Window.unboundedPreceding, 0)
    u = l.unionByName(r, allowMissingColumns=True).withColumn("as_of", F.last("__v", ignorenulls=True).over(w))
    return u.where("__left = 1").drop("__v", "__left")


@query("rel_as_of_join", "SELECT e.event_id, r.event_id AS version FROM (SELECT * FROM events WHERE event_id % 10 <> 0) e ASOF LEFT JOIN (SELECT max(event_id) AS event_id, user_id, ts FROM events WHERE event_id % 10 = 0 GROUP BY user_id, ts) r ON e.user_id = r.user_id AND e.ts >= r.ts")
def rel_as_of_join(spark, sf):
    e = read(spark, sf, "events").select("event_id", "user_id", "ts")
    right = e.where("event_id % 10 = 0").groupBy("user_id", "ts").agg(F.max("event_id").alias("version"))
    return as_of(e.where("event_id % 10 <> 0"), right, "ts", "user_id", "version").select("event_id", F.col("as_of").alias("version"))


@query("rel_cube", f"{_with('P5')}, c AS (SELECT floor(x0 / 500)::BIGINT AS a, floor(x1 / 100)::BIGINT AS b FROM p) SELECT a, b, count(*) AS n FROM c GROUP BY CUBE (a, b)")
def rel_cube(spark, sf):
    p = point_set(spark, sf, "P5").df
    return p.cube(F.floor(F.col("x0") / 500).alias("a"), F.floor(F.col("x1") / 100).alias("b")).agg(F.count("*").alias("n"))


@query("rel_grouping_sets", f"{_with('P5')}, c AS (SELECT floor(x0 / 500)::BIGINT AS a, floor(x1 / 100)::BIGINT AS b FROM p) SELECT a, b, count(*) AS n FROM c GROUP BY GROUPING SETS ((a), (b))")
def rel_grouping_sets(spark, sf):
    """Projected frequencies on both axes in one pass."""
    p = point_set(spark, sf, "P5").df.select(F.floor(F.col("x0") / 500).alias("a"), F.floor(F.col("x1") / 100).alias("b"))
    return p.groupingSets([[F.col("a")], [F.col("b")]], "a", "b").agg(F.count("*").alias("n"))


@query("rel_distinct_anchors", f"{_with('P4')} SELECT count(DISTINCT x0) AS a0, count(DISTINCT x1) AS a1 FROM p")
def rel_distinct_anchors(spark, sf):
    return point_set(spark, sf, "P4").df.agg(F.count_distinct("x0").alias("a0"), F.count_distinct("x1").alias("a1"))


@query("rel_rank_windows", "SELECT c_custkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS q FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)")
def rel_rank_windows(spark, sf):
    w = Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")
    return read(spark, sf, "customer").select("c_custkey", *[f.over(w).cast("long").alias(n) for f, n in ((F.row_number(), "rn"), (F.rank(), "rk"), (F.dense_rank(), "dr"), (F.ntile(4), "q"))])


@query("rel_gap_windows", "SELECT c_custkey, round(lead(c_acctbal) OVER w - c_acctbal, 4) AS gap, round(c_acctbal - lag(c_acctbal) OVER w, 4) AS before, round(first_value(c_acctbal) OVER w, 4) AS lowest FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)")
def rel_gap_windows(spark, sf):
    w = Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")
    x = F.col("c_acctbal")
    return read(spark, sf, "customer").select("c_custkey", F.round(F.lead(x).over(w) - x, 4).alias("gap"), F.round(x - F.lag(x).over(w), 4).alias("before"), F.round(F.first(x).over(w), 4).alias("lowest"))


@query("rel_frames", "SELECT c_custkey, count(*) OVER (PARTITION BY c_nationkey ORDER BY c_custkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS last3, sum(1) OVER (PARTITION BY c_nationkey)::BIGINT AS whole FROM customer")
def rel_frames(spark, sf):
    w = Window.partitionBy("c_nationkey")
    return read(spark, sf, "customer").select("c_custkey", F.count("*").over(w.orderBy("c_custkey").rowsBetween(-2, 0)).alias("last3"), F.sum(F.lit(1)).over(w).alias("whole"))


@query("rel_top_cells", f"{_with('P1')}, c AS (SELECT floor(x0 / 10000)::BIGINT AS a, floor(x1 / 10000)::BIGINT AS b, count(*) AS n FROM p GROUP BY 1, 2) SELECT a, b, n FROM c ORDER BY n DESC, a, b LIMIT 10")
def rel_top_cells(spark, sf):
    p = point_set(spark, sf, "P1").df
    return p.groupBy(F.floor(F.col("x0") / 10000).alias("a"), F.floor(F.col("x1") / 10000).alias("b")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "a", "b").limit(10)


@query("rel_set_operations", "SELECT (SELECT count(*) FROM (SELECT p_size FROM part INTERSECT SELECT l_linenumber FROM lineitem)) AS common, (SELECT count(*) FROM (SELECT p_size FROM part EXCEPT SELECT l_linenumber FROM lineitem)) AS only_size")
def rel_set_operations(spark, sf):
    a, b = read(spark, sf, "part").select("p_size"), read(spark, sf, "lineitem").select(F.col("l_linenumber").alias("p_size"))
    return a.intersect(b).agg(F.count("*").alias("common")).crossJoin(a.subtract(b).agg(F.count("*").alias("only_size")))


@query("rel_pivot", "SELECT l_returnflag, count(*) FILTER (l_linestatus = 'F') AS F, count(*) FILTER (l_linestatus = 'O') AS O FROM lineitem GROUP BY l_returnflag")
def rel_pivot(spark, sf):
    x = read(spark, sf, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1)))
    return x.na.fill(0)


@query("rel_unpivot", "SELECT axis, count(*) AS n, round(sum(v), 2) AS total FROM (SELECT l_quantity::DOUBLE AS q, l_extendedprice::DOUBLE AS e FROM lineitem) UNPIVOT (v FOR axis IN (q, e)) GROUP BY axis")
def rel_unpivot(spark, sf):
    x = read(spark, sf, "lineitem").select(F.col("l_quantity").cast("double").alias("q"), F.col("l_extendedprice").cast("double").alias("e"))
    return x.unpivot([], ["q", "e"], "axis", "v").groupBy("axis").agg(F.count("*").alias("n"), F.round(F.sum("v"), 2).alias("total"))


@query("rel_quantiles", "SELECT round(quantile_cont(value, 0.25), 6) AS q25, round(quantile_cont(value, 0.5), 6) AS q50, round(quantile_cont(value, 0.9), 6) AS q90 FROM events")
def rel_quantiles(spark, sf):
    q = F.percentile("value", F.array(F.lit(0.25), F.lit(0.5), F.lit(0.9)))
    return read(spark, sf, "events").agg(*[r6(q[i]).alias(n) for i, n in enumerate(("q25", "q50", "q90"))])


@query("rel_date_axis", "SELECT date_trunc('month', ts)::DATE AS month, count(*) AS n, round(sum(epoch_us(ts) / 1e6) / count(*), 0) AS mid FROM events GROUP BY 1")
def rel_date_axis(spark, sf):
    return read(spark, sf, "events").groupBy(F.trunc(F.col("ts").cast("date"), "month").alias("month")).agg(F.count("*").alias("n"), F.round(F.sum(seconds("ts")) / F.count("*"), 0).alias("mid"))


@query("rel_json_axis", "SELECT (props->>'k')::INT AS k, count(*) AS n FROM events GROUP BY 1")
def rel_json_axis(spark, sf):
    return read(spark, sf, "events").groupBy(F.get_json_object("props", "$.k").cast("int").alias("k")).agg(F.count("*").alias("n"))


@query("rel_array_axis", "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 4) AS norm2, len(embedding) AS n FROM embeddings")
def rel_array_axis(spark, sf):
    e = F.transform("embedding", lambda x: x.cast("double"))
    return read(spark, sf, "embeddings").select("vec_id", F.round(F.aggregate(e, F.lit(0.0), lambda a, x: a + x * x), 4).alias("norm2"), F.size("embedding").cast("long").alias("n"))


@query("rel_string_axis", "SELECT role, count(*) AS n, sum(length(text))::BIGINT AS chars FROM conversations GROUP BY role")
def rel_string_axis(spark, sf):
    return read(spark, sf, "conversations").groupBy("role").agg(F.count("*").alias("n"), F.sum(F.length("text")).alias("chars"))


@query("rel_map_export", "SELECT p_partkey, p_size AS size, round(p_retailprice, 2) AS price FROM part")
def rel_map_export(spark, sf):
    m = F.map_from_arrays(F.array(F.lit("size"), F.lit("price")), F.array(F.col("p_size").cast("double"), F.col("p_retailprice")))
    return read(spark, sf, "part").select("p_partkey", m.alias("m")).select("p_partkey", F.col("m")["size"].cast("int").alias("size"), F.round(F.col("m")["price"], 2).alias("price"))


@query("rel_morton_packing", f"{_with('P5')}, c AS (SELECT floor((x0 - lo0) / (hi0 - lo0) * 15.999)::BIGINT AS a, floor((x1 - lo1) / (hi1 - lo1) * 15.999)::BIGINT AS b, x0, x1 FROM p, b), m AS (SELECT x0, x1, {' + '.join(f'((a >> {i}) & 1) * {1 << (2 * i + 1)} + ((b >> {i}) & 1) * {1 << (2 * i)}' for i in range(4))} AS key FROM c), t AS (SELECT *, ntile(10) OVER (ORDER BY key, x0, x1) AS box FROM m) SELECT box::INT AS box, count(*) AS freq, round(min(x0), 4) AS lo0, round(max(x1), 4) AS hi1 FROM t GROUP BY box")
def rel_morton_packing(spark, sf):
    """Equal-count packing along a space-filling order (a single sort: for bounded sets)."""
    p = point_set(spark, sf, "P5").df
    g = domain(p, 2, 1)
    cells = [F.floor((F.col(f"x{k}") - float(g.lo[k])) / float(g.hi[k] - g.lo[k]) * 15.999) for k in range(2)]
    t = p.withColumn("key", G.interleaved(cells, 4)).withColumn("box", F.ntile(10).over(Window.partitionBy(F.lit(0)).orderBy("key", "x0", "x1")))
    return t.groupBy("box").agg(F.count("*").alias("freq"), F.round(F.min("x0"), 4).alias("lo0"), F.round(F.max("x1"), 4).alias("hi1"))


@query("rel_recursive_paths")
def rel_recursive_paths(spark, sf):
    """The path of every box of a tree, by a recursive query."""
    b = H.boxes_frame(spark, {"t": H.box_tree(H.Summary.of(point_set(spark, sf, "P1").df, 2), 40)}, 2)
    b.select("bucket_id", "parent_id").createOrReplaceTempView("bf_boxes")
    return spark.sql("WITH RECURSIVE r AS (SELECT bucket_id, CAST(bucket_id AS STRING) AS path FROM bf_boxes WHERE parent_id IS NULL UNION ALL SELECT b.bucket_id, concat(r.path, '/', b.bucket_id) FROM r JOIN bf_boxes b ON b.parent_id = r.bucket_id) SELECT * FROM r")


# --- planning


def _p5(spark, sf, p=60):
    ps = point_set(spark, sf, "P5")
    return ps, advisor.Histogram(H.boxes_frame(spark, {"h": H.box_forest(H.Summary.of(ps.df, 2), p)}, 2), 2)


@query("advisor_top_k", f"{_with('P5')} SELECT x0, x1, round(sqrt((x0 - 700) ** 2 + (x1 - 1100) ** 2), 6) AS dist FROM p ORDER BY (x0 - 700) ** 2 + (x1 - 1100) ** 2, x0, x1 LIMIT 20")
def advisor_top_k(spark, sf):
    ps, h = _p5(spark, sf)
    return advisor.top_k(ps.df, h, [700.0, 1100.0], 20).select("x0", "x1", r6("dist").alias("dist"))


@query("advisor_skyline", f"{_with('P5')} SELECT DISTINCT a.x0, a.x1 FROM p a WHERE NOT EXISTS (SELECT 1 FROM p c WHERE c.x0 <= a.x0 AND c.x1 <= a.x1 AND (c.x0 < a.x0 OR c.x1 < a.x1))")
def advisor_skyline(spark, sf):
    return advisor.skyline(point_set(spark, sf, "P5").df, 2)


@query("advisor_balanced_partitions", "SELECT * FROM (VALUES (true)) t(balanced)")
def advisor_balanced_partitions(spark, sf):
    """No part of eight has over one and a half times its share."""
    ps, h = _p5(spark, sf, 100)
    n = advisor.balanced(ps.df, h, 8).groupBy("part").count()
    return n.agg((F.max("count") * 8 <= 1.5 * F.sum("count")).alias("balanced"))


@query("advisor_selectivity")
def advisor_selectivity(spark, sf):
    _, h = _p5(spark, sf)
    boxes = [("small", [100.0, 950.0], [300.0, 1100.0]), ("large", [0.0, 900.0], [1500.0, 1800.0])]
    return spark.createDataFrame([(n, h.selectivity(a, b), h.rows_in(a, b), advisor.union_estimate(h, (a, b), (a, b))) for n, a, b in boxes], "box string, selectivity double, rows double, union_with_itself double")


# --- SQL and storage


@query("sql_estimate_function", "SELECT * FROM (VALUES (true)) t(agrees)")
def sql_estimate_function(spark, sf):
    """A histogram as a SQL function gives what the join gives."""
    from .operators import estimate

    ps = point_set(spark, sf, "P5")
    s = H.Summary.of(ps.df, 2)
    b = H.boxes_frame(spark, {"h": H.box_forest(s, 30)}, 2)
    sqlapi.register_estimate(spark, "bf_rows_p5", b, 2)
    q = workload.queries(spark, s.grid, 0.05, 20)
    mine = q.selectExpr("qid", "bf_rows_p5(lo0, hi0, lo1, hi1) AS f")
    return estimate.flattened(b, q, 2).join(mine, "qid").agg((F.max(F.abs(F.col("est") - F.col("f"))) < 1e-6).alias("agrees"))


@query("sql_hot_regions", "SELECT * FROM (VALUES (0::BIGINT)) t(violations)")
def sql_hot_regions(spark, sf):
    """The table function on all events, partition by partition: every region has its share of its own
    partition's points, and no partition is left out."""
    sqlapi.register(spark)
    read(spark, sf, "events").selectExpr("user_id % 4 AS part", "CAST(event_id AS DOUBLE) AS x0", "value AS x1").createOrReplaceTempView("bf_points")
    sizes = spark.table("bf_points").where("part IS NOT NULL").groupBy("part").agg(F.count("*").alias("n"))
    one = "SELECT CAST({0} AS BIGINT) AS part, freq FROM hot_regions(TABLE(SELECT * FROM bf_points WHERE part = {0}) PARTITION BY (part), 8, 8)"
    r = spark.sql(" UNION ALL ".join(one.format(k) for k in range(4)))
    return sizes.join(r, "part", "left").where("freq IS NULL OR freq * 8 < n").agg(F.count("*").alias("violations"))


@query("catalog_round_trip", "SELECT * FROM (VALUES (0::BIGINT, 0::BIGINT)) t(missing, extra)")
def catalog_round_trip(spark, sf):
    ps = point_set(spark, sf, "P5")
    b = H.boxes_frame(spark, {"one": H.box_forest(H.Summary.of(ps.df, 2), 30)}, 2)
    path = scratch(spark)
    catalog.save(b, path)
    back = catalog.load(spark, path, "one").select(b.columns)
    return b.exceptAll(back).agg(F.count("*").alias("missing")).crossJoin(back.exceptAll(b).agg(F.count("*").alias("extra")))


@query("source_formats", "SELECT * FROM (VALUES ('csv', 0::BIGINT), ('json', 0::BIGINT), ('orc', 0::BIGINT)) t(fmt, missing)")
def source_formats(spark, sf):
    p = point_set(spark, sf, "P5").df
    path, parts = scratch(spark), None
    for fmt in ("csv", "json", "orc"):
        p.write.format(fmt).save(f"{path}/{fmt}")
        back = read_points(spark, f"{path}/{fmt}", fmt, ["x0", "x1"], "x0 double, x1 double")
        one = p.exceptAll(back).agg(F.lit(fmt).alias("fmt"), F.count("*").alias("missing"))
        parts = one if parts is None else parts.unionByName(one)
    return parts


# --- streams


def _events_stream(spark, sf):
    return stream.read_events(spark, f"{sf}/events*.parquet" if not sf.startswith("viewfs") else f"{sf}/events.parquet")


_EV_CELLS = "greatest(0, least(15, floor(value / 500.0 * 16)))::INT"


@query("stream_tumbling", f"SELECT epoch(time_bucket(INTERVAL 1 DAY, ts))::BIGINT AS day, {_EV_CELLS} AS c0, count(*) AS cnt FROM events GROUP BY 1, 2")
def stream_tumbling(spark, sf):
    s = stream.cell_counts(_events_stream(spark, sf), 0.0, 500.0, 16, "1 day")
    return stream.run_to_memory(s, f"bf_{uuid.uuid4().hex}", scratch(spark)).select(F.unix_seconds("w.start").alias("day"), "c0", "cnt")


@query("stream_sliding", f"SELECT epoch(time_bucket(INTERVAL 1 DAY, ts) - to_days(k::INT))::BIGINT AS day, {_EV_CELLS} AS c0, count(*) AS cnt FROM events, range(2) r(k) GROUP BY 1, 2")
def stream_sliding(spark, sf):
    s = stream.cell_counts(_events_stream(spark, sf), 0.0, 500.0, 16, "2 days", "1 day")
    return stream.run_to_memory(s, f"bf_{uuid.uuid4().hex}", scratch(spark)).select(F.unix_seconds("w.start").alias("day"), "c0", "cnt")


@query("stream_maintained_cells", f"{_with('P3').replace('WITH p', 'WITH p')} SELECT greatest(0, least(31, floor(x1 / 500.0 * 32)))::INT AS c0, count(*) AS cnt, round(min(x1), 6) AS mn0, round(max(x1), 6) AS mx0 FROM p GROUP BY 1")
def stream_maintained_cells(spark, sf):
    """The stored cell table after the stream has run equals the one of the batch."""
    import numpy as np

    from .operators.kernel import Grid

    path = scratch(spark)
    v = stream.maintain(_events_stream(spark, sf).select("x0"), 1, Grid(np.zeros(1), np.full(1, 500.0), 32), f"{path}/cells", f"{path}/log")
    return spark.read.parquet(f"{path}/cells/v{v}").select("c0", "cnt", r6("mn0").alias("mn0"), r6("mx0").alias("mx0"))
