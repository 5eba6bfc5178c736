"""Headline timings at ``$BENCH_SF_DIR`` on ``local[$BENCH_CPUS]``: one JSON line."""

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import SparkSession  # noqa: E402

from boxforest.operators import estimate, histograms as H, workload  # noqa: E402
from boxforest.sources.points import point_set  # noqa: E402


def main() -> None:
    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "4")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false")
        .config("spark.driver.memory", "5g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    took: dict[str, float] = {}
    e_rel: dict[str, dict] = {}
    n_boxes: dict[str, dict] = {}

    def timed(name, fn):
        t = time.time()
        out = fn()
        took[name] = round(time.time() - t, 3)
        return out

    spark.range(1000).selectExpr("sum(id)").collect()
    for name in ("P1", "P2", "P3", "P5", "P8"):
        ps = point_set(spark, sf, name)
        s = timed(f"summary_{name}", lambda ps=ps: H.Summary.of(ps.df, ps.d))
        made = {m: timed(f"build_{m}_{name}", lambda m=m, s=s: H.BUILDERS[m](s, 500)) for m in ("box_forest", "min_skew", "gen_hist", "hilbert_rtree", "equal_width")}
        n_boxes[name] = {m: len(x) for m, x in made.items()}
        buckets = H.boxes_frame(spark, made, ps.d)
        forest = buckets.where("hist_id = 'box_forest'")
        n = 10_000 if ps.d == 2 else 1_000
        q = workload.queries(spark, s.grid, 0.05, n)
        timed(f"estimate_{n}_{name}", lambda: estimate.flattened(forest, q, ps.d).agg({"est": "sum"}).collect())
        if name in ("P1", "P3", "P8"):
            timed(f"truth_{n}_{name}", lambda: workload.truth(ps.df, q, ps.d, s.grid).agg({"actual": "sum"}).collect())
        few = workload.queries(spark, s.grid, 0.05, 300)
        rows = timed(f"accuracy_{name}", lambda: workload.average_relative_error(workload.errors(workload.truth_nested(ps.df, few, ps.d), estimate.flattened(buckets, few, ps.d))).collect())
        e_rel[name] = {r.hist_id: round(r.e_rel, 5) for r in rows}
    print(json.dumps({"metric": "box histograms: summary, build (500 boxes), estimate, truth, accuracy", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "e_rel": e_rel, "boxes": n_boxes, "sf": sf.rstrip("/").split("sf")[-1], "cpus": int(cpus)}))


if __name__ == "__main__":
    main()
