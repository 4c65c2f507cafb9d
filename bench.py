"""Headline queries, timed.  Prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from cuberange import catalog
from cuberange.operators import index as X
from cuberange.operators import walk as K
from cuberange.sources import workload as W

HEADLINE = ("m01_cube_cells", "m03_prefix_3d", "m05_pc_range_sum", "m07_overlay", "m08_index_nodes_tile", "m11_delta_sum", "m11b_delta_sum_flat", "m12_range_sum",
            "m13_update_known", "m17_approx_level1", "m20_approx_1_7", "m21_hybrid_mixed", "m22_flush_prefix", "b1_direct", "b1b_fact_scan", "b3_rel_range_sum",
            "b6_overlay_scan", "w1_sales_query", "w3_exact_sizes", "w11_mixed", "w13_weekly_flush")


def timed(df) -> float:
    start = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - start


def levels(spark, sf_dir, changed, volume="large") -> dict:
    """Seconds for 30 estimates, nodes opened and percent error by level, d=4, n=128."""
    spec, _, overlay = W.bucket_cube(spark, sf_dir, 4, 128, changed)
    index = X.pack_index(overlay.cache(), spec, X.cap_for_depth(changed, 5), 5)
    index.entries, index.nodes = index.entries.cache(), index.nodes.cache()
    q = W.boxes(spark, spec.sizes, W.VOLUMES[volume]).cache()
    exact = K.delta_sum_flat(q, index).withColumnRenamed("total", "exact").cache()
    exact.count()
    out = {}
    for level in (0, 0.4, 1, 1.4, 1.7, 2, 3):
        start = time.perf_counter()
        est = K.approx_sum(q, index, level)
        seconds = timed(est)
        whole = time.perf_counter() - start  # with what planning looks at
        off = est.join(exact, "qid").agg(F.avg(100 * F.abs(F.col("total") - F.col("exact")) / F.abs("exact"))).first()[0]
        opened = K.opened_nodes(q, index, level).agg(F.avg("opened")).first()[0]
        out[str(level)] = {"sec": round(seconds, 3), "sec_with_plan": round(whole, 3), "opened": round(opened, 1), "err_delta_pct": round(off, 3)}
    return out


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "4")
    spark = (SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false")
             .config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "5g").getOrCreate())
    spark.sparkContext.setLogLevel("ERROR")
    seconds = {}
    for name in HEADLINE:
        timed(catalog.QUERIES[name](spark, sf_dir))  # states that queries share are built once
        seconds[name] = round(timed(catalog.QUERIES[name](spark, sf_dir)), 3)
    extra = {"levels_10k": levels(spark, sf_dir, 10_000), "levels_50k": levels(spark, sf_dir, 50_000),
             "exact_seconds_per_query": round(seconds["m12_range_sum"] / 30, 4)}
    print(json.dumps({"metric": "headline_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(sf_dir.rstrip("/")), **extra}))


if __name__ == "__main__":
    main()
