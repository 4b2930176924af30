"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

import json
import os
import time

from pyspark.sql import SparkSession

HEADLINE = (
    "topk_brute_lineitem", "topk_merge_2d_orders", "topk_merge_3d_lineitem", "topk_merge_covering", "topk_threshold_lineitem", "topk_single_view_orders", "topk_uniform", "topk_zipf",
    "topk_prefix_views", "topk_ranged_lineitem", "topk_selected_greedy", "accesses_by_k", "depth_merge_3views_3d", "scale_in_n", "scale_in_m", "mean_accesses_lineitem", "predict_uniform2",
)


def main() -> None:
    cpus, sf_dir = os.environ.get("BENCH_CPUS", "8"), os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    from rankviews import measures, registry
    from rankviews.model import RankQuery
    from rankviews.plans.baselines import brute_topk, single_view_scan, threshold_scan
    from rankviews.plans.merge import lp_merge
    from rankviews.sources.io import discard
    from rankviews.sources.relations import relation

    took = {}
    for name in HEADLINE:  # the first run builds the views, the second one is timed
        discard(registry.queries[name](spark, sf_dir))
        begun = time.perf_counter()
        discard(registry.queries[name](spark, sf_dir))
        took[name] = round(time.perf_counter() - begun, 3)
    methods = {}
    for rel, names in (("orders", "ab"), ("lineitem", "abc"), ("uniform3", "abc"), ("zipf3_1.2", "abc")):
        r = relation(spark, sf_dir, rel)
        got, base = registry.views(spark, sf_dir, rel, names), registry.views(spark, sf_dir, rel, ["base"])
        for k in (10, 100, 500):
            q = RankQuery(registry.named(r.attrs, registry.query_weights(r.attrs)), k)
            begun = time.perf_counter()
            brute_topk(r, q).collect()
            row = {"full_sort_s": round(time.perf_counter() - begun, 3)}
            for label, report in (("lp_merge", lp_merge(r, q, got)[1]), ("single_view", single_view_scan(r, q, got[0])[1]), ("threshold", threshold_scan(r, q, base)[1])):
                row[label] = {"s": round(report.seconds, 3), "sorted": report.sorted, "random": report.random, "cost": measures.middleware_cost(report, 1, 10), "lp_share": round(report.lp_share, 4), "physical_rows": report.physical_rows, "jobs": report.jobs}
            methods[f"{rel}_k{k}"] = row
    growth = {}
    for sf in ("sf0.001", "sf0.01", "sf0.1"):  # the same answer as the relation grows, at the scale factors that are there
        d = os.path.join(os.path.dirname(sf_dir.rstrip("/")), sf)
        if os.path.isdir(d):
            r, got = relation(spark, d, "uniform2"), registry.views(spark, d, "uniform2", "ab")
            for k in (50, 500):
                q = RankQuery(registry.named(r.attrs, registry.query_weights(r.attrs)), k)
                lp_merge(r, q, got)
                report = lp_merge(r, q, got)[1]
                begun = time.perf_counter()
                brute_topk(r, q).collect()
                growth[f"{sf}_k{k}"] = {"rows": r.n, "lp_merge_s": round(report.seconds, 3), "full_sort_s": round(time.perf_counter() - begun, 3), "sorted": report.sorted, "physical_rows": report.physical_rows}
    print(json.dumps({"metric": "headline queries, total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": sf_dir.rstrip("/").rpartition("sf")[2], "methods": methods, "growth": growth}))


if __name__ == "__main__":
    main()
