"""Headline queries and the paper-style sweeps at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

queries: wall seconds of each query, cold. sweeps: kernels at falling supports (time, sets, intersections), with
crossovers and ratios. ablations: orders, pruning and check trees at one support, with tree sizes and peak memory. $BENCH_SECONDS
bounds the sweeps; what no longer fits is named as skipped.
"""

from __future__ import annotations

import json
import os
import time

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
BUDGET = float(os.environ.get("BENCH_SECONDS", "260"))

HEADLINE = {
    "cumulative_expr_s3": ("expr", "cumulative", 3), "rowset_table_expr_s3": ("expr", "rowset_table", 3), "fpgrowth_closed_expr_s4": ("expr", "fpgrowth_closed", 4),
    "closure_ext_expr_s3": ("expr", "closure_ext", 3), "flat_expr_s4": ("expr", "flat", 4),
    "cumulative_nation_s12": ("nation", "cumulative", 12), "rowset_table_nation_s12": ("nation", "rowset_table", 12),
    "cumulative_docs_s16": ("first64", "cumulative", 16), "rowset_table_docs_s16": ("first64", "rowset_table", 16),
    "cumulative_all_docs_half": ("docs", "cumulative", 0.5), "transposed_genes_s20": ("genes", "transposed", 20),
    "cumulative_clicks_s5": ("clicks", "cumulative", 5), "rowset_table_clicks_s5": ("clicks", "rowset_table", 5),
    "cumulative_brand_s8": ("brand", "cumulative", 8), "rowset_table_brand_s8": ("brand", "rowset_table", 8),
}
SWEEPS = {"expr": [8, 6, 5, 4, 3, 2], "first64": [30, 25, 20, 16, 14], "nation": [13, 12, 11], "clicks": [12, 8, 6, 5, 4], "brand": [12, 10, 8]}
METHODS = ["cumulative", "cumulative_twotree", "cumulative_noelim", "rowset_table", "rowset_list", "rowset_original", "flat", "closure_ext", "vertical"]
#: Options one by one, at one support of each workload.
ABLATIONS = {"expr": 3, "first64": 16, "nation": 12, "clicks": 5, "brand": 10}
ABLATED = ["cumulative", "cumulative_desc_rows", "cumulative_desc_items", "cumulative_no_ties", "cumulative_noelim", "rowset_table", "rowset_table_noelim", "rowset_table_nopext", "rowset_repository", "rowset_linked"]
#: Options that don't end in reasonable time there: named as capped, an outcome in itself.
HOPELESS = {("first64", "rowset_table_nopext")}
#: Headline queries whose shuffled and spilled bytes and uneven tasks are printed too (run again for that).
COUNTED = ("cumulative_expr_s3", "rowset_table_expr_s3", "flat_expr_s4")
#: A method that took longer than this many milliseconds isn't tried at the next lower support.
GIVES_UP = {"closure_ext": 800, "vertical": 800}


def main() -> None:
    from pyspark.sql import SparkSession

    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", "16").config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate())
    spark.sparkContext.setLogLevel("ERROR")
    from rowmeet.operators import baselines, prepare
    from rowmeet.plans import catalog, measure, workloads

    began = time.perf_counter()
    times, sets, sweeps, ablations, skipped = {}, {}, {}, {}, []

    def timed(name: str, run) -> None:  # noqa: ANN001
        start = time.perf_counter()
        sets[name] = run().count()
        times[name] = round(time.perf_counter() - start, 3)

    spark.range(1000).selectExpr("sum(id)").collect()
    for name, (workload, method, s) in HEADLINE.items():
        timed(name, lambda w=workload, m=method, s=s: catalog.closed_query(w, m, s)(spark, SF_DIR))
    orders = workloads.order_brands(spark, SF_DIR).stored()
    timed("levelwise_orders_s600", lambda: baselines.mine_levelwise(orders, 600))
    timed("fpgrowth_orders_s600", lambda: baselines.mine_fpgrowth(orders, 600))
    timed("suffix_matrix_expr", lambda: prepare.suffix_matrix(db := workloads.expression(spark, SF_DIR).stored(), prepare.number_rows(db)))
    counters = {name: measure.spark_counters(spark, lambda w=w, m=m, s=s: catalog.closed_query(w, m, s)(spark, SF_DIR)) for name, (w, m, s) in HEADLINE.items() if name in COUNTED}
    for workload, supports in SWEEPS.items():
        if time.perf_counter() - began > BUDGET:
            skipped.append(workload)
            continue
        db = workloads.ALL[workload](spark, SF_DIR).stored()
        rows = []
        whole, m = measure.kernel_rows(db, min(supports))
        for s in supports:
            if time.perf_counter() - began > BUDGET:
                skipped.append(f"{workload}@{s}")
                continue
            coded, n = measure.at_support(whole, m, s)
            live = [x for x in METHODS if not any(r["method"] == x and (r["status"] == "cap" or (r.get("wall_ms") or 0) > GIVES_UP.get(x, 4000)) for r in rows)]
            rows += measure.kernel_times(coded, n, [s], live)
            rows += [{"method": x, "min_support": s, "status": "cap"} for x in METHODS if x not in live]
        if time.perf_counter() - began < BUDGET:
            coded, n = measure.at_support(whole, m, ABLATIONS[workload])
            found = measure.kernel_times(coded, n, [ABLATIONS[workload]], [x for x in ABLATED if (workload, x) not in HOPELESS])
            ablations[workload] = {
                "support": ABLATIONS[workload], "ms": {r["method"]: round(r["wall_ms"], 1) for r in found} | {x: "cap" for w, x in HOPELESS if w == workload}, "intersections": {r["method"]: r["intersections"] for r in found},
                "tree_after_quarters": {r["method"]: [r["nodes_after_row"][len(r["nodes_after_row"]) * k // 4 - 1] for k in (1, 2, 3, 4)] for r in found if r.get("nodes_after_row")},
                "at_rest_bytes": measure.matrix_memory(coded, n),
                "peak_bytes": {x: measure.peak_memory(coded, n, ABLATIONS[workload], x) for x in ("cumulative", "rowset_table", "rowset_list", "flat")}}
        sweeps[workload] = {
            "ms": {m: {r["min_support"]: round(r["wall_ms"], 1) if r["status"] == "ok" else r["status"] for r in rows if r["method"] == m} for m in METHODS},
            "sets": {r["min_support"]: r["n_sets"] for r in rows if r["method"] == "cumulative" and r["status"] == "ok"},
            "intersections": {m: {r["min_support"]: r["intersections"] for r in rows if r["method"] == m and r.get("intersections")} for m in METHODS},
            "crossover_cumulative_vs_vertical": measure.crossover(rows, "cumulative", "vertical"),
            "crossover_rowset_vs_vertical": measure.crossover(rows, "rowset_table", "vertical"),
            "list_over_table": {s: round(x, 2) for s, x in measure.ratio(rows, "rowset_table", "rowset_list").items()},
            "flat_over_tree": {s: round(x, 2) for s, x in measure.ratio(rows, "cumulative", "flat").items()}}
    print(json.dumps({"metric": "total wall time of headline queries", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": SF_DIR.rsplit("/sf", 1)[-1], "n_sets": sets, "sweeps": sweeps, "ablations": ablations, "counters": counters, "skipped": skipped}))


if __name__ == "__main__":
    main()
