"""Headline timings on $BENCH_SF_DIR with local[$BENCH_CPUS]; prints one JSON line.

queries: seconds to a noop sink, the mean of $BENCH_RUNS runs (2) after a warm-up of each. measures: spreads, ratios,
counters, shares and bytes that the published results are compared by.
"""

from __future__ import annotations

import json
import os
import statistics
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"
FORMS = ("mask", "quantile_split", "micro_index", "hash_segments", "linear_merge", "static_order")
KERNEL_METHODS = ("micro_index", "quantile_split", "small_adaptive", "prob_probe", "round_robin", "linear_merge", "static_order")


def main() -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    from listmeet import metrics
    from listmeet.operators import ranged
    from listmeet.operators.index import PostingIndex
    from listmeet.operators.intersect import intersect, intersect_many
    from listmeet.plans import partition as part
    from listmeet.plans.workloads import LOG_QUERIES, WORKLOADS, query_log
    from listmeet.sources.postings import term_postings
    from listmeet.sources.tables import shared_dir, stored, table

    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "4")
    runs = int(os.environ.get("BENCH_RUNS", "2"))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.driver.memory", "6g").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    seconds: dict[str, float] = {}
    measures: dict[str, float] = {}

    def timed(name: str, plan, moved: bool = False) -> None:
        sink = lambda: plan().write.format("noop").mode("overwrite").save()
        sink()
        took = [metrics.cost(spark, sink) for _ in range(runs)]
        seconds[name] = round(statistics.mean(t["seconds"] for t in took), 3)
        measures[f"spread__{name}"] = round(statistics.pstdev(t["seconds"] for t in took) / max(seconds[name], 1e-9), 3)
        if moved:
            measures[f"shuffle_bytes__{name}"] = took[-1]["shuffle_write"]

    names = ("w_uniform_k2_s10", "w_uniform_k4_s01", "w_uniform_k4_s10", "w_uniform_k4_s50", "w_uniform_k8_s10", "w_uniform_k16_s10", "w_anticorr_k16_s50", "w_li_flags6")
    lists = {w: stored(WORKLOADS[w].postings(spark, sf_dir)) for w in names}
    for w, rows in lists.items():
        for m in FORMS:
            timed(f"{w}__{m}", lambda w=w, rows=rows, m=m: intersect(rows, WORKLOADS[w].lists, m))
    for w in ("w_uniform_k4_s01", "w_uniform_k16_s10", "w_anticorr_k16_s50"):
        index = PostingIndex.build(lists[w], f"{shared_dir(spark)}/index_{w}")
        for m in ("quantile_split", "micro_index", "hash_segments"):
            timed(f"{w}__stored_{m}", lambda w=w, index=index, m=m: index.intersect(WORKLOADS[w].lists, m))
        index.drop()
    for w in ("w_uniform_k4_s01", "w_uniform_k4_s50", "w_uniform_k16_s10", "w_anticorr_k16_s50"):
        for m in KERNEL_METHODS:
            began = time.perf_counter()
            ids, stats = intersect(lists[w], WORKLOADS[w].lists, m, kernel=True, stats=True, parts=int(cpus))
            seconds[f"{w}__{m}_kernel"] = round(time.perf_counter() - began, 3)
            total = stats.agg(F.sum("probes").alias("p"), F.sum("steps").alias("s")).first()
            measures[f"probes__{w}__{m}"], measures[f"steps__{w}__{m}"] = total.p, total.s
    for k in (4, 16):
        w = f"w_uniform_k{k}_s10"
        timed(f"unsorted_k{k}__hash_segments", lambda w=w: intersect(lists[w], WORKLOADS[w].lists, "hash_segments", presorted=False, parts=8), True)
        timed(f"unsorted_k{k}__sort_then_split", lambda w=w: intersect(lists[w], WORKLOADS[w].lists, "sort_then_quantile_split", parts=8), True)
    rows, names = lists["w_uniform_k8_s10"], WORKLOADS["w_uniform_k8_s10"].lists
    timed("k8_p8__hash_segments", lambda: intersect(rows, names, "hash_segments", presorted=False, parts=8))
    began = time.perf_counter()
    ranges = part.partition_unsorted(rows, 8)
    spent = time.perf_counter() - began
    seconds["k8_p8__partition_unsorted"] = round(spent, 3)
    measures["partition_share_hash_segments_k8_p8"] = round(min(1.0, spent / max(seconds["k8_p8__hash_segments"], 1e-9)), 3)
    measures["load_over_mean_k8_p8"] = metrics.load_disparity(ranged.load(rows, names, ranges.bounds)).first().over_mean
    postings = stored(term_postings(table(spark, sf_dir, "documents"), "doc_id"))
    log = stored(query_log(spark, sf_dir, 3))
    timed(f"text_log_k3_{LOG_QUERIES}_queries", lambda: intersect_many(postings, log))
    measures["queries_per_second_k3"] = round(LOG_QUERIES / seconds[f"text_log_k3_{LOG_QUERIES}_queries"], 1)
    masks, leaves = ranged.leaf_masks(lists["w_anticorr_k16_s50"], WORKLOADS["w_anticorr_k16_s50"].lists, parts=1)
    measures["split_probes_anticorr"], measures["split_leaves_anticorr"] = ranged.probes_of(masks, 16).first().probes, len(leaves)
    measures["fixed_probes_anticorr"] = metrics.fixed_order_probes(lists["w_anticorr_k16_s50"], WORKLOADS["w_anticorr_k16_s50"].lists).first().probes
    print(json.dumps({"metric": "intersection_seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "measures": measures, "sf": sf_dir, "cpus": cpus, "runs": runs}))
    spark.stop()


if __name__ == "__main__":
    main()
