"""The published experiments on the given tables, one JSON line for each setting and method.

    python experiments.py [--dir DIR] [--cores 1,2,4] [--out FILE] [NAME ...]

names: selectivity (k = 4, 8, 16), lists (k = 2 to 16), clusters (lopsided and not), large (lists of a million ids), log (every
query of the log by every method, k = 2 to 6), thresholds (both, k = 2 to 4), unsorted (synthetic and text), cores, balance.
`normalised` is seconds over those of the method named in `by`: linear_merge for synthetic lists, prob_probe for lopsided
ones and the log. `cores` reports speedup over the fewest cores and the share that partitioning takes. probes, steps and
the other counters come from the kernels; bytes from the session's own counters.
"""

from __future__ import annotations

import argparse
import json
import os
import subprocess
import sys
import tempfile

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"
SORTED = ("micro_index", "quantile_split", "small_adaptive", "prob_probe", "round_robin", "linear_merge", "static_order")


class Lab:
    def __init__(self, sf_dir: str, cores: int, out: str | None = None):
        from pyspark.sql import SparkSession

        self.dir, self.cores, self.out = sf_dir, cores, out
        self.spark = (
            SparkSession.builder.master(f"local[{cores}]").config("spark.driver.memory", "6g").config("spark.sql.shuffle.partitions", str(cores)).config("spark.ui.enabled", "false")
            .config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
        )
        self.spark.sparkContext.setLogLevel("ERROR")

    def run(self, experiment: str, setting: str, rows, lists: list[str], methods, by: str | None = "linear_merge", **options) -> list[dict]:
        """Each method's seconds and counters on stored postings."""
        from pyspark.sql import functions as F

        from listmeet.operators.intersect import intersect

        from listmeet.metrics import cost

        out = []
        for m in methods:
            kept: dict = {}

            def once(m: str = m, kept: dict = kept) -> None:
                kept["ids"], kept["stats"] = intersect(rows, lists, m, kernel=True, stats=True, **options)
                kept["n"] = kept["ids"].count()

            spent = cost(self.spark, once)
            counters = kept["stats"].agg(*[F.sum(c).alias(c) for c in ("probes", "steps", "touched", "refreshes", "reorders", "splits", "leaves", "build", "probed", "hits")]).first().asDict()
            out.append({"experiment": experiment, "setting": setting, "method": m, "cores": self.cores, **spent, "result": kept["n"], **counters})
        self.show(out, by)
        return out

    def show(self, out: list[dict], by: str | None) -> None:
        """Rows with their time over that of the method `by`, or of the slowest."""
        base = next((r["seconds"] for r in out if r["method"] == by), max(r["seconds"] for r in out))
        for r in out:
            r["normalised"], r["by"] = round(r["seconds"] / max(base, 1e-9), 3), by or "slowest"
            self.line(r)

    def line(self, row: dict) -> None:
        print(json.dumps(row), flush=True)
        if self.out:
            with open(self.out, "a", encoding="utf-8") as f:
                f.write(json.dumps(row) + "\n")

    def forms(self, experiment: str, setting: str, rows, lists: list[str], methods, by: str, **options) -> None:
        """Seconds and bytes of set forms, the mean of three runs after a warm-up."""
        from statistics import mean, pstdev

        from listmeet.metrics import cost
        from listmeet.operators.intersect import intersect

        out = []
        for m in methods:
            kept: dict = {}

            def once(m: str = m, kept: dict = kept) -> None:
                kept["n"] = intersect(rows, lists, m, **options).count()

            once()
            took = [cost(self.spark, once) for _ in range(3)]
            spent = [t["seconds"] for t in took]
            out.append({"experiment": experiment, "setting": setting, "method": m, "cores": self.cores, "result": kept["n"], **took[-1], "seconds": round(mean(spent), 3), "spread": round(pstdev(spent) / mean(spent), 3)})
        self.show(out, by)

    def workload(self, name: str):
        from listmeet.plans.workloads import WORKLOADS
        from listmeet.sources.tables import stored

        return stored(WORKLOADS[name].postings(self.spark, self.dir)), WORKLOADS[name].lists

    def selectivity(self) -> None:
        for k in (4, 8, 16):
            for s in (1, 10, 25, 50):
                self.run("selectivity", f"k={k} s={s}%", *self.workload(f"w_uniform_k{k}_s{s:02d}"), SORTED, parts=self.cores)

    def lists(self) -> None:
        for k in (2, 4, 8, 16):
            self.run("lists", f"k={k} s=10%", *self.workload(f"w_uniform_k{k}_s10"), SORTED, parts=self.cores)

    def clusters(self) -> None:
        for name in ("w_anticorr_k16_s10", "w_anticorr_k16_s50", "w_corr_k16"):
            self.run("clusters", name, *self.workload(name), SORTED, "prob_probe", parts=1)

    def large(self) -> None:
        """Lists of about a million ids: set forms and counting kernels."""
        from listmeet.sources.postings import list_name, uniform_lists
        from listmeet.sources.tables import id_range, stored

        for k in (4, 8, 16):
            rows, names = stored(uniform_lists(id_range(self.spark, 2_000_000), k, 0.1)), [list_name(i) for i in range(k)]
            self.forms("large", f"k={k} s=10%", rows, names, ("linear_merge", "static_order", "mask", "quantile_split", "micro_index", "hash_segments"), "linear_merge")
            if k == 4:
                self.run("large", f"k={k} s=10% kernels", rows, names, SORTED, parts=self.cores)

    def log(self) -> None:
        """All queries of the log at once, and each of them by each kernel; a query's lists are read by its own task."""
        import time

        from pyspark.sql import functions as F

        from listmeet.kernels import KERNELS
        from listmeet.metrics import cost
        from listmeet.operators.intersect import intersect_many
        from listmeet.plans.workloads import LOG_QUERIES, query_log
        from listmeet.sources.postings import packed, term_postings
        from listmeet.sources.tables import stored, table

        rows = stored(term_postings(table(self.spark, self.dir, "documents"), "doc_id"))
        for k in range(2, 7):
            queries = stored(query_log(self.spark, self.dir, k))
            spent = cost(self.spark, lambda queries=queries: intersect_many(rows, queries).count())
            self.line({"experiment": "log", "setting": f"k={k}", "method": "all at once", **spent, "queries_per_second": round(LOG_QUERIES / spent["seconds"], 1)})
            lists = stored(packed(rows.join(F.broadcast(queries.select("list_id").distinct()), "list_id", "left_semi")).select("list_id", "ids"))
            asked = stored(queries.join(lists, "list_id").groupBy("qid").agg(F.collect_list("ids").alias("lists")).repartition(self.cores))

            def run(frames):
                import pandas as pd

                for frame in frames:
                    for q, many in zip(frame["qid"], frame["lists"], strict=True):
                        data = [list(map(int, x)) for x in many]
                        for m in SORTED:
                            began = time.perf_counter()
                            found, stats = KERNELS[m](data)
                            yield pd.DataFrame([(q, m, time.perf_counter() - began, len(found), stats.probes, stats.steps)], columns=["qid", "method", "s", "n", "probes", "steps"])

            each = stored(asked.mapInPandas(run, "qid long, method string, s double, n long, probes long, steps long"))
            got = {r.method: r for r in each.groupBy("method").agg(F.count(F.lit(1)).alias("queries"), F.mean("s").alias("seconds"), F.sum("probes").alias("probes"), F.sum("steps").alias("steps"), F.sum("n").alias("result")).collect()}
            self.show([{"experiment": "log", "setting": f"k={k} mean of a query", **got[m].asDict(), "seconds": round(got[m].seconds, 6)} for m in SORTED], "prob_probe")

    def thresholds(self) -> None:
        for k in (2, 3, 4):
            rows, names = self.workload(f"w_text_top{k}")
            for t in (4, 16, 64, 256, 1024, 4096):
                self.run("thresholds", f"k={k} t_qb={t}", rows, names, ("quantile_split",), None, parts=1, t_qb=t)
                self.run("thresholds", f"k={k} t_dp={t}", rows, names, ("micro_index",), None, parts=1, t_dp=t)

    def unsorted(self) -> None:
        for name in [*(f"w_uniform_k{k}_s10" for k in (2, 4, 8, 16)), *(f"w_text_top{k}" for k in (2, 4, 8, 16))]:
            self.forms("unsorted", name, *self.workload(name), ("hash_segments", "sort_then_quantile_split"), "sort_then_quantile_split", parts=8)

    def cores_once(self) -> None:
        """One core count of `cores`: total time and the share that partitioning takes."""
        from listmeet.metrics import cost
        from listmeet.operators.intersect import intersect
        from listmeet.plans import partition as part
        from listmeet.sources.postings import list_name, uniform_lists
        from listmeet.sources.tables import id_range, stored

        # enough ids for the work to outweigh the start of tasks
        rows, names = stored(uniform_lists(id_range(self.spark, 2_000_000), 8, 0.1).repartition(8)), [list_name(i) for i in range(8)]
        for m in ("micro_index", "quantile_split", "hash_segments"):
            make = part.partition_unsorted if m == "hash_segments" else part.partition_sorted
            intersect(rows, names, m, parts=8).count()
            whole = cost(self.spark, lambda m=m: intersect(rows, names, m, parts=8).count())
            share = cost(self.spark, lambda make=make: make(rows, 8))["seconds"]
            self.line({"experiment": "cores", "setting": "k=8 s=10% 8 ranges", "method": m, "cores": self.cores, **whole, "partitioning": round(min(1.0, share / whole["seconds"]), 3)})

    def balance(self) -> None:
        from listmeet import metrics
        from listmeet.operators import ranged
        from listmeet.plans import partition as part

        for name in ("w_uniform_k8_s10", "w_anticorr_k16_s50", "w_text_top4", "w_li_flags6"):
            rows, names = self.workload(name)
            for parts in (4, 8, 64):
                for how, make in (("summary", lambda p: part.partition_unsorted(rows, p, 0.01).bounds), ("exact", lambda p: part.partition_exact(rows, p)), ("built-in", lambda p: part.partition_builtin(rows, p))):
                    began = time.perf_counter()
                    bounds = make(parts)
                    spent = time.perf_counter() - began
                    d = metrics.load_disparity(ranged.load(rows, names, bounds)).first()
                    self.line({"experiment": "balance", "setting": f"{name} parts={parts}", "method": how, "seconds": round(spent, 3), "over_mean": d.over_mean, "over_min": d.over_min})


def by_core(path: str, counts: list[int]) -> list[dict]:
    """Speedup of the cores experiment's rows in a file, over the fewest cores."""
    from listmeet.metrics import speedup

    with open(path, encoding="utf-8") as f:
        rows = [r for r in map(json.loads, f) if r["experiment"] == "cores" and r.get("cores") in counts]
    out = []
    for m in dict.fromkeys(r["method"] for r in rows):
        gained = speedup({r["cores"]: r["seconds"] for r in rows if r["method"] == m})
        out += [{"experiment": "speedup", "method": m, "cores": c, "speedup": x} for c, x in gained.items()]
    return out


def main() -> None:
    args = argparse.ArgumentParser()
    args.add_argument("names", nargs="*")
    args.add_argument("--dir", default="/root/testdata/sf0.1")
    args.add_argument("--cores", default="1,2,4")
    args.add_argument("--out")
    given = args.parse_args()
    names = given.names or ["selectivity", "lists", "clusters", "large", "log", "thresholds", "unsorted", "cores", "balance"]
    counts = [int(c) for c in given.cores.split(",")]
    if "cores" in names:
        names.remove("cores")
        with tempfile.TemporaryDirectory() as folder:
            path = os.path.join(folder, "rows")
            for c in counts:  # a session has one core count, so each runs in a process of its own
                subprocess.run([sys.executable, __file__, "cores_once", "--dir", given.dir, "--cores", str(c), "--out", path], check=True)
            with open(path, encoding="utf-8") as f:
                found = [*map(json.loads, f), *by_core(path, counts)]
        lines = [json.dumps(r) for r in found]
        print(*lines[-len(counts) * 3 :], sep="\n", flush=True)
        if given.out:
            with open(given.out, "a", encoding="utf-8") as f:
                f.write("".join(x + "\n" for x in lines))
    if names:
        lab = Lab(given.dir, max(counts), given.out)
        for n in names:
            getattr(lab, n)()


if __name__ == "__main__":
    main()
