"""Headline timings: one JSON line. BENCH_SF_DIR, BENCH_CPUS and BENCH_REPEATS set the input, the cores and the repeats;
BENCH_SWEEP adds the sweep over columns.

Every figure is the median over repeats, after one warm-up, of the action of one pipeline."""

from __future__ import annotations

import json
import os
import statistics
import sys
import tempfile
import time

from pyspark.sql import SparkSession

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))


def median_runtime(fn, repeats: int, warmup: int = 1) -> float:
    times = []
    for k in range(warmup + repeats):
        t = time.perf_counter()
        fn()
        if k >= warmup:
            times.append(time.perf_counter() - t)
    return statistics.median(times)


def ladder(spark, folder: str, sizes, slow_to: int, repeats: int) -> dict:
    """Seconds of both pipelines, optimised and not, over generated matrices of growing rows that are read from files.

    gram: X'X by self-cross | by flipping the left operand and a general product. xty: X'Y in one scan | by an extra
    re-partitioning of both sides. Un-optimised runs stop at `slow_to` rows, with one repeat beyond 10^5; optimised
    ones have three repeats at 10^6 rows and one beyond."""
    from matplan.matrix import Plan
    from matplan.operators import products as ops
    from matplan.sources import io
    from matplan.workloads.matrices import generated

    took: dict = {"ratios": {}}
    for m in sizes:
        path = f"{folder}/rows-{m}"
        io.write_matrix(generated(spark, m), path)
        read = lambda: io.read_matrix(spark, path, "key", ops.names(20))  # noqa: E731,B023
        runs = {
            "gram": lambda x: (x.T @ x).collect(),
            "xty": lambda x: (x.cols(0, 19).T @ x.col(19)).collect(),
            "gram_general": lambda x: (x.T @ x).cells(Plan(rules=(), flip="materialized")).write.format("noop").mode("overwrite").save(),
            "xty_repartition": lambda x: (x.cols(0, 19).T @ x.col(19)).collect(Plan(cross="repartition", unique="trusted")),
        }
        for name, run in runs.items():
            slow = name in ("gram_general", "xty_repartition")
            if not slow or m <= slow_to:
                took[f"{name}_{m}"] = round(median_runtime(lambda: run(read()), 1 if m > 1_000_000 or slow and m > 100_000 else min(3, repeats) if m > 300_000 else repeats), 3)  # noqa: B023
        if m <= slow_to:
            took["ratios"][str(m)] = {"general_over_self_cross": round(took[f"gram_general_{m}"] / took[f"gram_{m}"], 2), "repartition_over_colocated": round(took[f"xty_repartition_{m}"] / took[f"xty_{m}"], 2)}
    return took


def column_sweep(spark, rows: int, widths, repeats: int) -> dict[str, float]:
    """Seconds of each self-cross strategy by number of columns: which one wins where."""
    from matplan.matrix import Plan
    from matplan.workloads.matrices import generated

    took = {}
    for n in widths:
        for how in (["codegen"] if n <= 20 else []) + (["symmetric"] if n <= 64 else []) + ["striped", "block_gram"]:  # cells per row: n * n / 2
            plan = Plan(self_cross=how, stripes=4 if how == "striped" else None)
            took[f"{how}_{n}"] = round(median_runtime(lambda n=n, plan=plan: (lambda x: (x.T @ x).cells(plan).write.format("noop").mode("overwrite").save())(generated(spark, rows, n)), repeats), 3)
    return took


def main() -> None:
    sf, cpus, repeats = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8"), int(os.environ.get("BENCH_REPEATS", "3"))
    os.environ.setdefault("OMP_NUM_THREADS", "1")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.driver.memory", "16g").config("spark.sql.shuffle.partitions", cpus).config("spark.sql.files.maxPartitionBytes", "4m").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    from matplan import workloads

    qs = workloads.queries()
    names = ["w01_gram_optimized", "w02_gram_general", "gram_half_optimized", "gram_row_outer", "gram_block_tree", "w03_xty_colocated", "w04_xty_repartition", "w05_ridge_cached", "w06_ridge", "ridge_one_pass", "ridge_two_pipelines", "w07_generated_gram", "w08_gram_embeddings", "w10_gram_sparse", "cooc_llr", "nb_predict_lang", "qr_r_line4"]
    took = {}
    for name in names:
        heavy = name in ("w02_gram_general", "gram_half_optimized", "gram_row_outer", "nb_predict_lang", "cooc_llr", "w10_gram_sparse")
        took[name] = round(median_runtime(lambda name=name: qs[name](spark, sf).write.format("noop").mode("overwrite").save(), 1 if heavy else repeats), 3)
    with tempfile.TemporaryDirectory(prefix="matplan-bench-") as folder:  # one machine: the bench is local
        steps = ladder(spark, folder, (100_000, 300_000, 1_000_000, 10_000_000), 1_000_000, int(os.environ.get("BENCH_LADDER_REPEATS", "10")))
    out = {"metric": "total_seconds", "value": round(sum(took[n] for n in names), 3), "unit": "sec", "queries": took, "sf": os.path.basename(sf.rstrip("/")).removeprefix("sf"), "cpus": int(cpus)}
    out["ratios"] = {"general_over_self_cross": round(took["w02_gram_general"] / took["w01_gram_optimized"], 2), "repartition_over_colocated": round(took["w04_xty_repartition"] / took["w03_xty_colocated"], 2), "cached_over_two_pipelines": round(took["w05_ridge_cached"] / took["ridge_two_pipelines"], 2), "one_pass_over_two_pipelines": round(took["ridge_one_pass"] / took["ridge_two_pipelines"], 2)}
    out["ladder"] = steps
    if os.environ.get("BENCH_SWEEP"):
        out["sweep"] = column_sweep(spark, 50_000, (4, 20, 64, 256), 1)
    print(json.dumps(out))


if __name__ == "__main__":
    main()
