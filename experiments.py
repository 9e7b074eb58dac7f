"""Runs the workloads and prints a table: python experiments.py [trees] [queries] [workload ...]."""

import os
import sys
from pathlib import Path

ROOT = Path(__file__).resolve().parent
sys.path.insert(0, str(ROOT))
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"

METHODS = ("positional", "branch", "histogram", "folded")


def main() -> None:
    from pyspark.sql import SparkSession

    from treesim import workloads

    n_trees, n_queries = int((sys.argv[1:] or [2000])[0]), int((sys.argv[2:] or [100])[0])
    spark = SparkSession.builder.master("local[*]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", os.environ.get("EXPERIMENT_MEMORY", "12g")).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    print("| Workload | Data | k or tau | " + " | ".join(METHODS) + " | result | filter / sequential | filter + refine / sequential |\n|" + "---|" * (len(METHODS) + 6))
    for w in sys.argv[3:] or ("W1", "W2", "W3", "W4", "W5", "W6", "W7", "W8", "T1", "T3", "T5"):
        rows = workloads.run(w, spark, sf_dir, n_trees, n_queries, METHODS)
        shares = workloads.times(rows).filter("method = 'positional'").drop("method")
        for r in workloads.figure(rows).join(shares, ["workload", "dataset", "k_or_tau"]).orderBy("dataset", "k_or_tau").collect():
            print(f"| {w} | {r.dataset} | {r.k_or_tau} | " + " | ".join(f"{r[m]:.2f}" for m in METHODS) + f" | {r.result_pct:.2f} | {r.filter_share:.3f} | {r.total_share:.3f} |", flush=True)


if __name__ == "__main__":
    main()
