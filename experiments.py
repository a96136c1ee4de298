"""Run a workload and print its averages: python experiments.py w1 [--sf DIR] [--questions 20] [--cpus 8].

w1 k0, w2 keywords, w3 alpha, w4 lambda, w5 rank, w6 missing objects, w7 threads, w8 ablation, w9 sampling, w10 scale.
"""

from __future__ import annotations

import argparse
import os
import sys

HERE = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, HERE)
os.environ["PYTHONPATH"] = os.pathsep.join([HERE, *filter(None, [os.environ.get("PYTHONPATH")])])

CORPUS = {"w6": "parts", "w9": "documents", "w10": "lineitems"}


def main() -> None:
    from pyspark.sql import SparkSession

    from absentia.plans import workloads as W
    from absentia.sources.tables import corpus

    a = argparse.ArgumentParser()
    a.add_argument("workload")
    a.add_argument("--sf", default="/root/testdata/sf0.1")
    a.add_argument("--questions", type=int, default=20)
    a.add_argument("--cpus", default="8")
    a = a.parse_args()
    spark = SparkSession.builder.master(f"local[{a.cpus}]").config("spark.sql.shuffle.partitions", a.cpus).config("spark.ui.enabled", "false").config("spark.driver.memory", "12g").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    objects = corpus(CORPUS.get(a.workload, "orders"), spark, a.sf)
    rows = W.scale_measures(spark, objects) if a.workload == "w10" else W.run_workload(a.workload, W.Bench(spark, objects), a.questions)
    rows = rows.persist()
    W.report(rows).where("param IS NOT NULL").orderBy("workload", "param", "method").show(200, truncate=False)
    if a.workload == "w9":
        W.losses(rows, "bound_prune", [r.method for r in rows.select("method").distinct().collect() if "/" in r.method]).orderBy("method").show(100, truncate=False)
    spark.stop()


if __name__ == "__main__":
    main()
