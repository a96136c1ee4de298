"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Times are wall seconds, the best of two runs after a warm-up on the smallest tables.  Besides the times the
line holds the paper-style measures of the methods: candidates ranked, nodes and pages read, and ratios.
"""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

HERE = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, HERE)
os.environ["PYTHONPATH"] = os.pathsep.join([HERE, *filter(None, [os.environ.get("PYTHONPATH")])])

from absentia.plans import methods as M  # noqa: E402
from absentia.plans import workloads as W  # noqa: E402
from absentia.plans.reader import TreeReader  # noqa: E402
from absentia.sources.tables import corpus  # noqa: E402


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.driver.memory", "12g").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    small = os.path.join(os.path.dirname(sf_dir.rstrip("/")), "sf0.001")
    times: dict[str, float] = {}
    stats: dict[str, dict] = {}

    def run(name: str, fn, repeat: int = 2):
        best = None
        for _ in range(repeat):
            began = time.perf_counter()
            out = fn()
            took = time.perf_counter() - began
            best = took if best is None else min(best, took)
        times[name] = round(best, 3)
        if hasattr(out, "penalty"):
            stats[name] = {k: int(v) for k, v in out.stats.items()} | {"penalty": out.penalty}
        return out

    if os.path.isdir(small):
        b = W.Bench(spark, corpus("orders", spark, small))
        M.bound_prune(b.question(W.ORDERS_WORDS), b.tree)
    began = time.perf_counter()
    b = W.Bench(spark, corpus("orders", spark, sf_dir), curve="text")
    sizes = {"objects": b.plain.space.n, "nodes": b.tree.nodes.count(), "counts": b.tree.kcm.count()}
    times["index_build"] = round(time.perf_counter() - began, 3)
    for name, words, k in (("k10", W.ORDERS_WORDS, 10), ("k100", W.ORDERS_WORDS, 100), ("words6", W.MORE_WORDS[:6], 10)):
        c = b.question(words, (5 * k + 1,), k)
        r = run(f"{name}_reader", lambda: TreeReader(c, b.tree))  # the question's view of the tree, read once for the three methods
        run(f"{name}_seq_plain", lambda: M.seq_plain(c, r), 1)
        run(f"{name}_seq_pruned", lambda: M.seq_pruned(c, r))
        run(f"{name}_bound_prune", lambda: M.bound_prune(c, r))
        run(f"{name}_one_scan", lambda: M.one_scan(c))
    lines = W.Bench(spark, corpus("lineitems", spark, sf_dir), curve="text")
    c = lines.question(W.LINE_WORDS)
    run("lines_bound_prune", lambda: M.bound_prune(c, lines.tree))
    run("lines_one_scan", lambda: M.one_scan(c))
    try:
        from absentia.llm import registry as llm
    except ImportError:
        llm = None
    if llm is not None:
        for name in ("op1_wu_manber_decontamination", "op3_whole_token_counts", "op8_circulant_minhash"):
            run(name, lambda: llm.QUERIES[name](spark, sf_dir).write.format("noop").mode("overwrite").save(), 1)
    ratios = {}
    for name in ("k10", "k100", "words6"):
        a, p, s = (stats[f"{name}_{m}"] for m in ("seq_plain", "bound_prune", "seq_pruned"))
        ratios[name] = {
            "plain_over_bound_time": round(times[f"{name}_seq_plain"] / times[f"{name}_bound_prune"], 2),
            "pruned_over_bound_time": round(times[f"{name}_seq_pruned"] / times[f"{name}_bound_prune"], 2),
            "bound_nodes_share": round(p["nodes"] / a["nodes"], 4),
            "bound_pages_share": round(p["pages"] / a["pages"], 4),
            "pruned_ranked_share": round(s["ranked"] / a["ranked"], 4),
            "same_penalty": a["penalty"] == p["penalty"] == s["penalty"],
        }
    print(json.dumps({"metric": "total_seconds", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": os.path.basename(sf_dir.rstrip("/")), "index": sizes, "ratios": ratios, "stats": stats}))
    spark.stop()


if __name__ == "__main__":
    main()
