"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Two workloads: the document table, and the made networks of 100 to 3000 nodes whose stage times are printed for the
"""

from __future__ import annotations

import json
import os
import tempfile
import time

from pyspark.sql import SparkSession

#: common ancestors, word depths, repeats and redundancy; order over markers; heuristic and order over reports.
PRINTED = {
    100: {"repeats": 22, "order over markers": 17, "reports": 3},
    300: {"repeats": 84, "order over markers": 96, "reports": 30},
    1000: {"repeats": 146, "order over markers": 342, "reports": 212},
    3000: {"repeats": 307, "order over markers": 2691, "reports": 9818},
}
SAME = {"repeats": ("seeds and support", "repeats and redundancy"), "order over markers": ("order over markers",), "reports": ("reports", "heuristic reduction", "order over reports")}


def main() -> None:
    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    shared = os.environ.get("BENCH_SHARED_DIR") or "file://" + tempfile.mkdtemp(prefix="reuse_graph_bench_")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.checkpoint.dir", shared)
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from reuse_graph.catalog import experiments
    from reuse_graph.operators import cover
    from reuse_graph.plans import network
    from reuse_graph.session import prepare
    from reuse_graph.sources import corpus
    from reuse_graph.stages import forced_seconds

    prepare(spark)
    words, times = 20, {}
    docs = corpus.documents_as_corpus(spark.read.parquet(f"{sf}/documents.parquet"))
    began = time.perf_counter()
    e = network.gather(docs, words)
    times["gather"] = time.perf_counter() - began
    times["network_substring"] = forced_seconds(cover.greedy_cover(network.explain(e)))
    times["network_time_only"] = forced_seconds(cover.greedy_cover(network.explain(e, "time")))
    times["end_to_end"] = times["gather"] + times["network_substring"]
    stages, _ = network.timed_stages(docs, words)
    times |= {f"documents: {k}": v for k, v in stages.items()}
    times["documents: exact over heuristic"] = stages["exact reduction"] / max(stages["heuristic reduction"], 1e-9)

    ratios = {}
    for n, stage, s in experiments.stage_rows(spark):
        times[f"{n} nodes: {stage}"] = s
    for n, printed in PRINTED.items():
        own = {k: sum(times[f"{n} nodes: {s}"] for s in held) for k, held in SAME.items()}
        ratios[str(n)] = {k: round(printed[k] / own[k], 2) for k in printed} | {"total": round(sum(printed.values()) / sum(own.values()), 2)}
        times[f"{n} nodes: total"] = sum(own.values())
    line = {"metric": "end_to_end_network", "value": round(times["end_to_end"], 3), "unit": "sec", "queries": {k: round(v, 3) for k, v in times.items()}, "sf": sf, "times_faster_than_printed": ratios}
    print(json.dumps(line))
    spark.stop()


if __name__ == "__main__":
    main()
