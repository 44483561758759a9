"""Headline queries over $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

`queries` holds end-to-end seconds.  `kernels` holds, for each sliding-window method, microseconds for each
row of a single-threaded run (without reading answers), mean bytes kept and profile cells computed for each row; at
k = 20 and W = 100,000, the published setting, for the two fastest methods.
"""

from __future__ import annotations

import json
import os
import random
import sys
import tempfile
import time
from pathlib import Path

ROOT = str(Path(__file__).resolve().parent)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")
sys.path.insert(0, ROOT)

from pyspark.sql import SparkSession  # noqa: E402

from worldtop.model import RowWindow  # noqa: E402
from worldtop.queries import methods, operators  # noqa: E402
from worldtop.semantics import MostProbableK  # noqa: E402
from worldtop.synopsis import synopsis  # noqa: E402

SF_DIR, CPUS = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
HEADLINE = [
    "topk_member", "topk_threshold", "topk_rank_winner", "topk_vector", "keyed_topk_member", "compact_size", "exp_compact_size_synth",
    *[f"sw_member_{m}" for m in ("recompute", "full_window", "set_queue", "delta_queue", "segment_queue", "buffered_segments")],
    *[f"sw_{s}_buffered_segments" for s in ("threshold", "rank_winner", "vector")],
    "sw_time_member_buffered_segments", "sw_keyed_member", "sw_changes_member", "op_hopping_panes", "stream_member",
]
KERNEL_METHODS = ("full_window", "set_queue", "delta_queue", "segment_queue", "buffered_segments")


def kernels(n: int = 12_000) -> list[dict]:
    """One-threaded cost and space of the methods on uniform data, after a window's worth of warm-up."""
    out = []
    for k, w in ((5, 1000), (20, 1000), (5, 8000), (20, 100_000)):
        published = w == 100_000  # the queues of sets and plain segments would take minutes
        rnd = random.Random(1)
        rows = [(-rnd.random(), i, rnd.random() or 0.5, i) for i in range(1, max(n, w + 20_000 * published) + 1)]
        for m in ("full_window", "buffered_segments") if published else KERNEL_METHODS:
            slow = m in ("set_queue", "delta_queue") and k > 5
            state, took, seen, cells = synopsis(m, RowWindow(w), MostProbableK(k)), 0.0, [], 0
            last = w + 1500 if slow else len(rows)
            for i, row in enumerate(rows[:last], 1):
                if i == w + 1:
                    began, cells = time.perf_counter(), state.counts["cells_computed"]
                state.offer(row)
                if i > w and i % 500 == 0:
                    seen.append(state.metrics()["space_bytes"])
            took = time.perf_counter() - began
            out.append({"method": m, "k": k, "w": w, "us_per_row": round(1e6 * took / (last - w), 2), "mean_bytes": round(sum(seen) / len(seen)), "cells_per_row": round((state.counts["cells_computed"] - cells) / (last - w), 1)})
    return out


def main() -> None:
    folder = tempfile.mkdtemp(prefix="worldtop-bench-")
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", "6g")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.checkpoint.dir", f"file://{folder}")
        .config("spark.sql.warehouse.dir", f"{folder}/warehouse")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    every = methods.QUERIES | operators.QUERIES
    every["op_scan_parquet"](spark, SF_DIR).collect()
    every["topk_member"](spark, SF_DIR).collect()
    seconds = {}
    for name in HEADLINE:
        began = time.perf_counter()
        every[name](spark, SF_DIR).write.format("noop").mode("overwrite").save()
        seconds[name] = round(time.perf_counter() - began, 3)
    spark.stop()
    print(json.dumps({"metric": "headline queries", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": SF_DIR.rstrip("/").rpartition("sf")[2], "kernels": kernels()}))


if __name__ == "__main__":
    main()
