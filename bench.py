"""Headline timings: one JSON line.

BENCH_SF_DIR (default /root/testdata/sf0.1) and BENCH_CPUS choose data and cores. The
default synthetic table of the published experiments (10 dimensions of 100 values, about
100 000 base cells at sf0.1) is searched both ways, search and generality filter
apart; sweeps over thresholds, dimensions and numbers of rows follow, at more points
with BENCH_ALL=1. Counters go into the line too, with what the paper reports of them: cells saved,
seconds a cell, speed-up; and the JVM's peak memory.
"""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

from minorlens import queries as core
from minorlens.functions.threshold import Threshold
from minorlens.operators.model import GroupSpec, base_cells, encode
from minorlens.plans import search
from minorlens.sources.workloads import half_normal

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
FULL = os.environ.get("BENCH_FULL", "1") == "1"
#: All nine thresholds and each number of dimensions; else some of them.
ALL = os.environ.get("BENCH_ALL", "0") == "1"


def session() -> SparkSession:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", "16g").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def synthetic(spark: SparkSession, dims: int, one_in: int):
    names = tuple(f"d{i + 1}" for i in range(dims))
    spec = GroupSpec(names, population="n", positives="pos")
    return encode(base_cells(half_normal(dims, one_in=one_in)(spark, SF), spec), names)


def run(data, threshold: str, tag: str, out: dict, counts: dict, measures: dict) -> None:
    """Both searches at one threshold: seconds of search and filter, counters, and the one against the other."""
    bar = Threshold.absolute(threshold).resolve(data.n, data.pos)
    totals = {}
    for name, method in (("lookahead", search.lookahead_search), ("dynamic", search.dynamic_search)):
        began = time.time()
        found = method(data, bar)
        searched = time.time()
        general = found.general().count()
        ended = time.time()
        out[f"{name}_search_{tag}"] = round(searched - began, 2)
        out[f"{name}_filter_{tag}"] = round(ended - searched, 2)
        totals[name] = (ended - began, searched - began, found.counters)
        counts[f"{name}_{tag}"] = found.counters | {"general": general}
        found.unstage()
    (t1, s1, c1), (t2, s2, c2) = totals["lookahead"], totals["dynamic"]
    measures[tag] = {
        "speed_up": round(t1 / t2, 2), "cells_saved": round(1 - c2["cells_searched"] / max(c1["cells_searched"], 1), 4),
        "lookahead_us_a_cell": round(1e6 * s1 / max(c1["cells_searched"], 1), 1), "dynamic_us_a_cell": round(1e6 * s2 / max(c2["cells_searched"], 1), 1),
    }


def peak_mb(spark: SparkSession) -> int:
    pools = spark._jvm.java.lang.management.ManagementFactory.getMemoryPoolMXBeans()
    return sum(p.getPeakUsage().getUsed() for p in pools) >> 20


def main() -> None:
    spark = session()
    out: dict[str, float] = {}
    counts: dict[str, dict[str, int]] = {}
    measures: dict[str, dict[str, float]] = {}
    core.QUERIES["apex_stats_toxic"](spark, SF).collect()  # the session's own start is not timed
    for name in ("base_cells_star", "cube_expand_star", "cube_lattice_urgent", "probable_pruned_toxic", "most_general_lookahead_star", "most_general_dynamic_urgent", "most_general_levelwise_star", "summary_toxic"):
        began = time.time()
        core.QUERIES[name](spark, SF).write.format("noop").mode("overwrite").save()
        out[name] = round(time.time() - began, 2)
    args = (out, counts, measures)
    six = synthetic(spark, 6, 6)
    run(six, "0.9", "warm_up", {}, {}, {})
    for t in ("0.45", "0.47", "0.5", "0.55", "0.6", "0.7", "0.75", "0.8", "0.9") if ALL else ("0.47", "0.6", "0.9"):
        run(six, t, f"6d_{t}", *args)
    for dims in (4, 5, 7, 8, 9) if ALL else (4, 8):
        run(synthetic(spark, dims, 6), "0.6", f"{dims}d_0.6", *args)
    for one_in in (24, 12, 3) if ALL else (12,):
        run(synthetic(spark, 6, one_in), "0.6", f"6d_0.6_one_in_{one_in}", *args)
    if FULL:
        ten = synthetic(spark, 10, 6)
        for t in ("0.47", "0.6") if ALL else ("0.47",):
            run(ten, t, f"10d_{t}", *args)
    line = {"metric": "headline seconds", "value": round(sum(out.values()), 2), "unit": "sec", "queries": out, "measures": measures, "counters": counts}
    print(json.dumps(line | {"jvm_peak_mb": peak_mb(spark), "sf": os.path.basename(SF.rstrip("/")).removeprefix("sf"), "cpus": int(CPUS)}))


if __name__ == "__main__":
    main()
