"""Times the headline queries and prints one line of JSON.

Environment: BENCH_SF_DIR (default the 0.1 scale), BENCH_CPUS (default 8).
Each query runs once to warm up on the smallest tables; then its time is the
time to compute all its rows.
"""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
#: Planner on full data, probes, samplers against each other, and moments.
HEADLINE = (
    "best_speech_orders_count_1997", "best_speech_lineitem_count_1997", "best_speech_events_30d", "atom_moments_events_ticks", "probe_window_events",
    "probe_star_join_region", "equispaced_sample", "uniform_sample_speech", "designed_sample_speech", "speech_by_key", "pla_full_orders", "best_trade_events", "session_repeats",
)


def samplers(spark) -> dict[str, float]:
    """Mean time and scaled error of full, uniform and designed sampling on a
    planted year, over ten seeds."""
    from series_speech import workloads as w

    runs = w.compare_samplers(spark, w.planted(spark, SF_DIR, 60.0), (8,), 10).toPandas()
    out = {}
    for sampler, g in runs.groupby("sampler"):
        out |= {f"{sampler}_s": round(g.seconds.mean(), 3), f"{sampler}_scaled_mse": round(g.scaled_mse.mean(), 3), f"{sampler}_probes": round(g.probes.mean(), 1)}
    return out


def main() -> None:
    from pyspark.sql import SparkSession

    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from series_speech.queries import QUERIES

    small = str(Path(SF_DIR).parent / "sf0.001")
    small = small if os.path.isdir(small) else SF_DIR
    seconds: dict[str, float] = {}
    for name in HEADLINE:
        QUERIES[name](spark, small).count()
        began = time.time()
        QUERIES[name](spark, SF_DIR).write.format("noop").mode("overwrite").save()
        seconds[name] = round(time.time() - began, 3)
    print(json.dumps({"metric": "headline_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": SF_DIR, "samplers": samplers(spark)}))


if __name__ == "__main__":
    main()
