"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line, and a line per query to stderr as it ends.

A query runs once to warm up and, if that took less than SLOW_S, REPEATS times after; the median counts (else the one
run). After $BENCH_BUDGET_S seconds, or when stopped, what is left is named in "skipped" and the line is printed. The quadratic baselines run on
sf0.01, so that they end. The enlarged series repeats the line items 17 times with hash-jittered prices (10M rows at sf0.1).
"""

from __future__ import annotations

import json
import os
import signal
import sys
import time
from statistics import median

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from trend_support import registry
from trend_support import workloads as W
from trend_support.model import Lag, Statement
from trend_support.operators import constrained, exact, sampling
from trend_support.operators.ranking import global_rank

REPEATS = int(os.environ.get("BENCH_REPEATS", "2"))
BUDGET_S = float(os.environ.get("BENCH_BUDGET_S", "480"))
SLOW_S = 12
UP = Statement(0, None)
HEADLINE = [
    "sup_sweep", "sup_histogram", "sup_broadcast", "sup_by_nation", "sup_items_price", "sup_weighted", "sup_halo", "sup_single_point", "sup_match_lag",
    "est_pair", "est_point", "win_sum", "join_asof_back", "tightest_by_nation", "best_range_by_nation", "best_range_halfopen", "tightest", "sup_dyadic",
]
BASELINES = ["sup_allpairs", "sup_sorted_pairs_points", "best_range_grid"]


def enlarged(spark, sf):
    """The very large series: line items times 17, targets in cents with a deterministic jitter."""
    l = W.table(spark, sf, "lineitem").select("l_shipdate", "l_extendedprice", "l_orderkey")
    x = l.crossJoin(spark.range(17).withColumnRenamed("id", "copy"))
    y = W.scaled("l_extendedprice") + F.pmod(F.xxhash64("l_orderkey", "copy", "l_extendedprice"), F.lit(10007))
    side = F.when(F.col("l_shipdate") < W.moment("1998-06-01"), "b").otherwise("e")
    return x.select(side.alias("side"), y.alias("y"))


def ranked_events(spark, sf, n):
    """The first n events as one series with rank positions, in halves."""
    e = W.table(spark, sf, "events").select(W.micros("ts").alias("t0"), F.col("event_id").alias("id"), W.scaled("value").alias("y"))
    r = global_rank(e, [], "t0", "id", "t").where(F.col("t") < n)
    return r.select(F.when(F.col("t") < n // 2, "b").otherwise("e").alias("side"), "t", "id", "y")


def runs(spark, sf) -> dict:
    small = os.path.join(os.path.dirname(sf.rstrip("/")), "sf0.01")
    out = {name: (lambda n=name: registry.QUERIES[n](spark, sf)) for name in HEADLINE}
    out["series_10m_exact"] = lambda: exact.support_cumulative(enlarged(spark, sf), UP, strategy="histogram")
    out["series_10m_sampled"] = lambda: sampling.support_poisson_pairs(enlarged(spark, sf), UP, 10_000)
    for n in (10_000, 42_000, 100_000):
        out[f"free_n{n}"] = lambda n=n: exact.support_cumulative(ranked_events(spark, sf, n), UP)
    for width in (100, 1000, 10_000):
        out[f"window_{width}_halo"] = lambda w=width: constrained.support_halo(ranked_events(spark, sf, 20_000), UP, Lag(1, w), chunk=4096)
        out[f"window_{width}_pairs"] = lambda w=width: constrained.support_small_window(ranked_events(spark, sf, 20_000), UP, Lag(1, w))
    out |= {f"{name}_sf0.01": (lambda n=name: registry.QUERIES[n](spark, small)) for name in BASELINES}
    return out


def main() -> None:
    sf, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    began = time.perf_counter()
    took: dict[str, float] = {}
    left: list[str] = []

    def report(*_):
        print(json.dumps({"metric": "headline_queries_total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": os.path.basename(sf.rstrip("/")), "skipped": [n for n in left if n not in took]}), flush=True)
        if _:
            os._exit(0)

    signal.signal(signal.SIGTERM, report)
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g"))
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    todo = runs(spark, sf)
    todo["sup_histogram"]().collect()  # the session's own start doesn't count
    left += todo
    for name, run in todo.items():
        if time.perf_counter() - began > BUDGET_S:
            break
        seconds = []
        for _ in range(REPEATS + 1):
            t = time.perf_counter()
            run().write.format("noop").mode("overwrite").save()
            seconds.append(time.perf_counter() - t)
            if seconds[0] > SLOW_S:
                break
        took[name] = round(median(seconds[1:] or seconds), 3)
        print(f"{name} {took[name]} s ({len(seconds)} runs)", file=sys.stderr, flush=True)
    report()


if __name__ == "__main__":
    main()
