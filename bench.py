"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

With $BENCH_AGAINST set, each is also timed as the plain join with pushdown, as removals whatever the planner chooses, and as input and output alone, up to $BENCH_LIMIT seconds (null: not finished).
"""

from __future__ import annotations

import json
import os

from pyspark.sql import SparkSession

from cmpjoin import workloads
from cmpjoin.engine import evaluate
from cmpjoin.measures import timed, within
from cmpjoin.plans.baselines import io_floor, pushed_down

NAMES = ("w1", "w3", "w5", "w6", "w7", "w8", "w10", "w11", "w13", "w14a", "w16", "w1_all_k24")


def against(spark: SparkSession, at: str, limit: float) -> dict:
    """Seconds of each method on the queries that have a builder; null where the limit cut it off."""
    out = {}
    for n in NAMES:
        if n != "w8":
            build = (lambda: workloads.w1(spark, at, 24, returned_only=False)) if n == "w1_all_k24" else lambda n=n: workloads.BUILDERS[n](spark, at)
            runs = {"pushdown": lambda: timed(lambda: pushed_down(build())), "reduced": lambda: timed(lambda: evaluate(build(), "reduced"))}
            runs["input_output"] = lambda: timed(lambda: (q := build(), io_floor(q, q.relations[0].df.limit(0)), q.relations[0].df.limit(0))[-1])
            out[n] = {k: s and round(s, 3) for k, run in runs.items() for s in [within(spark, limit, run)]}
    return out


def main() -> None:
    cpus, at = os.environ.get("BENCH_CPUS", "8"), os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", "16").config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    found = workloads.queries()
    found["w1"](spark, at).limit(1).collect()
    seconds = {n: round(timed(lambda n=n: found[n](spark, at)), 3) for n in NAMES}
    said = {"metric": "headline_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(at)}
    if os.environ.get("BENCH_AGAINST"):
        said["against"] = against(spark, at, float(os.environ.get("BENCH_LIMIT", "30")))
    print(json.dumps(said))


if __name__ == "__main__":
    main()
