"""Running time, speed-up, selectivity, sizes, and the delay between answers."""

from __future__ import annotations

import threading
import time
import uuid
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession

from .engine import count, evaluate
from .model import CompQuery, filtered
from .plans.baselines import pushed_down
from .sources import drain


def timed(make: Callable[[], DataFrame]) -> float:
    """Seconds until the answer is written to a sink that keeps nothing; planning counts."""
    start = time.perf_counter()
    drain(make())
    return time.perf_counter() - start


def speed_up(q: CompQuery, baseline: Callable[[CompQuery], DataFrame] = pushed_down) -> float:
    return timed(lambda: baseline(q)) / timed(lambda: evaluate(q))


def sizes(q: CompQuery) -> dict[str, int]:
    return {"N": sum(filtered(q, r.name).count() for r in q.relations), "OUT": count(q)}


def selectivity(of: Callable[[float], CompQuery], k: float) -> dict[str, float]:
    """Answers at offset k over those at offset 0, and over the join without comparisons."""
    q = of(k)
    out, whole = count(q), pushed_down(CompQuery(q.relations, (), None, q.filters)).count()
    return {"vs_k0": out / max(1, count(of(0))), "vs_join": out / max(1, whole)}


def answers(df: DataFrame) -> Iterator[tuple[float, tuple]]:
    """Answers one at a time with the seconds since the one before; a partition at a time is on the driver."""
    last = time.perf_counter()
    for row in df.toLocalIterator():
        now = time.perf_counter()
        yield now - last, tuple(row)
        last = time.perf_counter()


def within(spark: SparkSession, seconds: float, run: Callable[[], object]) -> object | None:
    """What run returns, or None if its jobs were cancelled because the time limit had passed: an unfinished run."""
    sc, name, over = spark.sparkContext, uuid.uuid4().hex, threading.Event()
    done = threading.Event()

    def watch():
        if done.wait(seconds):
            return
        over.set()
        # jobs that start later belong to the run as well
        while not done.wait(0.2):
            sc.cancelJobGroup(name)

    watcher = threading.Thread(target=watch, daemon=True)
    sc.setJobGroup(name, "run with a time limit", interruptOnCancel=True)
    watcher.start()
    try:
        return run()
    except Exception:
        if over.is_set():
            return None
        raise
    finally:
        done.set()
        watcher.join()
        sc.setLocalProperty("spark.jobGroup.id", None)
