"""Comparisons over streams: bounded matches of two streams, matches with a static helper, windows, running extrema, late and repeated rows.

Long comparisons are out of scope here: the helper of a removed leaf would have to be taken back when it improves.
"""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..storage import fresh_path


def replay(spark: SparkSession, path: str, time: str, late: str) -> DataFrame:
    """A table's files as a stream, with a watermark on a time column, which becomes an instant of the session's zone. The schema comes from the files' footers."""
    rows = spark.readStream.schema(spark.read.parquet(path).schema).parquet(path + "*")
    return rows.withColumn(time, F.col(time).cast("timestamp")).withWatermark(time, late)


def matched(left: DataFrame, right: DataFrame, condition: str, how: str = "inner") -> DataFrame:
    """Two streams. The condition must bound the time between both, so that state can be let go."""
    return left.join(right, F.expr(condition), how)


def against_helper(stream: DataFrame, helper: DataFrame, z: list[str], condition: str) -> DataFrame:
    """A stream and a static reduced relation, with a comparison between them."""
    return stream.join(helper, z).where(condition)


def tumbling(stream: DataFrame, time: str, length: str, keys: list[str], aggs: list, slide: str | None = None) -> DataFrame:
    w = F.window(time, length, slide) if slide else F.window(time, length)
    out = stream.groupBy(w.alias("w"), *keys).agg(*aggs)
    return out.select(F.col("w.start").alias("since"), *(c for c in out.columns if c != "w"))


def sessions(stream: DataFrame, time: str, gap: str, keys: list[str]) -> DataFrame:
    out = stream.groupBy(F.session_window(time, gap).alias("w"), *keys).agg(F.count(F.lit(1)).alias("n"))
    return out.select(F.col("w.start").alias("since"), F.col("w.end").alias("until"), *keys, "n")


def running_extremum(stream: DataFrame, keys: list[str], value: str, kind: str = "min") -> DataFrame:
    """The helper column of a leaf that streams in: it only ever falls (or rises)."""
    return stream.groupBy(*keys).agg(getattr(F, kind)(value).alias(kind))


def once(stream: DataFrame, keys: list[str]) -> DataFrame:
    """Rows with new keys, as far back as the watermark reaches."""
    return stream.dropDuplicatesWithinWatermark(keys)


def run_available(stream: DataFrame, mode: str = "append", label: str = "stream") -> DataFrame:
    """Run over all that is there now and return what was written. In complete mode the last batch replaces those before it."""
    spark = stream.sparkSession
    at, notes = fresh_path(spark, label), fresh_path(spark, label + "-notes")
    _run(stream, mode, at, notes)
    return spark.read.schema(stream.schema).parquet(at)


def _run(stream: DataFrame, mode: str, at: str, notes: str):
    w = stream.writeStream.outputMode(mode).option("checkpointLocation", notes).trigger(availableNow=True)
    if mode == "complete":
        w = w.foreachBatch(lambda df, number: df.write.mode("overwrite").parquet(at))
    else:
        w = w.format("parquet").option("path", at)
    running = w.start()
    running.awaitTermination()
    return running


def run_updates(stream: DataFrame, keys: list[str], label: str = "updates") -> DataFrame:
    """Run a stream that gives a new row for a key whenever it changes, and return the last row of each key. A batch that is run again replaces what it wrote."""
    spark = stream.sparkSession
    at, notes = fresh_path(spark, label), fresh_path(spark, label + "-notes")
    spark.createDataFrame([], stream.schema).withColumn("__batch", F.lit(-1).cast("bigint")).write.parquet(f"{at}/empty")

    def keep(df: DataFrame, number: int) -> None:
        df.withColumn("__batch", F.lit(number).cast("bigint")).write.mode("overwrite").parquet(f"{at}/{number}")

    stream.writeStream.outputMode("update").option("checkpointLocation", notes).trigger(availableNow=True).foreachBatch(keep).start().awaitTermination()
    rest = [c for c in stream.columns if c not in keys]
    seen = spark.read.option("recursiveFileLookup", "true").schema(stream.withColumn("__batch", F.lit(0).cast("bigint")).schema).parquet(at)
    return seen.groupBy(*keys).agg(F.max_by(F.struct(*rest), "__batch").alias("__r")).select(*keys, "__r.*")


def deliveries(parts: list[DataFrame], time: str, late: str, step: Callable[[DataFrame], DataFrame], label: str = "deliveries") -> tuple[DataFrame, int]:
    """Static tables that arrive one after another, taken in by one stream in append mode with a watermark that holds from each delivery to the next. Gives what was finished, and how many rows came too late."""
    spark = parts[0].sparkSession
    inbox, at, notes = (fresh_path(spark, f"{label}-{x}") for x in ("inbox", "out", "notes"))
    dropped = 0
    for k, part in enumerate(parts):
        part.write.parquet(f"{inbox}/{k}")
        rows = spark.readStream.schema(part.schema).parquet(f"{inbox}/*")
        stream = step(rows.withColumn(time, F.col(time).cast("timestamp")).withWatermark(time, late))
        running = _run(stream, "append", at, notes)
        dropped += sum(int(o["numRowsDroppedByWatermark"]) for p in running.recentProgress for o in p["stateOperators"])
    return spark.read.schema(stream.schema).parquet(at), dropped


def tallied(stream: DataFrame, key: str, value: str) -> DataFrame:
    """State of our own per key, for folds that no built-in aggregate says: how many values there were, and the two greatest. The two greatest are merged frame by frame, so a hot key holds one frame."""
    ident = stream.schema[key].dataType.simpleString()

    def step(at, frames, state):
        n, first, second = state.get if state.exists else (0, None, None)
        for frame in frames:
            top = frame[value].nlargest(2).tolist()
            best = sorted([x for x in (first, second, *top) if x is not None], reverse=True)
            first, second = [*best, None, None][:2]
            n += int(frame[value].count())
        state.update((n, first, second))
        yield pd.DataFrame({key: [at[0]], "n": [n], "most": pd.Series([first], dtype="float64"), "next": pd.Series([second], dtype="float64")})

    return stream.groupBy(key).applyInPandasWithState(step, f"{key} {ident}, n bigint, most double, next double", "n bigint, most double, next double", "update", "NoTimeout")


__all__ = ["against_helper", "deliveries", "matched", "once", "replay", "run_available", "run_updates", "running_extremum", "sessions", "tallied", "tumbling"]
