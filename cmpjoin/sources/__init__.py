"""Where data come from and go to: tables with pruning, other formats, edge lists, sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scan(spark: SparkSession, sf_dir: str, name: str, columns: list[str], predicate: str | None = None) -> DataFrame:
    """Columns and rows that are asked for; both reach the Parquet scan."""
    df = table(spark, sf_dir, name)
    return (df.where(predicate) if predicate else df).select(*columns)


def scan_as(spark: SparkSession, fmt: str, path: str, schema: str, **options: str) -> DataFrame:
    """CSV, JSON, ORC or text with a stated schema, so that no pass over the data infers one."""
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def register(df: DataFrame, name: str) -> DataFrame:
    df.createOrReplaceTempView(name)
    return df.sparkSession.table(name)


def edges_from(df: DataFrame, src: str, dst: str) -> DataFrame:
    """Distinct edges without loops."""
    return df.select(F.col(src).alias("src"), F.col(dst).alias("dst")).where("src <> dst").distinct()


def degrees(edges: DataFrame, end: str = "src") -> DataFrame:
    return edges.groupBy(F.col(end).alias("node")).agg(F.count(F.lit(1)).alias("deg"))


def write(df: DataFrame, path: str, partition_by: list[str] | None = None, fmt: str = "parquet", mode: str = "errorifexists") -> None:
    w = df.write.format(fmt).mode(mode)
    (w.partitionBy(*partition_by) if partition_by else w).save(path)


def write_bucketed(df: DataFrame, name: str, by: list[str], buckets: int) -> None:
    """A table bucketed and sorted by join key, for queries that meet the same key again."""
    df.write.bucketBy(buckets, *by).sortBy(*by).mode("overwrite").saveAsTable(name)


def drain(df: DataFrame) -> None:
    """Compute everything, keep nothing: for timing."""
    df.write.format("noop").mode("overwrite").save()


#: Bytes of a side, as the optimizer knows them, up to which it may be sent to every executor.
BROADCAST = 64 << 20


def equi_join(left: DataFrame, right: DataFrame, on: list[str], strategy: str = "auto", how: str = "inner") -> DataFrame:
    """An equality join by auto, merge, shuffle_hash or broadcast. A right side that is larger than BROADCAST, or of unknown size, is merged instead of sent."""
    if strategy == "broadcast":
        size = int(str(right._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
        strategy = "broadcast" if size <= BROADCAST else "merge"
    elif strategy not in ("auto", "merge", "shuffle_hash"):
        raise ValueError(f"unknown strategy {strategy}")
    return left.join(right if strategy == "auto" else right.hint(strategy), on, how)
