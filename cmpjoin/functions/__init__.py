"""User functions around the methods: sides of comparisons, commutative folds, blocks of a prefix, sorted groups side by side, feature vectors.

Built-in expressions are the first choice everywhere else; these are for functions that they cannot say.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce

import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators.ranges import BLOCK, Condition


def side_udf(f: Callable[..., pd.Series]) -> Callable[..., Column]:
    """A side of a comparison: any function of one relation's columns to the reals, over Arrow batches. Nulls arrive as NaN or None, and a NaN that comes back is a null."""

    def side(*columns: pd.Series) -> pd.Series:
        return f(*columns)

    side.__annotations__ = {"columns": pd.Series, "return": pd.Series}
    return F.pandas_udf(side, "double")


def fold_by(df: DataFrame, keys: list[str], value: str, combine: Callable, name: str, salts: int = 64) -> DataFrame:
    """Any commutative and associative function of two values, folded per key. Null values are left out, and a key with nulls only gives no row; null keys are one key.

    Each batch is folded where it lies, so that a key sends one row for each batch; the rows of a key meet in as many places as there are salts, and what those give in one.
    """
    ddl = df.schema[value].dataType.simpleString()
    schema = ", ".join(f"`{k}` {df.schema[k].dataType.simpleString()}" for k in keys) + f", `{name}` {ddl}"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            folded: dict[tuple, object] = {}
            for *key, v in zip(*(column.to_pylist() for column in batch.columns), strict=True):
                at = tuple(key)
                folded[at] = combine(folded[at], v) if at in folded else v
            of_keys = zip(*folded, strict=True) if folded else [()] * len(keys)
            arrays = [pa.array(k, column.type) for k, column in zip([*of_keys, folded.values()], batch.columns, strict=True)]
            yield pa.RecordBatch.from_arrays(arrays, names=[*keys, name])

    def last(values: pd.Series):
        return reduce(combine, values)

    last.__annotations__ = {"values": pd.Series, "return": float}
    again = F.pandas_udf(last, ddl)
    parts = df.where(F.col(value).isNotNull()).select(*keys, value).mapInArrow(run, schema).withColumn("__salt", F.pmod(F.spark_partition_id(), F.lit(salts)))
    return parts.groupBy(*keys, "__salt").agg(again(name).alias(name)).groupBy(*keys).agg(again(name).alias(name))


class PrefixBlocks:
    """One row for each block of ranks that a prefix of k rows touches."""

    def eval(self, k: int, block: int):
        if k is not None:
            for b in range((k - 1) // block + 1):
                yield (b,)


def prefix_blocks(spark, name: str = "prefix_blocks"):
    """Registers the table function for use in SQL, and returns it."""
    made = F.udtf(PrefixBlocks, returnType="blk bigint")
    spark.udtf.register(name, made)
    return made


def cogroup_join(parts: DataFrame, r: DataFrame, z: list[str], c: Condition, most: int = 10 * BLOCK * BLOCK) -> DataFrame:
    """parts joined with the rows of r that satisfy c, by sorting each group of r and a binary search for each part. Both groups of a key come into one task's memory, so groups
    above `most` rows raise; rank_block_join has no such limit. Null keys, coordinates and bounds match nothing."""
    rest = [x for x in r.columns if x not in z]
    parts, r = parts.where(F.col(c.bound).isNotNull()), r.where(F.col(c.point).isNotNull())
    for k in z:
        parts, r = parts.where(F.col(k).isNotNull()), r.where(F.col(k).isNotNull())
    fields = [*parts.schema.fields, *(r.schema[x] for x in rest)]

    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        if max(len(left), len(right)) > most:
            raise ValueError("a group is too large to be sorted in memory")
        right = right.sort_values(c.point, ascending=True, kind="stable").reset_index(drop=True)
        # below: the first n rows match; above: all but the first n
        side = "left" if c.strict != c.above else "right"
        n = right[c.point].searchsorted(left[c.bound], side=side) if len(left) else []
        spans = [range(k, len(right)) if c.above else range(k) for k in n]
        rows = [i for i, s in enumerate(spans) for _ in s]
        hits = [j for s in spans for j in s]
        return pd.concat([left.iloc[rows].reset_index(drop=True), right[rest].iloc[hits].reset_index(drop=True)], axis=1)

    from pyspark.sql.types import StructType

    return parts.groupBy(*z).cogroup(r.groupBy(*z)).applyInPandas(run, StructType(fields))


def to_features(df: DataFrame, columns: list[str], name: str = "features") -> DataFrame:
    """The numeric columns as one vector for model training, without a file between. Rows with a null in one of them are kept, the null as NaN."""
    from pyspark.ml.feature import VectorAssembler

    return VectorAssembler(inputCols=columns, outputCol=name, handleInvalid="keep").transform(df)


__all__ = ["PrefixBlocks", "cogroup_join", "fold_by", "prefix_blocks", "side_udf", "to_features"]
