"""Bottom-k sketches of shingle hashes.

A sketch is the k smallest distinct 64-bit hashes of a text's word shingles, in ascending order. Sketches of parts merge into the
sketch of the whole by keeping the k smallest of both. From two sketches follow resemblance, containment and the number of distinct
shingles. Words are `[^\\x20\\x09-\\x0D]+` with A-Z in lower case; a text with fewer words than a shingle has its whole word
sequence as the only shingle.

Defined cases: null counts as the empty text; a text without words has the empty sketch, which is like another empty sketch
(likeness 1) and unlike any other (0); equal texts have equal sketches; equal ids are ordered by a hash of their text; a single row is its
own successor; other columns are not read.
"""

from __future__ import annotations

import base64
import hashlib
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.ml.feature import Bucketizer
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .shared import partitions, whole_text
from .shingles import WORDS, shingle_hashes, shingle_sets

K = 256


def sketch(text: str, k: int = K, words: int = WORDS) -> np.ndarray:
    return shingle_hashes(text, words)[:k]


def merge(a: np.ndarray, b: np.ndarray, k: int = K) -> np.ndarray:
    return np.union1d(a, b)[:k]


def resemblance(a: np.ndarray, b: np.ndarray, k: int = K) -> float:
    """Share of the k smallest hashes of the union that both have."""
    if not len(a) and not len(b):
        return 1.0
    both = np.concatenate([a, b])
    both.sort()
    fresh = np.concatenate([[True], both[1:] != both[:-1]])
    union = both[fresh][:k]
    shared = both[1:][~fresh[1:]]
    return float(np.searchsorted(shared, union[-1], "right")) / len(union)


def distinct(a: np.ndarray, k: int = K) -> float:
    """Estimated number of distinct shingles; exact below k."""
    return float(len(a)) if len(a) < k else (k - 1) / (float(a[k - 1]) / 2.0**64)


def containment(a: np.ndarray, b: np.ndarray, k: int = K) -> float:
    """Estimated share of a's shingles that b has."""
    if not len(a):
        return 1.0
    union = merge(a, b, k)
    return min(1.0, resemblance(a, b, k) * distinct(union, k) / distinct(a, k))


def as_string(a: np.ndarray) -> str:
    return base64.b64encode(a.astype("<u8").tobytes()).decode()


def from_string(s: str) -> np.ndarray:
    return np.frombuffer(base64.b64decode(s), "<u8").astype(np.uint64)


def edited_text(text: str, following: str) -> str:
    cut = len(text) // 4
    return text[: len(text) - cut] + following[:cut]


def fingerprints(docs: DataFrame, k: int = K, words: int = WORDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: id, fingerprint. No shuffle."""
    ident = docs.schema[id_col].dataType.simpleString()

    def run(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([as_string(s[:k]) for s in shingle_sets(batch.column(1), words)], pa.string())], names=["doc_id", "fingerprint"])

    return docs.select(docs[id_col].alias("doc_id"), whole_text(text_col).alias("text")).mapInArrow(run, f"doc_id {ident}, fingerprint string")


def merged(prints: DataFrame, by: list[str], k: int = K) -> DataFrame:
    """(by, fingerprint): sketch of each group of documents, as of all their texts' shingles together. Hashes are spread, then the k smallest of each salted part and of each group are kept. Null fingerprints count as empty."""

    def run(batches):
        for batch in batches:
            arrays = [from_string(s) if s is not None else np.empty(0, np.uint64) for s in batch.column(len(by)).to_pylist()]
            take = np.repeat(np.arange(len(arrays)), [len(a) for a in arrays])
            flat = np.concatenate(arrays) if arrays else np.empty(0, np.uint64)
            yield pa.RecordBatch.from_arrays([*(batch.column(i).take(pa.array(take)) for i in range(len(by))), pa.array(flat.astype(np.int64) ^ np.int64(-(2**63)))], names=[*by, "h"])  # order of unsigned values

    def strings(batches):
        for batch in batches:
            lists = batch.column(len(by)).to_pylist()
            made = [as_string((np.array(x or [], np.int64) ^ np.int64(-(2**63))).view(np.uint64)) for x in lists]
            yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in range(len(by))), pa.array(made, pa.string())], names=[*by, "fingerprint"])

    keys = ", ".join(f"`{b}` {prints.schema[b].dataType.simpleString()}" for b in by)
    flat = prints.select(*by, "fingerprint").mapInArrow(run, f"{keys}, h bigint").distinct()
    part = flat.withColumn("salt", F.pmod(F.xxhash64("h"), F.lit(64)))
    few = part.withColumn("r", F.row_number().over(Window.partitionBy(*by, "salt").orderBy("h"))).where(F.col("r") <= k)
    kept = few.groupBy(*by).agg(F.slice(F.sort_array(F.collect_list("h")), 1, k).alias("hashes"))  # k of each salt at most
    every = prints.select(*by).distinct()
    same = [F.col(f"e.{b}").eqNullSafe(F.col(f"k.{b}")) for b in by]
    found = every.alias("e").join(kept.alias("k"), reduce(lambda x, y: x & y, same), "left") if by else kept
    return found.select(*(F.col(f"e.{b}").alias(b) for b in by), "hashes").mapInArrow(strings, f"{keys}{', ' if by else ''}fingerprint string")


def neighbour_likeness(docs: DataFrame, k: int = K, words: int = WORDS, id_col: str = "doc_id", text_col: str = "text", ranges: int | None = None) -> DataFrame:
    """Fingerprints of each text and of its edited text, whose end comes from the next document in id order (the last is followed by the first).

    Ids are cut into ranges of equal count; a range's first document is also sent to the range before it, so each
    range finds all successors by itself. One shuffle of the texts.
    """
    spark = docs.sparkSession
    ident = docs.schema[id_col].dataType.simpleString()
    rows = docs.select(docs[id_col].alias("doc_id"), whole_text(text_col).alias("text"))
    parts = partitions(spark)
    ranges = ranges or 4 * parts
    place = _place(docs.schema[id_col].dataType)
    ids = rows.select(place.alias("at"), "doc_id")
    cuts = ids.where(F.col("doc_id").isNotNull()).stat.approxQuantile("at", [i / ranges for i in range(1, ranges)], 0.2 / ranges)
    splits = [float("-inf"), *sorted(set(cuts)), float("inf")]
    bucket = Bucketizer(splits=splits, inputCol="at", outputCol="bucket")

    def dealt(df):
        return bucket.transform(df).withColumn("bucket", F.col("bucket").cast("int")) if len(splits) > 2 else df.withColumn("bucket", F.lit(0))

    tie = F.xxhash64("text")
    firsts = dealt(ids).groupBy("bucket").agg(F.min(F.struct(F.col("doc_id").isNotNull().alias("known"), "doc_id")).alias("m")).select("bucket", "m.doc_id").orderBy("bucket").collect()  # one row per range
    if not firsts:
        return spark.createDataFrame([], _schema(ident))
    ends = [(r.doc_id, firsts[i - 1].bucket, i == 0) for i, r in enumerate(firsts)]
    ahead = F.broadcast(spark.createDataFrame(ends, f"first_id {ident}, to int, wraps boolean"))  # one row per range
    placed = dealt(rows.withColumn("at", place)).join(ahead, F.col("doc_id").eqNullSafe(F.col("first_id")), "left")
    here = F.struct(F.col("bucket").alias("bucket"), F.lit(0).alias("role"))
    there = F.struct(F.col("to").alias("bucket"), F.lit(1).alias("role"))
    sent = placed.select("doc_id", "text", F.explode(F.when(F.col("to").isNull(), F.array(here)).otherwise(F.array(here, there))).alias("s")).select("s.bucket", "s.role", "doc_id", "text")
    ordered = sent.repartition(parts, "bucket").sortWithinPartitions("bucket", "role", "doc_id", tie)

    def run(batches):
        held = None  # bucket, id, text, sketch
        out: list[tuple] = []

        def pair(now, following_text, following):
            _, ident_, text, own = now
            edited = edited_text(text, following_text)
            other = sketch(edited, k, words)
            out.append((ident_, len(text), hashlib.sha256(edited.encode()).hexdigest(), as_string(own), as_string(other), resemblance(own, other, k), resemblance(own, following, k)))

        closed = -1
        for batch in batches:
            for b, role, i, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist(), batch.column(3), strict=True):
                if role and closed == b:
                    continue  # of equal first ids, the first is the successor
                text = t.as_py()
                own = sketch(text, k, words)
                if held is not None and held[0] == b:
                    pair(held, text, own)
                if role:
                    closed, held = b, None
                else:
                    held = (b, i, text, own)
                if len(out) >= 512:
                    yield _batch(out, batch.schema.field(2).type)
                    out.clear()
            kind = batch.schema.field(2).type
        if out:
            yield _batch(out, kind)

    return ordered.mapInArrow(run, _schema(ident))


def _place(kind) -> Column:
    """A number that never falls along the order of ids: their value, or of text its first bytes. Null ids come first."""
    at = F.col("doc_id")
    if isinstance(kind, T.StringType):
        at = F.conv(F.rpad(F.hex(F.substring(at.cast("binary"), 1, 6)), 12, "0"), 16, 10)
    elif isinstance(kind, (T.DateType, T.TimestampType, T.TimestampNTZType)):
        at = at.cast("timestamp")
    return F.coalesce(at.cast("double"), F.lit(float("-inf")))


def _schema(ident: str) -> str:
    return f"doc_id {ident}, n_chars bigint, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def _batch(out: list[tuple], ident: pa.DataType) -> pa.RecordBatch:
    kinds = [ident, pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]
    names = ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]
    return pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*out, strict=True), kinds, strict=True)], names=names)
