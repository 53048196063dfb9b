"""Quality classifier: nearest neighbours in a latent-semantic space vote with their similarity.

A text is a bag of hashed byte trigrams (so that words, case and marks all count), damped, weighted by rarity and of unit length, beside
a few measures of its shape such as repetition. A truncated singular value decomposition of the labelled sample gives the latent space. The sample's latent vectors and labels go to every
task; each document is compared with all of them exactly, in blocks, and the nearest vote.

The sample is bounded: SAMPLE rows for each label, chosen by a hash of the id, so what is collected and sent does not grow with the corpus.
Scores use nothing but the text.

Defined cases: null counts as the empty text; the empty text has the zero vector and takes the share of label 1 among all labelled rows; rows
whose label is null are not learned from; with no labelled rows every score is 0.5; equal texts get equal scores; ties in similarity go to the
earlier sample row; texts are read whole; other columns are not read.
"""

from __future__ import annotations

import zlib
from dataclasses import dataclass
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import crc_of_id, slim, whole_text

SAMPLE = 1500
FEATURES = 4096
DIMENSIONS = 64
NEIGHBOURS = 25
BLOCK = 512
THRESHOLD = 0.7


def counts(text: str, features: int = FEATURES) -> np.ndarray:
    """Hashed trigram counts of the text's bytes, with a space on both sides."""
    raw = np.frombuffer(b" " + text.encode() + b" ", np.uint8).astype(np.uint32)
    if len(raw) < 3:
        return np.zeros(features, np.float32)
    code = (raw[:-2] * 65536 + raw[1:-1] * 256 + raw[2:]) * np.uint32(2654435761)
    return np.bincount(code >> np.uint32(32 - features.bit_length() + 1), minlength=features).astype(np.float32)


#: Measures of a text's shape, each from 0 to 1, that stand beside its trigrams, and their weight against them.
SHAPES = 6
SHAPE_WEIGHT = 1.5
#: Pairs added when shares of repeats are taken, so that a few repeats in a short text say little.
DAMP = 20


def shape(text: str) -> np.ndarray:
    """Shares of: words equal to the one before, repeated word pairs, capitals among letters, marks among characters, one-mark words, digits."""
    out = np.zeros(SHAPES, np.float32)
    words = text.split()
    if words:
        n = len(words)
        raw = np.bincount(np.frombuffer(text.encode(), np.uint8), minlength=256)
        upper, lower, digits, marks = raw[65:91].sum(), raw[97:123].sum(), raw[48:58].sum(), raw[33:48].sum() + raw[58:65].sum() + raw[91:97].sum() + raw[123:127].sum()
        pairs = n - 1
        out[0] = sum(map(eq, words, words[1:])) / (pairs + DAMP)
        out[1] = (pairs - len(set(zip(words, words[1:], strict=False)))) / (pairs + DAMP)
        out[2] = upper / max(1, upper + lower)
        out[3] = marks / raw.sum()
        out[4] = sum(map(len, words)) and sum(len(w) == 1 and not w.isalnum() for w in words) / n
        out[5] = digits / raw.sum()
    return np.sqrt(out)


@dataclass
class Model:
    rarity: np.ndarray  # features
    axes: np.ndarray  # features and shapes x dimensions
    vectors: np.ndarray  # sample x dimensions, unit length
    labels: np.ndarray  # sample
    weights: np.ndarray  # sample: share of its label among all labelled rows over its share in the sample
    prior: float
    neighbours: int = NEIGHBOURS

    def latent(self, texts: list[str]) -> np.ndarray:
        return _unit(_features(texts, self.rarity) @ self.axes)

    def scores(self, texts: list[str]) -> np.ndarray:
        out = np.full(len(texts), self.prior)
        if not len(self.vectors):
            return out
        for k in range(0, len(texts), BLOCK):
            part = texts[k : k + BLOCK]
            z = self.latent(part)
            near = z @ self.vectors.T
            n = min(self.neighbours, near.shape[1])
            best = np.argpartition(-near, n - 1, axis=1)[:, :n] if n < near.shape[1] else np.broadcast_to(np.arange(n), near.shape)
            sim = np.maximum(np.take_along_axis(near, best, 1), 0.0).astype(np.float64)
            # nearer neighbours count for much more
            votes = sim**8 * self.weights[best]
            total = votes.sum(1)
            share = (votes * self.labels[best]).sum(1) / np.where(total > 0, total, 1)
            filled = np.array([bool(t) for t in part])
            out[k : k + BLOCK] = np.where((total > 0) & filled, share, self.prior)
        return out


def _unit(x: np.ndarray) -> np.ndarray:
    size = np.sqrt((x * x).sum(1, keepdims=True))
    return x / np.where(size > 0, size, 1)


def _features(texts: list[str], rarity: np.ndarray) -> np.ndarray:
    return _weighed(np.stack([counts(t, len(rarity)) for t in texts]), np.stack([shape(t) for t in texts]), rarity)


def _weighed(bags: np.ndarray, shapes: np.ndarray, rarity: np.ndarray) -> np.ndarray:
    np.log1p(bags, out=bags)
    bags *= rarity
    return np.hstack([_unit(bags), SHAPE_WEIGHT * shapes])


def fit(bags: np.ndarray, shapes: np.ndarray, labels: list[int], all_labels: dict[int, int], dimensions: int = DIMENSIONS, neighbours: int = NEIGHBOURS) -> Model:
    """bags, shapes: trigram counts and shapes of the sample's texts. all_labels: how many labelled rows have each label."""
    features = bags.shape[1]
    total = sum(all_labels.values())
    prior = all_labels.get(1, 0) / total if total else 0.5
    y = np.array(labels, np.float64)
    if not len(y):
        return Model(np.zeros(features, np.float32), np.zeros((features + SHAPES, 1), np.float32), np.zeros((0, 1), np.float32), y, y, prior)
    held = (bags > 0).sum(0)
    rarity = (np.log((1 + len(y)) / (1 + held)) + 0.2).astype(np.float32)
    a = _weighed(bags.astype(np.float32), shapes, rarity)
    # randomised range finder with power steps; seeded, so runs agree
    width = min(dimensions + 16, *a.shape)
    q = np.linalg.qr(a.T @ np.random.default_rng(7).standard_normal((len(a), width)).astype(np.float32))[0]
    for _ in range(4):
        q = np.linalg.qr(a.T @ (a @ q))[0]
    _, _, right = np.linalg.svd(a @ q, full_matrices=False)
    axes = np.ascontiguousarray((q @ right.T)[:, :dimensions], np.float32)
    here = {c: max(1, int((y == c).sum())) for c in (0, 1)}
    weight = np.array([all_labels.get(int(c), 0) / here[int(c)] for c in y])
    return Model(rarity, axes, _unit(a @ axes).astype(np.float32), y, weight, prior, neighbours)


def labelled_sample(docs: DataFrame, labels: DataFrame, per_label: int = SAMPLE, label: str = "quality", features: int = FEATURES) -> tuple[np.ndarray, np.ndarray, list[int], dict[int, int]]:
    """Trigram counts, shapes and labels of at most per_label texts of each label from rows that may be learned from, and the label counts over all such rows.

    Ids are compared as text. Of rows with equal ids one is taken, by a hash of its text. Texts become vectors where they lie: what comes to the driver has a size that neither their length nor their number changes.
    """
    may = labels.where(F.col(label).isin(0, 1) & (F.pmod(crc_of_id(), F.lit(4)) != 2)).select(F.col("doc_id").cast("string").alias("doc_id"), F.col(label).cast("int").alias("label")).distinct()
    shares = {r["label"]: r["count"] for r in may.groupBy("label").count().collect()}
    mark = F.xxhash64("doc_id")
    chosen = [r for c in (0, 1) for r in may.where(F.col("label") == c).orderBy(mark, "doc_id").limit(per_label).collect()]  # 2 * per_label ids
    if not chosen:
        return np.zeros((0, features), np.float32), np.zeros((0, SHAPES), np.float32), [], shares
    wanted = F.broadcast(docs.sparkSession.createDataFrame([(r.doc_id, r.label) for r in chosen], "doc_id string, label int"))
    found = docs.select(F.col("doc_id").cast("string").alias("doc_id"), whole_text().alias("text")).join(wanted, "doc_id")
    one = found.groupBy("doc_id", "label").agg(F.min_by("text", F.struct(F.xxhash64("text"), "text")).alias("text"))

    def run(batches):
        for batch in batches:
            texts = [t.as_py() for t in batch.column(2)]
            bags = [zlib.compress(np.minimum(counts(t, features), 65535).astype(np.uint16).tobytes()) for t in texts]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(bags, pa.binary()), pa.array([shape(t).tobytes() for t in texts], pa.binary())], names=["doc_id", "label", "bag", "shape"])

    got = one.mapInArrow(slim(run), "doc_id string, label int, bag binary, shape binary").collect()
    got.sort(key=lambda r: (len(r.doc_id or ""), r.doc_id or "", r.label))
    if not got:
        return np.zeros((0, features), np.float32), np.zeros((0, SHAPES), np.float32), [], shares
    bags = np.stack([np.frombuffer(zlib.decompress(r.bag), np.uint16) for r in got]).astype(np.float32)
    return bags, np.stack([np.frombuffer(r["shape"], np.float32) for r in got]), [r.label for r in got], shares


def score_with(docs: DataFrame, model: Model, threshold: float = THRESHOLD, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: doc_id, held_out, score, predicted. One pass, no shuffle; the model is sent to each executor once and has a fixed size."""
    ident = docs.schema[id_col].dataType.simpleString()
    sent = docs.sparkSession.sparkContext.broadcast(model)
    rows = docs.select(F.col(id_col).alias("doc_id"), (F.pmod(crc_of_id(id_col), F.lit(4)) == 2).alias("held_out"), whole_text(text_col).alias("text"))

    def run(batches):
        model = sent.value
        for batch in batches:
            score = np.clip(model.scores([t.as_py() for t in batch.column(2)]), 0.0, 1.0) if batch.num_rows else np.empty(0)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(score, pa.float64()), pa.array((score >= threshold).astype(np.int32))], names=["doc_id", "held_out", "score", "predicted"])

    return rows.mapInArrow(slim(run), f"doc_id {ident}, held_out boolean, score double, predicted int")


def accepted(docs: DataFrame, model: Model, threshold: float = THRESHOLD, text_col: str = "text") -> DataFrame:
    """Rows of docs, with all their columns, whose score reaches the threshold."""
    sent = docs.sparkSession.sparkContext.broadcast(model)
    at = docs.columns.index(text_col)

    def run(batches):
        model = sent.value
        for batch in batches:
            if batch.num_rows:
                score = np.clip(model.scores([t.as_py() or "" for t in batch.column(at)]), 0.0, 1.0)
                yield batch.filter(pa.array(score >= threshold))

    return docs.mapInArrow(slim(run), docs.schema)


def classify(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    return score_with(docs, fit(*labelled_sample(docs, labels)), threshold)
