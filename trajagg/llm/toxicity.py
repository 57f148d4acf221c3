"""Toxicity: logistic regression by FTRL-proximal over hashed word n-grams and skip-grams.

A text's features are the distinct hashes, modulo ``DIMENSIONS``, of its lower-cased words, its pairs of neighbours and its pairs with one word between
them.  Training walks a bounded sample of labelled rows (the ``SAMPLE_ROWS`` smallest by a hash of their id, a documented
bound: training cost does not grow with the corpus) for ``EPOCHS`` passes in a seeded order, each coordinate with its own rate; L1 leaves few weights that
are not zero, and those alone are sent to the workers.  Scoring reads every whole text once, in Arrow batches, without a shuffle.

Labels, language, source and id are never inputs of a score; the id only deals rows to training or the held-out fold.

Edge cases: null or empty texts have no features and get the score of the intercept; rows without a label or with a null label are not trained on; repeated
ids in labels: toxic if any says so; without any labelled row (or of one class only) the intercept alone is trained, and it is below 0.5 without toxic rows;
repeated rows are scored as rows of their own; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import documents, sliced, tidy
from .hashing import U, mix, text_buffer, word_hashes, word_spans

DIMENSIONS, SAMPLE_ROWS, EPOCHS = 1 << 20, 8_000, 8
ALPHA, BETA, L1, L2 = 2.0, 1.0, 6.0, 0.1


def text_features(column: pa.Array, dimensions: int = DIMENSIONS) -> list[np.ndarray]:
    """For each text: its distinct feature numbers, ascending."""
    data, offsets = text_buffer(column)
    start, end, rows = word_spans(data, offsets)
    words = word_hashes(data, start, end)
    parts, owners = [words], [rows]
    for gap, salt in ((1, 0xA24BAED4963EE407), (2, 0x9FB21C651E98DF25)):
        if len(words) > gap:
            same = rows[gap:] == rows[:-gap]
            parts.append(mix(words[:-gap] * U(salt) + words[gap:])[same])
            owners.append(rows[:-gap][same])
    at, who = (np.concatenate(parts) % U(dimensions)).astype(np.int64), np.concatenate(owners)
    key = np.unique(who * dimensions + at)
    cut = np.searchsorted(key, np.arange(len(column) + 1) * dimensions)
    return [(key[a:b] % dimensions).astype(np.int32) for a, b in zip(cut[:-1], cut[1:], strict=True)]


def train(features: list[np.ndarray], labels: np.ndarray, dimensions: int = DIMENSIONS, epochs: int = EPOCHS, alpha: float = ALPHA, beta: float = BETA, l1: float = L1, l2: float = L2, seed: int = 5) -> tuple[np.ndarray, np.ndarray, float]:
    """(places, weights, intercept) of the weights that are not zero."""
    z, n, w = np.zeros(dimensions), np.zeros(dimensions), np.zeros(dimensions)
    zb = nb = bias = 0.0
    turn = np.random.default_rng(seed)
    for _ in range(epochs):
        for k in turn.permutation(len(features)):
            x, y = features[k], labels[k]
            p = 1 / (1 + np.exp(-np.clip(bias + w[x].sum(), -35, 35)))
            g = p - y
            nx = n[x]
            step = (np.sqrt(nx + g * g) - np.sqrt(nx)) / alpha
            zx = z[x] + g - step * w[x]
            z[x], n[x] = zx, nx + g * g
            w[x] = np.where(np.abs(zx) <= l1, 0.0, -(zx - np.sign(zx) * l1) / ((beta + np.sqrt(nx + g * g)) / alpha + l2))
            step = (np.sqrt(nb + g * g) - np.sqrt(nb)) / alpha
            zb, nb = zb + g - step * bias, nb + g * g
            bias = -zb / ((beta + np.sqrt(nb)) / alpha)
    at = np.flatnonzero(w)
    return at, w[at], float(bias)


def held_out_fold(id_col):
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % 5 == 0


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", sample_rows: int = SAMPLE_ROWS):
    """Weights learnt from the labelled rows outside the held-out fold."""
    marks = labels.filter(F.col(label_col).isNotNull() & F.col(id_col).isNotNull() & ~held_out_fold(id_col)).groupBy(F.col(id_col).alias("id")).agg(F.max(F.col(label_col).cast("int")).alias("y"))
    # docs may lack labelled ids: only those present count towards the bound
    chosen = marks.join(docs.select(F.col(id_col).alias("id")), "id", "left_semi").orderBy(F.xxhash64("id"), "id").limit(sample_rows)
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).join(F.broadcast(chosen), "id")

    def featured(batches):
        for b in sliced(batches):
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array([f.tobytes() for f in text_features(b.column(2))], pa.binary())], ["id", "y", "f"])

    def trained(batches):
        sample = sorted((i, f, y) for b in batches for i, y, f in zip(*(c.to_pylist() for c in b.columns), strict=True))
        if sample:
            at, w, bias = train([np.frombuffer(f, np.int32) for _, f, _ in sample], np.array([y for _, _, y in sample], float))
            yield pa.RecordBatch.from_arrays([pa.array([at.tobytes()]), pa.array([w.tobytes()]), pa.array([bias])], ["places", "weights", "bias"])
        tidy()

    features = rows.select("id", "y", "text").mapInArrow(featured, f"id {rows.schema['id'].dataType.simpleString()}, y int, f binary")
    # one task learns, from the bounded sample; the driver gets the weights alone
    learnt = features.repartition(1).mapInArrow(trained, "places binary, weights binary, bias double").collect()
    if not learnt:
        return np.zeros(0, np.int64), np.zeros(0), -2.0
    return np.frombuffer(learnt[0]["places"], np.int64).copy(), np.frombuffer(learnt[0]["weights"], np.float64).copy(), learnt[0]["bias"]


def dense_weights(model) -> np.ndarray:
    dense = np.zeros(DIMENSIONS, np.float64)
    dense[model[0]] = model[1]
    return dense


def scores(texts: pa.Array, dense: np.ndarray, bias: float) -> np.ndarray:
    sums = np.array([dense[f].sum() for f in text_features(texts)]) if len(texts) else np.zeros(0)
    return 1 / (1 + np.exp(-np.clip(bias + sums, -35, 35)))


def score(docs: DataFrame, model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id, score`` for each row."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        dense = dense_weights(shared.value)
        for b in sliced(batches):
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(scores(b.column(1), dense, shared.value[2]), pa.float64())], ["id", "score"])

    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, f"id {rows.schema['id'].dataType.simpleString()}, score double").withColumnRenamed("id", id_col)


def toxicity(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", **how) -> DataFrame:
    """``doc_id, held_out, score, predicted`` for each row."""
    scored = score(docs, fit(docs, labels, id_col, **how), id_col)
    return scored.select(id_col, F.coalesce(held_out_fold(id_col), F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def drop_toxic(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", **how) -> DataFrame:
    """``docs`` without the rows predicted toxic, in one pass; all columns stay."""
    shared = docs.sparkSession.sparkContext.broadcast(fit(docs, labels, id_col, text_col, **how))
    at_text = docs.columns.index(text_col)

    def run(batches):
        dense = dense_weights(shared.value)
        for b in sliced(batches):
            if b.num_rows:
                yield b.filter(pa.array(scores(b.column(at_text), dense, shared.value[2]) < 0.5))

    return docs.mapInArrow(run, docs.schema)


def op6_toxicity(spark, sf_dir):
    return toxicity(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "toxic"))
