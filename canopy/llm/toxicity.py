"""Toxicity: logistic regression over hashed word n-grams and skip-grams, fitted by FTRL-proximal.

Features of a text are the distinct hashes of its words, neighbouring pairs and pairs with one word between, in ``2**BITS`` places.
Each coordinate has its own learning rate, and L1 keeps a weight at exactly zero until its evidence outweighs the penalty,
so the model that goes to the executors is a short sorted list of places and weights (at most ``2**BITS``, a fixed bound).

Cases: null and empty texts have no features and score the bias alone; repeated rows each give a row; without usable labels the
score is 0.5; an empty table gives no rows; other columns are ignored; texts are scored whole.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from canopy.llm.common import PLACE, TO_LOWER, U, flat, hashes, mixed, runs, slices
from canopy.llm.labelled import held_out, sample

THRESHOLD = 0.3
#: Labelled rows fitted on at most.
SAMPLE = 12_000
BITS = 20
ALPHA, BETA, L1, L2, EPOCHS = 1.0, 1.0, 3.0, 0.1, 5
_LETTER = np.zeros(256, bool)
_LETTER[[*range(48, 58), *range(65, 91), *range(97, 123), 39, *range(128, 256)]] = True


def features(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(row, place) of every feature occurrence of the texts."""
    buf, off = flat(col)
    buf = TO_LOWER[buf]
    start, end = runs(_LETTER[buf], off)
    row = np.searchsorted(off, start, side="right") - 1
    h = hashes(buf, start, end)
    rows, found = [row], [h]
    for step, kind in ((1, 1), (2, 2)):  # neighbours, then pairs with one word between
        if len(h) > step:
            inside = row[step:] == row[:-step]
            rows.append(row[:-step][inside])
            found.append(mixed(h[:-step] * PLACE[0] + h[step:] * PLACE[kind])[inside])
    return np.concatenate(rows), (np.concatenate(found) >> U(64 - BITS)).astype(np.int64)


def ftrl(examples: list[np.ndarray], y: np.ndarray, bits: int = BITS) -> tuple[np.ndarray, np.ndarray, float]:
    """(places, weights, bias) with non-zero weight after ``EPOCHS`` passes over the examples in the order given."""
    size = 2**bits
    z, n = np.zeros(size + 1), np.zeros(size + 1)  # the last place is the bias
    examples = [np.append(e, size) for e in examples]

    def weight(at: np.ndarray) -> np.ndarray:
        penalty = np.where(at == size, 0.0, L1)
        w = -(z[at] - np.sign(z[at]) * penalty) / ((BETA + np.sqrt(n[at])) / ALPHA + L2)
        return np.where(np.abs(z[at]) <= penalty, 0.0, w)

    for _ in range(EPOCHS):
        for at, label in zip(examples, y, strict=True):
            w = weight(at)
            g = 1 / (1 + np.exp(-np.clip(w.sum(), -30, 30))) - label
            rate = (np.sqrt(n[at] + g * g) - np.sqrt(n[at])) / ALPHA
            z[at] += g - rate * w
            n[at] += g * g
    w = weight(np.arange(size + 1))
    at = np.flatnonzero(w[:-1])
    return at, w[at], float(w[-1])


def _examples(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """key, doc_id, label, places: the distinct features of each text, at most ``2**BITS`` of four bytes whatever its length."""
    for b in slices(batches, "text"):
        text = pc.fill_null(b.column(b.schema.get_field_index("text")), "")
        row, place = features(text)
        order = np.argsort(row, kind="stable")
        parts = np.split(place[order], np.cumsum(np.bincount(row, minlength=len(text)))[:-1])
        cols = [b.column(b.schema.get_field_index(c)) for c in ("key", "doc_id", "label")]
        yield pa.RecordBatch.from_arrays([*cols, pa.array([np.unique(p).astype(np.int32) for p in parts], pa.list_(pa.int32()))], ["key", "doc_id", "label", "places"])


def _fit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    rows = []
    for b in batches:
        places = b.column(b.schema.get_field_index("places"))
        meta = (b.column(b.schema.get_field_index(c)).to_pylist() for c in ("key", "doc_id", "label"))
        rows += [(k, d, y, places[i].values.to_numpy()) for i, (k, d, y) in enumerate(zip(*meta, strict=True))]
    rows.sort(key=lambda r: (r[0], r[1], len(r[3])))
    if rows:
        at, w, bias = ftrl([r[3] for r in rows], np.array([r[2] for r in rows], float))
        yield pa.RecordBatch.from_arrays([pa.array([-1, *at.tolist()], pa.int64()), pa.array([bias, *w.tolist()])], ["place", "weight"])


def train(docs: DataFrame, labels: DataFrame, label: str = "toxic", most: int = SAMPLE) -> tuple[np.ndarray, np.ndarray, float]:
    """Fitted in one task on at most ``most`` rows; only non-zero weights come back."""
    s = sample(docs.withColumn("doc_id", F.col("doc_id").cast("long")), labels.withColumn("doc_id", F.col("doc_id").cast("long")), label, most)
    # features are made where the texts lie; only their places go to the one task
    e = s.mapInArrow(_examples, "key bigint, doc_id bigint, label int, places array<int>")
    m = e.repartition(1).mapInArrow(_fit, "place bigint, weight double").toPandas().sort_values("place")
    if not len(m):
        return np.zeros(0, np.int64), np.zeros(0), 0.0
    return m["place"].to_numpy()[1:], m["weight"].to_numpy()[1:], float(m["weight"].iloc[0])


def _score(at: np.ndarray, w: np.ndarray, bias: float, threshold: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = np.zeros(2**BITS, bool)
        known[at] = True
        table = np.zeros(2**BITS)
        table[at] = w
        for b in slices(batches, "text"):
            text = pc.fill_null(b.column(b.schema.get_field_index("text")), "")
            row, place = features(text)
            hit = known[place]
            pairs = np.unique(row[hit] * 2**BITS + place[hit])  # each feature counts once in a text
            total = bias + np.bincount(pairs >> BITS, table[pairs & (2**BITS - 1)], minlength=len(text))
            s = 1 / (1 + np.exp(-np.clip(total, -30, 30)))
            cols = [b.column(b.schema.get_field_index(c)) for c in ("doc_id", "held_out")]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(s), pa.array((s >= threshold).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])

    return run


def classified(docs: DataFrame, labels: DataFrame, label: str = "toxic", threshold: float = THRESHOLD, most: int = SAMPLE) -> DataFrame:
    """doc_id, held_out, score, predicted."""
    at, w, bias = train(docs, labels, label, most)
    d = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out(F.col("doc_id")).alias("held_out"), F.col("text").cast("string").alias("text"))
    return d.mapInArrow(_score(at, w, bias, threshold), "doc_id bigint, held_out boolean, score double, predicted int")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classified(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet"))
