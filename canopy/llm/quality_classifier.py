"""Quality classifier: a generalised additive model with pairwise interactions.

Texts become a few shape measures (length, letters, symbols, repetition, ...).  Each measure is cut into quantile bins and owns a lookup table;
shallow trees are boosted over the measures in turn, many small steps each, so that no measure takes the credit of
another.  Then the pairs with the largest remaining gain get tables over both bins, boosted the same way.  A score is the
logistic of one table entry per measure and pair: vectorised additions.

Cases: null and empty texts are scored by their measures like any other; repeated rows each give a row; without usable labels
the score is 0.5, with labels of one kind near that kind; an empty table gives no rows; other columns are ignored;
texts are measured whole.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from canopy.llm.common import flat, hashes, slices, words
from canopy.llm.labelled import held_out, sample
from canopy.llm.quality_rules import measures, per_row, repeated

THRESHOLD = 0.7
#: Labelled rows fitted on at most.
SAMPLE = 20_000
BINS, ROUNDS, RATE, LEAVES = 32, 200, 0.1, 3
PAIRS, PAIR_BINS, PAIR_ROUNDS = 6, 8, 60
SHRINK, LEAST_WEIGHT = 1.0, 5.0
NAMES = (
    "log_words", "word_length", "longest_word", "upper", "digits", "marks", "exclamations", "symbols", "bars", "not_ascii", "lines", "distinct_words",
    "repeated_windows", "repeated_lines", "capital_words",
)


def _mask(chars: str) -> np.ndarray:
    m = np.zeros(256, bool)
    m[[ord(c) for c in chars]] = True
    return m


_UPPER, _DIGIT = _mask("ABCDEFGHIJKLMNOPQRSTUVWXYZ"), _mask("0123456789")
_MARK, _BANG, _BAR = _mask(".,;:?!'\"()-"), _mask("!"), _mask("|")
_SYMBOL = _mask("#*$%&<>@^~_=+{}[]\\/`")


def text_measures(col: pa.Array) -> np.ndarray:
    """One row of measures per text, NAMES in order."""
    m = measures(col)
    buf, off = flat(col)
    n = len(off) - 1
    start, end, row = words(buf, off)
    total = lambda mask: (lambda s: (s[off[1:]] - s[off[:-1]]).astype(float))(np.concatenate(([0], np.cumsum(mask[buf]))))
    n_words = m["n_words"].astype(float)
    w, chars = np.maximum(n_words, 1), np.maximum(m["word_chars"].astype(float), 1)
    longest = np.zeros(n)
    np.maximum.at(longest, row, (end - start).astype(float))
    _, earlier = repeated(row, hashes(buf, start, end))
    lines = total(_mask("\n")) + 1
    capital = per_row(row[_UPPER[buf[start]]], n) if len(start) else np.zeros(n)
    not_ascii = np.concatenate(([0], np.cumsum((buf & 0xC0) == 0xC0)))
    cols = [
        np.log1p(n_words), m["word_chars"] / w, np.log1p(longest), total(_UPPER) / chars, total(_DIGIT) / chars, total(_MARK) / w, total(_BANG) / w, total(_SYMBOL) / w, total(_BAR) / w,
        (not_ascii[off[1:]] - not_ascii[off[:-1]]) / chars, w / lines, 1 - per_row(row[earlier], n) / w, m["n_repeat_words"] / w, m["n_dup_lines"] / lines, capital / w,
    ]
    return np.stack([np.asarray(c, float) for c in cols], axis=1)


@dataclass
class Model:
    start: float = 0.0
    edges: list[np.ndarray] = field(default_factory=list)
    tables: list[np.ndarray] = field(default_factory=list)
    pairs: list[tuple[int, int, np.ndarray]] = field(default_factory=list)

    def bins(self, x: np.ndarray) -> list[np.ndarray]:
        return [np.searchsorted(e, x[:, j], side="right") for j, e in enumerate(self.edges)]

    def scores(self, x: np.ndarray) -> np.ndarray:
        total = np.full(len(x), self.start)
        if self.edges:
            b = self.bins(x)
            for j, t in enumerate(self.tables):
                total += t[b[j]]
            for i, j, t in self.pairs:
                total += t[_coarse(b[i], len(self.edges[i])), _coarse(b[j], len(self.edges[j]))]
        return 1 / (1 + np.exp(-np.clip(total, -30, 30)))


def _coarse(bins: np.ndarray, n_edges: int) -> np.ndarray:
    return bins * PAIR_BINS // (n_edges + 1)


def _gain(g: np.ndarray, h: np.ndarray) -> np.ndarray:
    return g * g / (h + SHRINK)


def _step_tree(g: np.ndarray, h: np.ndarray, leaves: int) -> np.ndarray:
    """Leaf values by bin of the best tree over ordered bins, grown leaf by leaf."""
    cuts = [0, len(g)]
    for _ in range(leaves - 1):
        best = (1e-9, 0)
        for a, b in zip(cuts, cuts[1:]):
            if b - a < 2:
                continue
            lg, lh = np.cumsum(g[a:b])[:-1], np.cumsum(h[a:b])[:-1]
            rg, rh = g[a:b].sum() - lg, h[a:b].sum() - lh
            gain = _gain(lg, lh) + _gain(rg, rh) - _gain(g[a:b].sum(), h[a:b].sum())
            gain[(lh * 4 < LEAST_WEIGHT * 0.25) | (rh * 4 < LEAST_WEIGHT * 0.25)] = 0
            k = int(np.argmax(gain))
            best = max(best, (float(gain[k]), a + k + 1))
        if best[1]:
            cuts = sorted({*cuts, best[1]})
    out = np.zeros(len(g))
    for a, b in zip(cuts, cuts[1:]):
        out[a:b] = g[a:b].sum() / (h[a:b].sum() + SHRINK)
    return out


def _cross_tree(g: np.ndarray, h: np.ndarray) -> np.ndarray:
    """One cut of the first measure, then one of the second on either side."""
    best, out = -1.0, np.zeros_like(g)
    for k in range(1, len(g)):
        halves = [_step_tree(g[:k].sum(0), h[:k].sum(0), 2), _step_tree(g[k:].sum(0), h[k:].sum(0), 2)]
        gain = float((halves[0] * g[:k].sum(0)).sum() + (halves[1] * g[k:].sum(0)).sum())
        if gain > best:
            best = gain
            out = np.concatenate([np.tile(halves[0], (k, 1)), np.tile(halves[1], (len(g) - k, 1))])
    return out


def fit(x: np.ndarray, y: np.ndarray) -> Model:
    if not len(y):
        return Model()
    model = Model(start=float(np.log((y.sum() + 0.5) / (len(y) - y.sum() + 0.5))))
    if y.min() == y.max():
        return model
    quantiles = np.linspace(0, 1, BINS + 1)[1:-1]
    model.edges = [np.unique(np.quantile(x[:, j], quantiles)) for j in range(x.shape[1])]
    model.tables = [np.zeros(len(e) + 1) for e in model.edges]
    b = model.bins(x)
    total = np.full(len(y), model.start)
    slope = lambda: (lambda p: (y - p, p * (1 - p)))(1 / (1 + np.exp(-total)))
    for _ in range(ROUNDS):
        for j, t in enumerate(model.tables):
            g, h = slope()
            step = RATE * _step_tree(np.bincount(b[j], g, len(t)), np.bincount(b[j], h, len(t)), LEAVES)
            t += step
            total += step[b[j]]
    cells = [_coarse(b[j], len(e)) for j, e in enumerate(model.edges)]
    g, h = slope()
    sums = lambda i, j, v: np.bincount(cells[i] * PAIR_BINS + cells[j], v, PAIR_BINS**2).reshape(PAIR_BINS, PAIR_BINS)
    promise = [(float((_cross_tree(sums(i, j, g), sums(i, j, h)) * sums(i, j, g)).sum()), i, j) for i in range(len(cells)) for j in range(i)]
    model.pairs = [(i, j, np.zeros((PAIR_BINS, PAIR_BINS))) for _, i, j in sorted(promise, reverse=True)[:PAIRS]]
    for _ in range(PAIR_ROUNDS):
        for i, j, t in model.pairs:
            g, h = slope()
            step = RATE * _cross_tree(sums(i, j, g), sums(i, j, h))
            t += step
            total += step[cells[i], cells[j]]
    return model


def _measured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in slices(batches, "text"):
        x = text_measures(pc.fill_null(b.column(b.schema.get_field_index("text")), ""))
        cols = [b.column(b.schema.get_field_index(c)) for c in ("doc_id", "key", "label")]
        yield pa.RecordBatch.from_arrays([*cols, pa.array(list(x), pa.list_(pa.float64()))], ["doc_id", "key", "label", "x"])


def train(docs: DataFrame, labels: DataFrame, label: str = "quality", most: int = SAMPLE) -> Model:
    """Only the measures of at most ``most`` rows reach the driver."""
    s = sample(docs.withColumn("doc_id", F.col("doc_id").cast("long")), labels.withColumn("doc_id", F.col("doc_id").cast("long")), label, most)
    rows = s.mapInArrow(_measured, "doc_id bigint, key bigint, label int, x array<double>").toPandas().sort_values(["key", "doc_id"])
    if not len(rows):
        return Model()
    x = np.stack(rows["x"].to_numpy())
    order = np.lexsort((*x.T, rows["doc_id"], rows["key"]))
    return fit(x[order], rows["label"].to_numpy(float)[order])


def _score(model: Model, threshold: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, "text"):
            s = model.scores(text_measures(pc.fill_null(b.column(b.schema.get_field_index("text")), "")))
            cols = [b.column(b.schema.get_field_index(c)) for c in ("doc_id", "held_out")]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(s), pa.array((s >= threshold).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])

    return run


def classified(docs: DataFrame, labels: DataFrame, label: str = "quality", threshold: float = THRESHOLD, most: int = SAMPLE) -> DataFrame:
    """doc_id, held_out, score, predicted."""
    model = train(docs, labels, label, most)
    d = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out(F.col("doc_id")).alias("held_out"), F.col("text").cast("string").alias("text"))
    return d.mapInArrow(_score(model, threshold), "doc_id bigint, held_out boolean, score double, predicted int")


def keep_good(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """``docs`` without the rows that the classifier rejects; all columns pass through one Python step, no join."""
    model = train(docs, labels)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, "text"):
            s = model.scores(text_measures(pc.fill_null(b.column(b.schema.get_field_index("text")).cast(pa.string()), "")))
            yield b.filter(pa.array(s >= THRESHOLD))

    return docs.mapInArrow(run, docs.schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classified(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet"))
