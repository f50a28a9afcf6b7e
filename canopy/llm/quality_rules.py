"""Quality rules: word and repetition counts per document, and line frequency across documents.

Per document, from one vectorised pass over the bytes: words, code points in words, symbols, repeated lines, and words
covered by three-word windows that occur at least twice.  Across documents: lines (white space at the ends removed, A-Z
lowered) are hashed and counted per host (the source) over *distinct* documents - copies of one text count once.  A line in more
than ``LINE_SHARE`` of its host's documents, and in more than ``LINE_DOCS``, is taken as boilerplate and removed: the share decides alike at every
size, the small count only keeps chance repeats on hosts of a few texts.  A document
that keeps fewer than ``LEFT_WORDS`` words or less than ``LEFT_SHARE`` of them is depleted and rejected; one that only loses a common line or two stays.
Removed lines go with the line feeds that end them; the text that is left is put out where any line went (else it is the text itself, and the column is null), with
its words in repeated windows, which ``kept`` takes no notice of.

Cases: null text has no words and fails the base rules; a null host is a host of its own; repeated rows each give a row and
count as one document; an empty table gives no rows; other columns are ignored; texts are taken whole.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from canopy.llm.common import IS_SPACE, TO_LOWER, cut, flat, grams, hashes, runs, slices, words

LEAST_WORDS = 50
MOST_REPEATED = 50  # percent of words in repeated windows
#: So few texts are never enough; from LINE_DOCS / LINE_SHARE texts of a host on, the share alone decides.
LINE_DOCS = 4
LINE_SHARE = 0.02
LEFT_WORDS = 20
LEFT_SHARE = 0.5
SCHEMA = (
    "doc_id bigint, host string, digest binary, n_words bigint, word_chars bigint, n_symbols bigint, n_dup_lines bigint, n_repeat_words bigint,"
    " line_hash array<bigint>"
)
LEFT = "host string, digest binary, removed_words bigint, left_repeat_words bigint, left_text string"
#: Common lines of all hosts that may be broadcast, in bytes.
BROADCAST_BYTES = 64 << 20
_SYMBOL = np.zeros(256, bool)
_SYMBOL[[ord(c) for c in "#*$%&|<>"]] = True


def per_row(row: np.ndarray, n: int, weight: np.ndarray | None = None) -> np.ndarray:
    return np.bincount(row, weight, minlength=n).astype(np.int64)


def repeated(row: np.ndarray, key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(has an equal key anywhere in its row, has an equal key earlier in its row)."""
    order = np.lexsort((key, row))  # stable: equal keys stay in text order
    r, k = row[order], key[order]
    same = np.zeros(len(order), bool)
    same[1:] = (r[1:] == r[:-1]) & (k[1:] == k[:-1])
    again = same.copy()
    again[:-1] |= same[1:]
    any_, earlier = np.zeros(len(order), bool), np.zeros(len(order), bool)
    any_[order], earlier[order] = again, same
    return any_, earlier


def repeat_words(buf: np.ndarray, start: np.ndarray, end: np.ndarray, row: np.ndarray, n: int) -> np.ndarray:
    """Words of each text that are covered by repeated three-word windows."""
    h = hashes(buf, start, end)
    covered = np.zeros(len(h), bool)
    if len(h) >= 3:
        window, inside = grams(h, 3), row[2:] == row[:-2]
        at = np.flatnonzero(inside)
        again, _ = repeated(row[at], window[at])
        at = at[again]
        for k in range(3):
            covered[at + k] = True
    return per_row(row[covered], n)


def lines(buf: np.ndarray, off: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, ...]:
    """(start, end, words, text, key) of each line with a word: runs without line feed; equal keys are equal normalised lines."""
    ls, le = runs(buf != 10, off)
    count = np.concatenate(([0], np.cumsum(np.bincount(start, minlength=len(buf) + 1)))) if len(buf) else np.zeros(2, np.int64)
    lw = count[le] - count[ls] if len(ls) else np.zeros(0, np.int64)
    ls, le, lw = ls[lw > 0], le[lw > 0], lw[lw > 0]
    if not len(ls):
        return ls, le, lw, np.zeros(0, np.int64), np.zeros(0, np.uint64)
    first = np.searchsorted(start, ls)  # first and last word of the line
    last = np.searchsorted(start, le) - 1
    return ls, le, lw, np.searchsorted(off, ls, side="right") - 1, hashes(TO_LOWER[buf], start[first], end[last])


def measures(col: pa.Array) -> dict[str, np.ndarray | pa.Array]:
    """The five counts of each text, and its distinct normalised lines with their words."""
    buf, off = flat(col)
    n = len(off) - 1
    start, end, row = words(buf, off)
    n_words = per_row(row, n)
    letters = (buf & 0xC0) != 0x80  # first byte of each code point
    chars = np.concatenate(([0], np.cumsum(letters & ~IS_SPACE[buf])))
    symbols = np.concatenate(([0], np.cumsum(_SYMBOL[buf])))
    out: dict = {"n_words": n_words, "word_chars": chars[off[1:]] - chars[off[:-1]], "n_symbols": symbols[off[1:]] - symbols[off[:-1]]}
    out["n_repeat_words"] = repeat_words(buf, start, end, row, n)
    ls, le, lw, lrow, key = lines(buf, off, start, end)
    _, earlier = repeated(lrow, hashes(buf, ls, le))
    out["n_dup_lines"] = per_row(lrow[earlier], n)
    if len(ls):
        order = np.lexsort((key, lrow))
        r, k, w = lrow[order], key[order], lw[order]
        new = np.concatenate(([True], (r[1:] != r[:-1]) | (k[1:] != k[:-1])))
        at = np.flatnonzero(new)
        lrow, key, lw = r[at], k[at], np.add.reduceat(w, at)
    bounds = np.searchsorted(lrow, np.arange(n + 1)).astype(np.int32)
    out["line_hash"] = pa.ListArray.from_arrays(pa.array(bounds, pa.int32()), pa.array(key.view(np.int64), pa.int64()))
    out["line_words"] = pa.ListArray.from_arrays(pa.array(bounds, pa.int32()), pa.array(lw.astype(np.int64), pa.int64()))
    return out


def digests(text: pa.Array) -> pa.Array:
    return pa.array([hashlib.blake2b(t.as_buffer(), digest_size=16).digest() if t.as_py() else b"" for t in text], pa.binary())


def _measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in slices(batches, "text"):
        text = pc.fill_null(b.column(b.schema.get_field_index("text")), "")
        m = measures(text)
        cols = [b.column(b.schema.get_field_index("doc_id")), b.column(b.schema.get_field_index("host")), digests(text)]
        names = ["doc_id", "host", "digest", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "line_hash"]
        cols += [m[k] if isinstance(m[k], pa.Array) else pa.array(m[k], pa.int64()) for k in names[3:]]
        yield pa.RecordBatch.from_arrays(cols, names)


def without(col: pa.Array, host: np.ndarray, common: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, pa.Array]:
    """(words in common lines, words of what is left in repeated windows, what is left) of each text; ``common`` holds the keys of each host's common lines, ``host`` each text's host."""
    buf, off = flat(col)
    n = len(off) - 1
    start, end, _ = words(buf, off)
    ls, le, lw, lrow, key = lines(buf, off, start, end)
    keys = np.unique(np.concatenate([*common, np.zeros(0, np.int64)]))
    code = lambda h, k: h * (len(keys) + 1) + np.searchsorted(keys, k)
    known = code(np.repeat(np.arange(len(common)), [len(c) for c in common]), np.concatenate([*common, np.zeros(0, np.int64)]))
    key = key.view(np.int64)
    gone = np.isin(key, keys) & np.isin(code(host[lrow], key), known)
    edge = np.zeros(len(buf) + 2, np.int64)
    edge[ls[gone]] += 1
    np.subtract.at(edge, le[gone] + (le[gone] < off[lrow[gone] + 1]), 1)
    stays = np.cumsum(edge[: len(buf)]) == 0
    off = np.concatenate(([0], np.cumsum(stays)))[off]
    left = buf[stays]
    text = pa.StringArray.from_buffers(n, pa.py_buffer(off.astype(np.int32)), pa.py_buffer(np.ascontiguousarray(left)))
    return per_row(lrow[gone], n, lw[gone]), repeat_words(left, *words(left, off), n), text


def _left(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in slices(batches, "text"):
        host = b.column(b.schema.get_field_index("host")).dictionary_encode()
        at = host.indices.to_numpy()
        arrays = b.column(b.schema.get_field_index("common"))
        first = np.unique(at, return_index=True)[1]
        text = b.column(b.schema.get_field_index("text"))
        removed, repeat, left = without(text, at.astype(np.int64), [np.array(arrays[int(k)].values, np.int64) for k in first])
        some = np.flatnonzero(removed)
        text = text.take(pa.array(some))
        cols = [b.column(b.schema.get_field_index("host")).take(pa.array(some)), digests(text), pa.array(removed[some], pa.int64()), pa.array(repeat[some], pa.int64()), left.take(pa.array(some))]
        yield pa.RecordBatch.from_arrays(cols, ["host", "digest", "removed_words", "left_repeat_words", "left_text"])


def quality_rules(docs: DataFrame, host: str = "source", line_docs: int = LINE_DOCS, line_share: float = LINE_SHARE) -> DataFrame:
    """doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, removed_words, base_failed, kept, left_repeat_words, left_text."""
    d = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.concat(F.lit("h"), F.col(host).cast("string")), F.lit("")).alias("host"), F.col("text").cast("string").alias("text"))
    m = cut(d.mapInArrow(_measure, SCHEMA))
    lines = m.select("host", "digest", F.explode("line_hash").alias("line"))
    # distinct documents of a line: copies first fold into one, then a count per line; both sums start before any shuffle
    seen = lines.groupBy("host", "line", "digest").agg(F.lit(1).alias("one"))
    per_line = seen.groupBy("host", "line").agg(F.count(F.lit(1)).alias("docs"))
    hosts = m.groupBy("host", "digest").agg(F.lit(1).alias("one")).groupBy("host").agg(F.count(F.lit(1)).alias("host_docs"))
    often = per_line.where(F.col("docs") > line_docs).join(hosts, "host").where(F.col("docs") > line_share * F.col("host_docs")).select("host", "line")
    # a host's common lines go to its texts, which are read again where they lie, unless these lines fill more than a broadcast may
    common = cut(often.groupBy("host").agg(F.collect_list("line").alias("common")))
    size = common.agg(F.sum(F.size("common") * 8 + 64)).first()[0] or 0
    lost = d.where("text is not null").join(F.broadcast(common) if size <= BROADCAST_BYTES else common, "host").mapInArrow(_left, LEFT)
    # each text once: what is left is the same for all its copies
    lost = lost.groupBy("host", "digest").agg(F.max("removed_words").alias("removed_words"), F.max("left_repeat_words").alias("left_repeat_words"), F.max("left_text").alias("left_text"))
    out = m.drop("line_hash").join(lost, ["host", "digest"], "left").withColumn("removed_words", F.coalesce("removed_words", F.lit(0)))
    failed = (F.col("n_words") < LEAST_WORDS) | (100 * F.col("n_repeat_words") > MOST_REPEATED * F.col("n_words"))
    left = F.col("n_words") - F.col("removed_words")
    depleted = (F.col("removed_words") > 0) & ((left < LEFT_WORDS) | (left < LEFT_SHARE * F.col("n_words")))
    repeats = F.coalesce("left_repeat_words", "n_repeat_words").alias("left_repeat_words")
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "removed_words", failed.alias("base_failed"), (~failed & ~depleted).alias("kept"), repeats, "left_text")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules(spark.read.parquet(f"{sf_dir}/documents.parquet"))
