"""Packing documents into sequences: shortest-pack-first over the length histogram.

A document's ids (with one closing id) are cut into full sequences and one remainder.  Only the histogram of piece lengths,
one number for each length up to the sequence length, reaches the driver.  There lengths are placed longest first, each into
the pack that is shortest so far, as many at once as packs of that pattern exist; a pattern is split when only some of its
packs take the length.  Patterns go back to the pieces by rank: the r-th piece of a length belongs to the pattern slot whose
interval of ranks holds r.  Ranks come from digest buckets, so no length, however frequent, meets in one task.

Cases: null text is empty and gives one piece, the closing id; repeated rows are packed as separate documents; long texts
give many full pieces; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import heapq
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from canopy.llm import tokens
from canopy.llm.common import cut, digits_for, place, slices

SEQUENCE = 2048
CLOSING_ID = 1
#: Places of patterns that may be broadcast (five numbers each); beyond, their table is joined like any other.
MOST_PLACES = 500_000
PIECES = "doc_id bigint, start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint, dig string"


def _pieces(name: str, most: int, closing: int, with_ids: bool):
    end = closing.to_bytes(4, "little")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = tokens.load(name)
        for b in slices(batches, "text"):
            ids, digs, texts = (b.column(b.schema.get_field_index(c)).to_pylist() for c in ("doc_id", "dig", "text"))
            rows: list[list] = [[] for _ in range(7)]
            for doc, dig, text in zip(ids, digs, texts, strict=True):
                raw = bpe.encode(text) + end
                total = len(raw) // 4
                for at in range(0, total, most):
                    part = raw[4 * at : 4 * (at + most)]
                    for col, v in zip(rows, (doc, at, len(part) // 4, zlib.crc32(part), total, dig, part if with_ids else None), strict=True):
                        col.append(v)
            kinds = [pa.int64()] * 5 + [pa.string(), pa.binary()]
            names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "dig", "ids"]
            n = 7 if with_ids else 6
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(rows[:n], kinds, strict=False)], names[:n])

    return run


def pieces(docs: DataFrame, name: str = "byte_bpe_50k", most: int = SEQUENCE, closing: int = CLOSING_ID, with_ids: bool = False) -> DataFrame:
    """One row per piece of at most ``most`` ids: place in its document, length, checksum of its ids."""
    d = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))).alias("dig"))
    return d.mapInArrow(_pieces(name, most, closing, with_ids), PIECES + (", ids binary" if with_ids else ""))


def shortest_pack_first(histogram: dict[int, int], most: int = SEQUENCE) -> list[tuple[tuple[int, ...], int]]:
    """[(lengths of a pack, packs)] from {length: pieces}."""
    open_packs: list[tuple[int, int, tuple[int, ...], int]] = []  # (fill, tie, lengths, packs), shortest first
    tie = 0
    for length in sorted((k for k, v in histogram.items() if v), reverse=True):
        left = histogram[length]
        while left:
            if open_packs and open_packs[0][0] + length <= most:
                fill, _, lengths, packs = heapq.heappop(open_packs)
                used = min(left, packs)
                if packs > used:
                    tie += 1
                    heapq.heappush(open_packs, (fill, tie, lengths, packs - used))
            else:
                # nothing open can take it: new packs, each with as many of this length as fit
                each = min(left, most // length)
                used = left // each
                fill, lengths = length * (each - 1), (length,) * (each - 1)
                left -= used * (each - 1)
            left -= used
            tie += 1
            heapq.heappush(open_packs, (fill + length, tie, (*lengths, length), used))
    return sorted(((lengths, packs) for _, _, lengths, packs in open_packs), reverse=True)


def pattern_slots(packs: list[tuple[tuple[int, ...], int]]) -> list[tuple[int, int, int, int, int]]:
    """(length, first rank, last rank, sequence of the first rank, offset) for each place of each pattern.

    As many rows as patterns have places: bounded by the sequence length, not by the data.
    """
    used: dict[int, int] = {}
    out, sequence = [], 0
    for lengths, n in packs:
        offset = 0
        for length in lengths:
            first = used.get(length, 0)
            out.append((length, first, first + n - 1, sequence, offset))
            used[length], offset = first + n, offset + length
        sequence += n
    return out


def packed(docs: DataFrame, name: str = "byte_bpe_50k", most: int = SEQUENCE, closing: int = CLOSING_ID) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset."""
    spark = docs.sparkSession
    parts = cut(pieces(docs, name, most, closing))
    histogram = {r["length"]: r["n"] for r in parts.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}
    places = pattern_slots(shortest_pack_first(histogram, most))
    schema = "p_length bigint, first_rank bigint, last_rank bigint, first_sequence bigint, offset bigint"
    table = spark.createDataFrame(places, schema)
    ranked = place(parts, ["length"], ["doc_id", "start"], F.lit(1), digits_for(sum(histogram.values())))
    on = (F.col("length") == F.col("p_length")) & F.col("run_start").between(F.col("first_rank"), F.col("last_rank"))
    out = ranked.join(F.broadcast(table) if len(places) <= MOST_PLACES else table, on)
    sequence = (F.col("first_sequence") + F.col("run_start") - F.col("first_rank")).alias("sequence_id")
    return out.select("doc_id", "start", "length", "ids_crc32", "doc_tokens", sequence, "offset")


def packed_ids(docs: DataFrame, name: str = "byte_bpe_50k", most: int = SEQUENCE, closing: int = CLOSING_ID) -> DataFrame:
    """The sequences themselves: sequence_id, n_ids, ids (little-endian unsigned 32-bit, pieces in offset order)."""
    where = packed(docs, name, most, closing).select("doc_id", "start", "ids_crc32", "length", "sequence_id", "offset").distinct()
    ids = pieces(docs, name, most, closing, with_ids=True).select("doc_id", "start", "ids_crc32", "length", "ids")
    each = ids.dropDuplicates(["doc_id", "start", "ids_crc32", "length"]).join(where, ["doc_id", "start", "ids_crc32", "length"])
    rows = F.array_sort(F.collect_list(F.struct("offset", "ids")))
    out = each.groupBy("sequence_id").agg(rows.alias("parts"), F.sum("length").alias("n_ids"))
    joined = F.aggregate(F.col("parts"), F.unhex(F.lit("")), lambda a, x: F.concat(a, x["ids"]))
    return out.select("sequence_id", "n_ids", joined.alias("ids"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packed(spark.read.parquet(f"{sf_dir}/documents.parquet"))
