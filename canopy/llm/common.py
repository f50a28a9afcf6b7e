"""Shared pieces: durable cuts of lineage, distributed running sums, and vectorised kernels over UTF-8 buffers.

The kernels work on one flat byte buffer per Arrow slice instead of one Python string per row: word and line
borders, hashes and counts all come from a few NumPy passes, so cost follows bytes, not rows.
"""

from __future__ import annotations

import atexit
import tempfile
import uuid
import weakref
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: The white space of the contracts: blank, tab, line feed, vertical tab, form feed, carriage return.
SPACE = r"[\x20\x09-\x0D]"
WORD = r"[^\x20\x09-\x0D]+"


# ---------------------------------------------------------------------------------------------- Spark side
def shared_dir(spark: SparkSession) -> str:
    """The folder that every executor sees: the session's checkpoint folder; a temporary one only where none is set and all tasks run on this machine."""
    sc = spark.sparkContext
    path = sc.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir", None)
    if not path:
        if not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="canopy-"))
        path = sc.getCheckpointDir()
    return path


def remove(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def _remove_quietly(spark: SparkSession, path: str) -> None:
    try:  # at interpreter exit the JVM may be gone already
        remove(spark, path)
    except Exception:
        pass


def cut(df: DataFrame) -> DataFrame:
    """Write ``df`` as Parquet under the shared folder and read it back: lineage ends there, lost executors cost nothing."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/cut-{uuid.uuid4().hex}"
    df.write.parquet(path)
    atexit.register(_remove_quietly, spark, path)
    out = spark.read.schema(df.schema).parquet(path)
    _cuts[id(out)] = (weakref.ref(out), path)
    return out


_cuts: dict[int, tuple[weakref.ref, str]] = {}


def drop(*frames: DataFrame) -> None:
    """Delete the files of frames made by ``cut`` that nothing reads any more, and let the driver give up the shuffles behind them.

    Spark deletes a shuffle's files only when the driver's garbage collector finds it unreachable, which may be hours after its last use.
    """
    for df in frames:
        ref, path = _cuts.pop(id(df), (None, ""))
        if ref is not None and ref() is df:
            remove(df.sparkSession, path)
    if frames:
        release(frames[0].sparkSession)


def release(spark: SparkSession) -> None:
    """Have the driver collect garbage, so that files of shuffles that nothing reads any more go."""
    spark.sparkContext._jvm.System.gc()


def digits_for(rows: int, per_bucket: int = 2000) -> int:
    """Hex digits of a digest prefix that leave about ``per_bucket`` rows in a bucket, were all rows of one group."""
    digits = 2
    while 16**digits * per_bucket < rows and digits < 8:
        digits += 1
    return digits


def place(df: DataFrame, group: list[str], order: list[str], value: Column, digits: int) -> DataFrame:
    """Add ``run_start`` (sum of ``value`` over earlier rows of the group) and ``row_no`` (unique in group and bucket).

    Order in a group: the digest in column ``dig``, then ``order``.  A window over a whole group would put a hot
    group into one task; here a digest prefix cuts each group into buckets, bucket totals are summed first, and
    windows only ever span one bucket.  The result doesn't depend on ``digits``.
    """
    b = df.withColumn("bkt", F.substring("dig", 1, digits)).withColumn("run_value", value)
    sums = b.groupBy(*group, "bkt").agg(F.sum("run_value").alias("bkt_sum"))
    before = Window.partitionBy(*group).orderBy("bkt").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.withColumn("bkt_start", F.coalesce(F.sum("bkt_sum").over(before), F.lit(0)).cast("long"))
    sums = sums.select(*[F.col(g).alias(f"r_{g}") for g in group], F.col("bkt").alias("r_bkt"), "bkt_start")
    same = [F.col(g).eqNullSafe(F.col(f"r_{g}")) for g in group] + [F.col("bkt") == F.col("r_bkt")]
    cond = same[0]
    for s in same[1:]:
        cond = cond & s
    w = Window.partitionBy(*group, "bkt").orderBy("dig", *order)
    inner = F.coalesce(F.sum("run_value").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    out = b.join(sums, cond).withColumn("run_start", (F.col("bkt_start") + inner).cast("long"))
    out = out.withColumn("row_no", F.row_number().over(w))
    return out.drop("bkt_start", "run_value", "r_bkt", *[f"r_{g}" for g in group])


# ---------------------------------------------------------------------------------------------- NumPy side
U = np.uint64
_rng = np.random.Generator(np.random.PCG64(20240517))
BYTE_CODE = _rng.integers(0, 2**63, 256, dtype=np.uint64) * U(2) + U(1)
BASE = U(0x9E3779B97F4A7C15 | 1)
BASE_INV = U(pow(int(BASE), -1, 2**64))
IS_SPACE = np.zeros(256, bool)
IS_SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
TO_LOWER = np.arange(256, dtype=np.uint8)
TO_LOWER[65:91] += 32
_powers: dict[str, np.ndarray] = {}


def _power(base: np.uint64, n: int, key: str) -> np.ndarray:
    have = _powers.get(key)
    if have is None or len(have) < n:
        size = max(n, 1 << 16)
        p = np.full(size, base, dtype=np.uint64)
        p[0] = 1
        have = np.multiply.accumulate(p)
        if size <= 1 << 23:
            _powers[key] = have
    return have[:n]


def mixed(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (splitmix64), so that near inputs give far hashes."""
    x = x ^ (x >> U(30))
    x = x * U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U(27))
    x = x * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


def slices(batches: Iterator[pa.RecordBatch], text: str, size: int = 1 << 20) -> Iterator[pa.RecordBatch]:
    """Arrow batches cut so that a slice holds about ``size`` bytes of text (one row at least): bounded memory."""
    for batch in batches:
        if not batch.num_rows:
            continue
        col = batch.column(batch.schema.get_field_index(text))
        n = pc.fill_null(pc.binary_length(col), 0).to_numpy(zero_copy_only=False).astype(np.int64)
        mark = np.cumsum(n) // size
        edges = [0, *(np.flatnonzero(np.diff(mark)) + 1).tolist(), batch.num_rows]
        for a, b in zip(edges, edges[1:]):
            if b > a:
                yield batch.slice(a, b - a)


def flat(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All bytes of a string column and the offsets of its rows (null: empty)."""
    col = pc.fill_null(col, "")
    if not pa.types.is_large_string(col.type):
        col = col.cast(pa.large_string())
    off = np.frombuffer(col.buffers()[1], np.int64)[col.offset : col.offset + len(col) + 1]
    data = col.buffers()[2]
    if data is None or off[-1] == off[0]:
        return np.zeros(0, np.uint8), np.zeros(len(col) + 1, np.int64)
    return np.frombuffer(data, np.uint8)[off[0] : off[-1]], off - off[0]


def runs(inside: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the maximal runs of True that don't cross a row border."""
    if not len(inside):
        z = np.zeros(0, np.int64)
        return z, z
    border = np.zeros(len(inside) + 1, bool)
    border[off] = True
    first = inside & (border[:-1] | ~np.concatenate(([False], inside[:-1])))
    last = inside & (border[1:] | ~np.concatenate((inside[1:], [False])))
    return np.flatnonzero(first), np.flatnonzero(last) + 1


def hashes(buf: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit hashes of byte ranges, all from one prefix sum: equal bytes, equal hash, wherever they stand."""
    if not len(buf) or not len(start):
        return np.zeros(len(start), np.uint64)
    total = np.zeros(len(buf) + 1, np.uint64)
    np.cumsum(BYTE_CODE[buf] * _power(BASE, len(buf), "up"), out=total[1:])
    h = (total[end] - total[start]) * _power(BASE_INV, len(buf) + 1, "down")[start]
    return mixed(h + (end - start).astype(np.uint64) * U(0xD6E8FEB86659FD93))


def words(buf: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and row numbers of the words of all rows."""
    start, end = runs(~IS_SPACE[buf], off)
    return start, end, np.searchsorted(off, start, side="right") - 1


#: Odd multipliers of the words of an n-gram by place (fixed values).
PLACE = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5, 0x85EBCA77C2B2AE63], dtype=np.uint64)


def grams(h: np.ndarray, n: int) -> np.ndarray:
    """Hashes of all windows of n consecutive entries of ``h`` (windows over row borders included)."""
    m = len(h) - n + 1
    if m <= 0:
        return np.zeros(0, np.uint64)
    out = h[:m] * PLACE[0]
    for k in range(1, n):
        out = out + h[k : k + m] * PLACE[k]
    return mixed(out)
