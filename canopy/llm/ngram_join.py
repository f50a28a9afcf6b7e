"""N-gram Jaccard join with prefix filters under several global token orders.

A text becomes its set of word n-grams, hashed.  Two sets with Jaccard similarity at or above the threshold must share a
token among the first ``n - ceil(t n) + 1`` tokens of each, whatever order all tokens are put in - so they must
do so under every order at once.  The steps:

1. Equal sets fold into one class; links are sought between classes only.
2. Tokens in many documents are found by exact counting and marked in a bitmap of fixed size.  The mark is part of the
   orders (unmarked tokens first), so passages shared by many documents leave the prefixes.  Any bitmap gives right results,
   a fuller one only more candidates.
3. Order 1 (marks, then hash): classes that share an unmarked prefix token are candidates; around a frequent one, which may be
   shared by very many classes, only pairs with the most central class at first.  Which tokens are frequent here is seen from the prefixes
   themselves, so an overfull bitmap costs order, never a hot key: rows of marked tokens are salted, and so are joins around them.
4. Candidates must also agree under orders 2 and 3 (marks, then other hashes).  A longer prefix asks for more: if two sets have ``o`` tokens in
   common, their first ``n - o + k`` tokens hold at least ``k`` of them.  What is left is verified on whole sets.
5. Links so far join classes into components.  Pairs around frequent tokens that lie in different components and pass the length and position
   filters are verified too, so no link between components is missed.  Pairs inside one component can add nothing.

Step 5 serves components only.  ``links()`` takes no such shortcut: all pairs that meet at a prefix token, frequent or not, and pass the filters are verified.

Cases: null texts and texts without words have an empty set and link with nothing; with fewer words than n the whole sequence is the one
token; repeated rows fold like copies; ties go to the smallest doc_id; an empty table gives no rows; other columns are ignored; whole texts are read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from canopy.llm.common import PLACE, TO_LOWER, U, cut, drop, flat, grams, hashes, mixed, release, slices, words
from canopy.llm.components import components

N, PERCENT = 4, 85
#: A token in more documents than this is marked; bits of a token that address the bitmap (2 MB in all).
OFTEN, MAP_BITS = 8, 24
#: Share of the bitmap that may be set.
FULL = 0.25
#: Classes at an unmarked token beyond which it counts as frequent too; salts of a frequent token; classes for each salt in pair joins.
MANY, SALTS, SALT_ROWS = 32, 64, 256
#: Pairs of a class beyond which its set is copied to several parts; at most so many classes are (classes under a HOT_CLASSES-th of all pairs are not).
PAIR_ROWS, HOT_CLASSES = 64, 50_000
#: Orders 2 and 3 look at this many times the least prefix.
LONGER = 2
FLUSH, PART_TOKENS = 2_000_000, 4_000_000
#: Odd multipliers that give orders 2 and 3 (fixed values).
ORDERS = np.array([0xD1342543DE82EF95, 0xAF251AF3B0F025B5], dtype=np.uint64)
_LENGTH = np.array([0, 0x8CB92BA72F3D8DD7, 0xAAAAAAAAAAAAAAAB, 0xF1357AEA2E62A9C5, 0x9FB21C651E98DF25], dtype=np.uint64)


def token_sets(col: pa.Array, n: int = N) -> list[np.ndarray]:
    """The sorted distinct n-gram hashes of each text."""
    buf, off = flat(col)
    buf = TO_LOWER[buf]
    start, end, row = words(buf, off)
    h = hashes(buf, start, end)
    count = np.bincount(row, minlength=len(off) - 1)
    last = np.cumsum(count)
    g = grams(h, n)
    out = []
    for a, b in zip(last - count, last, strict=True):
        if b - a >= n:
            out.append(np.unique(g[a : b - n + 1]))
        elif b > a:
            k = int(b - a)
            out.append(mixed((h[a:b] * PLACE[:k]).sum(dtype=np.uint64, keepdims=True) + _LENGTH[min(k, 4)]))
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def class_of(tokens: np.ndarray) -> bytes:
    return hashlib.blake2b(tokens.tobytes(), digest_size=16).digest() if len(tokens) else b""


def prefix_length(n: np.ndarray | int, percent: int = PERCENT):
    return n - (percent * n + 99) // 100 + 1


def _text(b: pa.RecordBatch) -> pa.Array:
    return pc.fill_null(b.column(b.schema.get_field_index("text")), "")


def _classes(n: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, "text"):
            sets = token_sets(_text(b), n)
            cls = [class_of(s) or None for s in sets]
            yield pa.RecordBatch.from_arrays([b.column(b.schema.get_field_index("doc_id")), pa.array([len(s) for s in sets], pa.int64()), pa.array(cls, pa.binary())], ["doc_id", "n_shingles", "cls"])

    return run


def _squeezed(t: np.ndarray) -> bytes:
    """Sorted numbers as differences, byte place by byte place: the high places are zeros, which the shuffle's compression removes."""
    return np.ascontiguousarray(np.diff(t, prepend=np.uint32(0)).view(np.uint8).reshape(-1, 4).T).tobytes()


def _unsqueezed(raw: bytes) -> np.ndarray:
    planes = np.frombuffer(raw, np.uint8).reshape(4, -1)
    return np.cumsum(np.ascontiguousarray(planes.T).view(np.uint32).ravel(), dtype=np.uint32)


def _blobs(n: int, bits: int):
    """Tokens cut to 32 bits, sorted and packed by their first bits: one row per part and flush instead of one per token."""
    edges = np.arange(1, 2**bits, dtype=np.uint64) << U(32 - bits)

    def pack(found: list[np.ndarray]) -> pa.RecordBatch:
        t = np.sort(np.concatenate(found))
        parts = np.split(t, np.searchsorted(t, edges.astype(np.uint32)))
        keep = [(k, _squeezed(p)) for k, p in enumerate(parts) if len(p)]
        return pa.RecordBatch.from_arrays([pa.array([k for k, _ in keep], pa.int32()), pa.array([p for _, p in keep], pa.binary())], ["part", "tokens"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found, size = [], 0
        for b in slices(batches, "text"):
            for s in token_sets(_text(b), n):
                found.append((s >> U(32)).astype(np.uint32))
                size += len(s)
            if size > FLUSH:
                yield pack(found)
                found, size = [], 0
        if size:
            yield pack(found)

    return run


def _marks(often: int, bits: int):
    """The slice of the bitmap that belongs to one part: tokens counted exactly, the frequent ones marked."""

    def run(key, group):
        t = np.sort(np.concatenate([_unsqueezed(x.as_py()) for x in group.column("tokens")]))
        first = np.flatnonzero(np.concatenate(([True], t[1:] != t[:-1])))
        count = np.diff(np.append(first, len(t)))
        size = 2 ** (MAP_BITS - bits)
        hit = np.flatnonzero(count > often)
        most = int(size * FULL)
        if len(hit) > most:
            hit = hit[np.argsort(-count[hit], kind="stable")[:most]]
        flags = np.zeros(size, bool)
        flags[(t[first[hit]] >> np.uint32(32 - MAP_BITS)) & np.uint32(size - 1)] = True
        return pa.table({"part": pa.array([key[0].as_py()], pa.int32()), "flags": pa.array([np.packbits(flags).tobytes()], pa.binary())})

    return run


def frequent_map(docs: DataFrame, total: int, n: int, often: int) -> bytes:
    """The bitmap (packed bits, 2**MAP_BITS of them) of frequent tokens."""
    bits = 6
    while (total >> bits) > PART_TOKENS and bits < MAP_BITS - 4:
        bits += 1
    blobs = docs.mapInArrow(_blobs(n, bits), "part int, tokens binary")
    size = 2 ** (MAP_BITS - bits)
    flags = bytearray(2**MAP_BITS // 8)
    for r in blobs.groupBy("part").applyInArrow(_marks(often, bits), "part int, flags binary").toLocalIterator():
        flags[r["part"] * size // 8 : (r["part"] + 1) * size // 8] = r["flags"]
    return bytes(flags)


def _unpacked(shared) -> np.ndarray:
    return np.unpackbits(np.frombuffer(shared.value, np.uint8)).view(bool)


def _prefixes(shared, n: int, percent: int):
    """Prefix rows under order 1.  meta packs set size, place in the order and unmarked tokens; salt is -1 for unmarked tokens."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        marks = _unpacked(shared)
        seen: set[bytes] = set()
        for b in slices(batches, "text"):
            cols: list[list[np.ndarray]] = [[], [], [], []]
            for s in token_sets(_text(b), n):
                if not len(s):
                    continue
                cls = class_of(s)
                if cls in seen:
                    continue
                if len(seen) < 50_000:
                    seen.add(cls)
                m = marks[(s >> U(64 - MAP_BITS)).astype(np.int64)]
                rare = len(s) - int(m.sum())
                p = int(prefix_length(len(s), percent))
                first = np.concatenate((s[~m][:p], s[m][: max(0, p - rare)]))
                at = np.minimum(np.arange(p, dtype=np.int64), 2**20 - 1)
                name = np.frombuffer(cls[:8], np.int64)[0]
                cols[0].append(first.view(np.int64))
                cols[1].append(np.full(p, name))
                cols[2].append((at << 20) | (len(s) << 40) | min(rare, 2**20 - 1))
                cols[3].append(np.where(np.arange(p) < rare, -1, int(name) % SALTS).astype(np.int8))
            if cols[0]:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in cols], ["token", "c64", "meta", "salt"])

    return run


def _id_bits(ids: np.ndarray) -> np.ndarray:
    return (mixed(ids.astype(np.int64).view(np.uint64)) >> U(64 - MAP_BITS)).astype(np.int64)


def _wanted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A bitmap of the ids of this partition."""
    flags = np.zeros(2**MAP_BITS, bool)
    for b in batches:
        flags[_id_bits(b.column(0).to_numpy(zero_copy_only=False))] = True
    yield pa.RecordBatch.from_arrays([pa.array([np.packbits(flags).tobytes()], pa.binary())], ["flags"])


def id_map(ids: DataFrame) -> bytes:
    """A bitmap of fixed size in which every id's bit is set: what it lets through is then joined exactly."""
    flags = np.zeros(2**MAP_BITS // 8, np.uint8)
    for r in ids.repartition(8).mapInArrow(_wanted, "flags binary").toLocalIterator():
        flags |= np.frombuffer(r["flags"], np.uint8)
    return flags.tobytes()


def _asked(batches: Iterator[pa.RecordBatch], wanted, n: int) -> Iterator[tuple[int, bytes, np.ndarray]]:
    """(doc_id, class, set) of the texts whose id the bitmap lets through; a row repeated in a partition comes once."""
    want = _unpacked(wanted)
    seen: set[tuple[int, bytes]] = set()

    def through() -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids = pc.fill_null(b.column(b.schema.get_field_index("doc_id")), -1).to_numpy(zero_copy_only=False)
            yield b.filter(pa.array(want[_id_bits(ids)]))

    for b in slices(through(), "text", 1 << 19):
        for doc, s in zip(b.column(b.schema.get_field_index("doc_id")).to_pylist(), token_sets(_text(b), n), strict=True):
            key = (doc, class_of(s))
            if len(s) and doc is not None and key not in seen:
                if len(seen) < 50_000:
                    seen.add(key)
                yield *key, s


def _rows(found: Iterator[tuple], schema: pa.Schema, value) -> Iterator[pa.RecordBatch]:
    """Batches of the rows that ``value`` makes, cut at about a million numbers."""
    out, size = [], 0
    for doc, cls, s in found:
        out.append((doc, cls, *value(s)))
        size += len(s)
        if size > 1_000_000:
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True), schema, strict=True)], schema=schema)
            out, size = [], 0
    if out:
        yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True), schema, strict=True)], schema=schema)


_KEY = [pa.field("doc_id", pa.int64()), pa.field("cls", pa.binary())]
_ORDERED = pa.schema([*_KEY, *[pa.field(k, pa.int64()) for k in ("n", "q", "twins2", "twins3")], *[pa.field(k, pa.list_(pa.int32())) for k in ("second", "third")]])
_WHOLE = pa.schema([*_KEY, pa.field("tokens", pa.list_(pa.int64()))])


def _ordered(shared, wanted, n: int, percent: int):
    """Prefixes under orders 2 and 3, tokens cut to 32 bits; twins: tokens that the cut made equal to another."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        marks = _unpacked(shared)

        def value(s: np.ndarray) -> tuple:
            m = marks[(s >> U(64 - MAP_BITS)).astype(np.int64)]
            q = min(len(s), LONGER * int(prefix_length(len(s), percent)))
            cut_ = [np.unique((s[np.lexsort((s * order, m))[:q]] >> U(16)).astype(np.uint32).view(np.int32)) for order in ORDERS]
            return (len(s), q, *[q - len(c) for c in cut_], *cut_)

        return _rows(_asked(batches, wanted, n), _ORDERED, value)

    return run


def _whole(wanted, n: int):
    return lambda batches: _rows(_asked(batches, wanted, n), _WHOLE, lambda s: (s.view(np.int64),))


def _fits(na: Column, pa_: Column, nb: Column, pb: Column, percent: int) -> Column:
    """Length and position filters for a pair that meets at places pa_, pb of order 1 (exact at the pair's first common token)."""
    least = F.ceil((na + nb) * percent / (100 + percent) - 1e-9)
    # beyond 2**20 tokens places are not kept apart, and the position filter lets all pass
    room = F.when((na < 2**20) & (nb < 2**20), 1 + F.least(na - pa_ - 1, nb - pb - 1)).otherwise(F.least(na, nb))
    return (100 * F.least(na, nb) >= percent * F.greatest(na, nb)) & (room >= least)


def _unpack(df: DataFrame, prefix: str, *more: str) -> DataFrame:
    return df.select("token", *more, F.col("c64").alias(f"{prefix}"), F.shiftright("meta", 40).alias(f"n{prefix}"), (F.shiftright("meta", 20) % (1 << 20)).alias(f"p{prefix}"), (F.col("meta") % (1 << 20)).alias(f"r{prefix}"))


class Join:
    """One run of the join; its tables are kept so that tests can look at each step."""

    def __init__(self, docs: DataFrame, n: int = N, percent: int = PERCENT, often: int = OFTEN):
        self.n, self.percent = n, percent
        self.docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
        self.rows = cut(self.docs.mapInArrow(_classes(n), "doc_id bigint, n_shingles bigint, cls binary"))
        folded = self.rows.where("n_shingles > 0").groupBy("cls").agg(F.min("doc_id").alias("rep"), F.min("n_shingles").alias("n"))
        self.classes = cut(folded.withColumn("c64", _c64(F.col("cls"))))
        total = self.rows.agg(F.sum("n_shingles")).first()[0] or 0
        spark = docs.sparkSession
        self.shared = spark.sparkContext.broadcast(frequent_map(self.docs, total, n, often))
        release(spark)

    def candidates(self) -> tuple[DataFrame, DataFrame]:
        """(pairs of c64 from rare tokens and stars, prefix rows of frequent tokens)."""
        # an unmarked token is in few documents, so its rows may meet in one window; most are in one class only and go here.
        # Rows of marked tokens are kept whatever they meet, and salted
        rows = self.docs.mapInArrow(_prefixes(self.shared, self.n, self.percent), "token bigint, c64 bigint, meta bigint, salt byte")
        w = Window.partitionBy("token", "salt")
        rows = rows.withColumn("low", F.min("c64").over(w)).withColumn("high", F.max("c64").over(w)).withColumn("met", F.count(F.lit(1)).over(w))
        rows = rows.where((F.col("salt") >= 0) | (F.col("low") < F.col("high")))
        often = (F.col("salt") >= 0) | (F.col("met") > MANY)
        rows = cut(rows.select("token", "c64", "meta", F.pmod("c64", F.lit(SALTS)).cast("int").alias("salt"), often.alias("often")).distinct())
        self.prefixes = rows
        few = rows.where("not often")
        a, b = _unpack(few, "a"), _unpack(few, "b")
        near = a.join(b, "token").where((F.col("a") < F.col("b")) & _fits(F.col("na"), F.col("pa"), F.col("nb"), F.col("pb"), self.percent)).select("a", "b")
        many = _unpack(rows.where("often"), "a", "salt")
        part = many.groupBy("token", "salt").agg(F.min(F.struct("ra", "a", "na", "pa")).alias("c"), F.count(F.lit(1)).alias("size"))
        center = part.groupBy("token").agg(F.min("c").alias("c"), F.sum("size").alias("size")).where("size > 1")
        # the centre goes to each salt that the token has, so a token of a third of all rows is not one key
        center = part.select("token", "salt").join(center, "token").select("token", "salt", F.col("c.a").alias("b"), F.col("c.na").alias("nb"), F.col("c.pa").alias("pb"))
        star = many.join(center, ["token", "salt"]).where((F.col("a") != F.col("b")) & _fits(F.col("na"), F.col("pa"), F.col("nb"), F.col("pb"), self.percent))
        star = star.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
        return near.unionByName(star).distinct(), many

    def named(self, pairs: DataFrame) -> DataFrame:
        """Pairs of 64-bit class names → pairs of representatives (all combinations, should two classes share a name)."""
        c = self.classes
        ra = c.select(F.col("c64").alias("a"), F.col("rep").alias("rep_a"))
        rb = c.select(F.col("c64").alias("b"), F.col("rep").alias("rep_b"))
        p = pairs.join(ra, "a").join(rb, "b").where("rep_a <> rep_b")
        return p.select(F.least("rep_a", "rep_b").alias("a"), F.greatest("rep_a", "rep_b").alias("b"))

    def namesakes(self) -> DataFrame:
        """Different classes with one 64-bit name: pairs with the least of them and each other (practically none)."""
        c = self.classes
        twice = c.groupBy("c64").agg(F.count(F.lit(1)).alias("k")).where("k > 1").select("c64")
        t = c.join(twice, "c64", "left_semi").select("c64", "rep")
        return t.alias("x").join(t.alias("y"), F.col("x.c64") == F.col("y.c64")).where("x.rep < y.rep").select(F.col("x.rep").alias("a"), F.col("y.rep").alias("b"))

    def meetings(self, many: DataFrame, extra: list[str], where: Column) -> DataFrame:
        """Pairs of rows that meet at a frequent token and pass the filters and ``where``; left columns as they are, right ones with a for b.

        A token of G classes gets about G / SALT_ROWS salts: its left rows are dealt over them, its right rows go to each.
        """
        rows = many.withColumn("s", F.pmod("a", F.lit(SALTS)))
        here = rows.groupBy("token", "s").agg(F.count(F.lit(1)).alias("k"))
        size = here.groupBy("token").agg(F.sum("k").alias("k")).where("k > 1")
        size = size.select("token", F.least(F.lit(4096), 1 + F.expr(f"k div {SALT_ROWS}")).cast("int").alias("salts"))
        # as with centres, the number goes to each residue that the token has, so rows of one token don't meet in one task
        rows = rows.join(here.select("token", "s").join(size, "token"), ["token", "s"])
        x = rows.withColumn("part", F.pmod(F.col("a"), F.col("salts")).cast("int")).drop("salts", "salt", "s")
        y = rows.withColumn("part", F.explode(F.sequence(F.lit(0), F.col("salts") - 1)))
        y = y.select("token", "part", F.col("a").alias("b"), F.col("na").alias("nb"), F.col("pa").alias("pb"), *[F.col(f"{c}a").alias(f"{c}b") for c in extra])
        fit = (F.col("a") < F.col("b")) & _fits(F.col("na"), F.col("pa"), F.col("nb"), F.col("pb"), self.percent) & where
        return x.join(y, ["token", "part"]).where(fit)

    def asked(self, pairs: DataFrame) -> bytes:
        """The bitmap of the representatives in pairs: texts stay where they are, and it goes to them."""
        return id_map(pairs.select(F.col("a").alias("rep")).unionByName(pairs.select(F.col("b").alias("rep"))).distinct())

    def verified(self, pairs: DataFrame) -> DataFrame:
        """The pairs that agree under orders 2 and 3 and then reach the threshold on whole sets."""
        send = self.docs.sparkSession.sparkContext.broadcast
        c = self.classes.select("rep", "cls")
        name = lambda s: c.select(F.col("rep").alias(s), F.col("cls").alias(f"cls_{s}"))
        pairs = cut(pairs.join(name("a"), "a").join(name("b"), "b"))

        def hot(pairs: DataFrame) -> dict[str, DataFrame]:
            # classes of very many pairs, by side: fewer than HOT_CLASSES by the limit on their rows, so they may be broadcast
            rows = max(PAIR_ROWS, pairs.count() // HOT_CLASSES)
            many = {s: pairs.groupBy(s).agg(F.count(F.lit(1)).alias("k")).where(F.col("k") > rows) for s in ("a", "b")}
            return {s: cut(m.select(s, F.expr(f"1 + k div {rows}").cast("int").alias("parts"))) for s, m in many.items()}

        def attach(left: DataFrame, right: DataFrame, side: str, parts: dict[str, DataFrame]) -> DataFrame:
            # sort-merge at every size: sets are long, pairs short and many; a hot class's pairs are dealt over parts and its set goes to each
            own = right.select(F.col("doc_id").alias(side), F.col("cls").alias(f"cls_{side}"), *[F.col(x).alias(f"{x}_{side}") for x in right.columns if x not in ("doc_id", "cls")])
            few, one = F.broadcast(parts[side]), F.coalesce("parts", F.lit(1))
            left = left.join(few, side, "left").withColumn("part", F.pmod(F.xxhash64("b" if side == "a" else "a"), one).cast("int")).drop("parts")
            own = own.join(few, side, "left").withColumn("part", F.explode(F.sequence(F.lit(0), one - 1))).drop("parts")
            return left.join(own.hint("merge"), [side, f"cls_{side}", "part"]).drop("part")

        parts = hot(pairs)
        p = cut(self.docs.mapInArrow(_ordered(self.shared, send(self.asked(pairs)), self.n, self.percent), _ddl(_ORDERED)))
        least = F.ceil((F.col("n_a") + F.col("n_b")) * self.percent / (100 + self.percent) - 1e-9)
        need = least + F.least(F.col("q_a") - F.col("n_a"), F.col("q_b") - F.col("n_b"))
        agree = lambda k, twins: F.size(F.array_intersect(f"{k}_a", f"{k}_b")) >= need - F.least(f"{twins}_a", f"{twins}_b")
        met = attach(attach(pairs, p, "a", parts), p, "b", parts).where(agree("second", "twins2") & agree("third", "twins3"))
        left = cut(met.select(*pairs.columns).distinct())
        drop(pairs, p, *parts.values())
        parts = hot(left)
        t = cut(self.docs.mapInArrow(_whole(send(self.asked(left)), self.n), _ddl(_WHOLE)))
        v = attach(attach(left, t, "a", parts), t, "b", parts)
        both = F.size(F.array_intersect("tokens_a", "tokens_b"))
        either = F.size("tokens_a") + F.size("tokens_b") - both
        found = cut(v.where(100 * both >= self.percent * either).select("a", "b").distinct())
        drop(left, t, *parts.values())
        return found

    def links(self) -> DataFrame:
        """(a, b): the representatives of all pairs of classes at or above the threshold, also of those inside one component."""
        pairs, many = self.candidates()
        met = self.meetings(many, [], F.lit(True)).select("a", "b")
        return self.verified(self.named(pairs.unionByName(met).distinct()).unionByName(self.namesakes()).distinct())

    def components(self) -> DataFrame:
        """(rep, component_id) of the classes that are linked with another."""
        pairs, many = self.candidates()
        many = cut(many)
        first = cut(self.named(pairs).unionByName(self.namesakes()).distinct())
        drop(self.prefixes)
        links = self.verified(first)
        label = components(links)
        # around frequent tokens: pairs of different components, not looked at yet
        by_name = self.classes.select(F.col("c64").alias("a"), "rep").join(label, F.col("rep") == F.col("node"), "left")
        m = many.join(by_name.select("a", "rep", F.coalesce("component", "rep").alias("ca")), "a")
        here = m.groupBy("token", "salt").agg(F.min("ca").alias("low"), F.max("ca").alias("high"))
        several = here.groupBy("token").agg(F.min("low").alias("low"), F.max("high").alias("high")).where("low < high").select("token")
        several = here.select("token", "salt").join(several, "token")
        m = cut(m.join(several, ["token", "salt"], "left_semi").drop("a", "salt").withColumnRenamed("rep", "a"))
        rest = cut(self.meetings(m, ["c"], F.col("ca") != F.col("cb")).select("a", "b").distinct().join(first, ["a", "b"], "left_anti"))
        drop(many, m, first)
        if rest.limit(1).count():
            more = self.verified(rest)
            if more.limit(1).count():
                label = components(links.unionByName(more))
        drop(rest)
        return label.select(F.col("node").alias("rep"), F.col("component").alias("component_id"))


def _ddl(schema: pa.Schema) -> str:
    kinds = {pa.int64(): "bigint", pa.binary(): "binary", pa.list_(pa.int32()): "array<int>", pa.list_(pa.int64()): "array<bigint>"}
    return ", ".join(f"{f.name} {kinds[f.type]}" for f in schema)


def _c64(cls: Column) -> Column:
    """The first eight bytes of a class digest as a little-endian signed number."""
    b = F.hex(cls)
    swapped = F.concat(*[F.substring(b, 2 * k + 1, 2) for k in range(7, -1, -1)])
    return F.conv(swapped, 16, -10).cast("long")


def joined(docs: DataFrame, n: int = N, percent: int = PERCENT, often: int = OFTEN) -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id."""
    j = Join(docs, n, percent, often)
    label = cut(j.classes.select("cls", "rep").join(j.components(), "rep", "left").select("cls", F.coalesce("component_id", "rep").alias("component_id")))
    out = j.rows.join(label, "cls", "left")
    return out.select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))


def linked(docs: DataFrame, n: int = N, percent: int = PERCENT, often: int = OFTEN) -> DataFrame:
    """One row per document: doc_id, n_shingles, class_id (the least document with an equal set), n_links (other documents at or above the threshold)."""
    j = Join(docs, n, percent, often)
    size = j.rows.where("n_shingles > 0").groupBy("cls").agg(F.count(F.lit(1)).alias("size"))
    c = cut(j.classes.join(size, "cls").select("cls", "rep", "size"))
    pairs = j.links()
    ways = pairs.unionByName(pairs.select(F.col("b").alias("a"), F.col("a").alias("b")))
    far = ways.join(c.select(F.col("rep").alias("b"), "size"), "b").groupBy(F.col("a").alias("rep")).agg(F.sum("size").alias("far"))
    c = c.join(far, "rep", "left").select("cls", "rep", (F.col("size") - 1 + F.coalesce("far", F.lit(0))).alias("n_links"))
    out = j.rows.join(c, "cls", "left")
    return out.select("doc_id", "n_shingles", F.coalesce("rep", "doc_id").alias("class_id"), F.coalesce("n_links", F.lit(0)).alias("n_links"))


def keep_one(docs: DataFrame, n: int = N, percent: int = PERCENT) -> DataFrame:
    """``docs`` with one document of each component, the one with the smallest doc_id; rows without an id stay unless they copy one that has."""
    kept = joined(docs, n, percent).where("doc_id <=> component_id").select(F.col("doc_id").alias("_kept_id")).distinct()
    return docs.join(kept, F.col("doc_id").eqNullSafe(F.col("_kept_id")), "left_semi")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return joined(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def links_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return linked(spark.read.parquet(f"{sf_dir}/documents.parquet"))


SQL = rf"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < {N} THEN [array_to_string(w, ' ')]
             ELSE list_distinct([array_to_string(w[i:i + {N - 1}], ' ') FOR i IN range(1, len(w) - {N - 2})]) END AS s FROM w),
n AS (SELECT doc_id, len(s)::BIGINT AS n FROM s),
t AS (SELECT doc_id, unnest(s) AS t FROM s),
p AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS shared FROM t x JOIN t y ON x.t = y.t AND x.doc_id < y.doc_id GROUP BY ALL),
l AS (SELECT a, b FROM p JOIN n x ON p.a = x.doc_id JOIN n y ON p.b = y.doc_id WHERE 100 * shared >= {PERCENT} * (x.n + y.n - shared)),
e AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
r AS (SELECT doc_id AS node, doc_id AS seen FROM n UNION SELECT r.node, e.b FROM r JOIN e ON r.seen = e.a)
SELECT n.doc_id, n.n AS n_shingles, min(seen) AS component_id FROM n JOIN r ON n.doc_id = r.node GROUP BY ALL
"""

LINKS_SQL = SQL.split("\ne AS")[0] + """
e AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
k AS (SELECT p.b AS doc_id, min(p.a) AS class_id FROM p JOIN n x ON p.a = x.doc_id JOIN n y ON p.b = y.doc_id WHERE shared = x.n AND shared = y.n GROUP BY ALL),
c AS (SELECT a AS doc_id, count(*) AS n_links FROM e GROUP BY ALL)
SELECT n.doc_id, n.n AS n_shingles, coalesce(class_id, n.doc_id) AS class_id, coalesce(n_links, 0)::BIGINT AS n_links FROM n LEFT JOIN k ON n.doc_id = k.doc_id LEFT JOIN c ON n.doc_id = c.doc_id
"""
