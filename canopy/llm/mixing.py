"""Mixing sources to target weights, with DataFrame functions only.

The words of a source, documents in digest order, form one stream cut into blocks of a fixed length.  An output shard
is a range of slots.  First the source counts of every shard are drawn: a multinomial draw by target weight, conditioned on its totals - the
slots of all sources are dealt over all places by one pseudorandom permutation, so a shard's counts are what drawing
without replacement gives and every source still meets its target.  The counts of earlier shards say which numbers a shard's slots have in
their source; the k-th slot of a source takes the block that the source's own permutation (another one in each epoch) puts at k, and blocks meet
their documents by block number.  A source's last slot takes only the words still missing from the front of its block.

Permutations are swap-or-not networks: any domain size, no table, no sort, one value from one number.  Keys and bits come
from MD5, which other engines also have.

Cases: null and blank texts have no words and give none; null is a source of its own, last in order; repeated rows are
separate documents, also under one doc_id, and ``mixed_rows`` emits each row's own words (rows alike but for map columns count as repeated);
a source without words has target 0; an empty table gives no rows; other columns pass by.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, MapType, StructType

from canopy.llm.common import WORD, cut, digits_for, place

WEIGHTS = (5.0, 2.0, 1.0)
CAP = 3
#: Words of a block at most; the blocks of one source are as equal as whole words allow.
BLOCK_WORDS = 128
SHARD_SLOTS = 1024
ROUNDS = 8
SEED = "mix"
CHUNK = 1024
#: Shards whose running sums are formed in one window.
SHARD_GROUP = 64
#: Slots generated by a task, and tasks at most.
TASK_SLOTS, MOST_TASKS = 32_768, 20_000


def permuted(x: str, n: str, tag: str, rounds: int = ROUNDS) -> Column:
    """The place of ``x`` in a pseudorandom permutation of 0..n-1 chosen by ``tag`` (SQL texts of the three)."""
    mate = f"pmod(cast(conv(substring(md5(concat_ws(':', {tag}, r)), 1, 15), 16, 10) as bigint) - a, {n})"
    swap = f"substring(md5(concat_ws(':', {tag}, r, greatest(a, {mate}))), 1, 1) < '8'"
    return F.expr(f"aggregate(sequence(1, {rounds}), cast({x} as bigint), (a, r) -> case when {swap} then {mate} else a end)")


def targets(sizes: DataFrame, weights: tuple[float, ...] = WEIGHTS, cap: int = CAP) -> DataFrame:
    """source, source_size → also rank, target.  One row per source, so one small window over all of them is in order.

    Sources share the whole by weight; those that would exceed ``cap`` times their size stop there.  In ascending order
    of cap / weight the first source below its cap fixes the common level of all that follow.
    """
    w = F.element_at(F.array(*[F.lit(float(x)) for x in weights]), (F.pmod(F.col("rank") - 1, F.lit(len(weights))) + 1).cast("int"))
    t = sizes.withColumn("rank", F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last()))).withColumn("weight", w)
    t = t.withColumn("most", F.col("source_size") * cap).withColumn("ratio", F.col("most") / F.col("weight"))
    by = Window.orderBy("ratio", "rank")
    all_rows = Window.partitionBy()
    spent = F.coalesce(F.sum("most").over(by.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    rest = F.sum("weight").over(by.rowsBetween(0, Window.unboundedFollowing))
    t = t.withColumn("level", (F.sum("source_size").over(all_rows) - spent) / rest)
    t = t.withColumn("common", F.max(F.when(F.col("ratio") > F.col("level"), F.col("level"))).over(all_rows))
    target = F.least(F.col("most").cast("double"), F.coalesce(F.col("common") * F.col("weight"), F.col("most").cast("double")))
    return t.select("source", "source_size", "rank", "weight", target.alias("target"))


def plan(sizes: DataFrame, weights: tuple[float, ...] = WEIGHTS, cap: int = CAP, block_words: int = BLOCK_WORDS) -> DataFrame:
    """targets() with block length, blocks, words to take, quota (slots), words of the last slot, and the first slot of each source."""
    t = targets(sizes, weights, cap)
    n_blocks = F.ceil(F.col("source_size") / block_words).cast("long")
    t = t.withColumn("n_blocks", n_blocks).withColumn("block_len", F.ceil(F.col("source_size") / F.greatest(F.lit(1), F.col("n_blocks"))).cast("long"))
    t = t.withColumn("words", F.least(F.floor(F.col("target") + 0.5).cast("long"), F.col("source_size") * cap))
    # whole epochs take every block, the last one as many as its words need
    rest = F.expr("words - (words div source_size) * source_size")
    t = t.withColumn("rest", F.when(F.col("source_size") > 0, rest).otherwise(F.lit(0)).cast("long"))
    t = t.withColumn("quota", F.expr("case when source_size > 0 then (words div source_size) * n_blocks + (rest + block_len - 1) div block_len else 0L end"))
    t = t.withColumn("last_words", F.expr("case when rest > 0 then rest - ((rest + block_len - 1) div block_len - 1) * block_len else block_len end"))
    before = Window.orderBy("rank").rowsBetween(Window.unboundedPreceding, -1)
    t = t.withColumn("first_slot", F.coalesce(F.sum("quota").over(before), F.lit(0)).cast("long"))
    return t.withColumn("n_slots", F.sum("quota").over(Window.partitionBy()))


def _tasks(plan: DataFrame) -> int:
    """A stated count of tasks for work on slots, as the rows that they come from are few."""
    total = plan.agg(F.max("n_slots")).first()[0] or 0
    return max(1, min(MOST_TASKS, total // TASK_SLOTS))


def draws(plan: DataFrame, shard_slots: int = SHARD_SLOTS) -> DataFrame:
    """The drawn counts: shard, rank, n (slots of the source in the shard)."""
    s = plan.where("quota > 0").select("rank", "quota", "first_slot", "n_slots", F.explode(F.expr(f"sequence(0L, (quota - 1) div {CHUNK * CHUNK})")).alias("big"))
    s = s.withColumn("part", F.explode(F.expr(f"sequence(big * {CHUNK}, least((quota - 1) div {CHUNK}, (big + 1) * {CHUNK} - 1))")))
    # a hot source's slots are generated by many tasks
    s = s.repartition(_tasks(plan), "rank", "part").withColumn("k", F.explode(F.expr(f"sequence(part * {CHUNK}, least(quota, (part + 1) * {CHUNK}) - 1)")))
    place_ = permuted("first_slot + k", "n_slots", f"'{SEED}', 'slots'")
    return s.select("rank", F.floor(place_ / shard_slots).cast("long").alias("shard")).groupBy("shard", "rank").agg(F.count(F.lit(1)).alias("n"))


def slots(plan: DataFrame, shard_slots: int = SHARD_SLOTS) -> DataFrame:
    """One row per output slot: shard, rank, k (its number in the source), block, words (from the front of the block), from the drawn counts."""
    d = cut(draws(plan, shard_slots)).withColumn("group", F.expr(f"shard div {SHARD_GROUP}"))
    sums = d.groupBy("rank", "group").agg(F.sum("n").alias("group_n"))
    before = Window.partitionBy("rank").orderBy("group").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.select("rank", "group", F.coalesce(F.sum("group_n").over(before), F.lit(0)).cast("long").alias("group_start"))
    inner = Window.partitionBy("rank", "group").orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    d = d.withColumn("inner_start", F.coalesce(F.sum("n").over(inner), F.lit(0)).cast("long")).join(sums, ["rank", "group"])
    d = d.join(plan.select("rank", "n_blocks", "quota", "block_len", "last_words"), "rank").repartition(_tasks(plan), "rank", "shard")
    d = d.withColumn("k", F.explode(F.expr("sequence(group_start + inner_start, group_start + inner_start + n - 1)")))
    d = d.withColumn("block", permuted("pmod(k, n_blocks)", "n_blocks", f"'{SEED}', rank, k div n_blocks"))
    return d.select("shard", "rank", "k", "block", F.expr("case when k = quota - 1 then last_words else block_len end").alias("words"))


def pieces(docs: DataFrame, weights: tuple[float, ...] = WEIGHTS, cap: int = CAP, block_words: int = BLOCK_WORDS, key: Column | None = None) -> tuple[DataFrame, DataFrame]:
    """(the plan, one row per document and block: row, block, block_word, from_word, n_words; block null for a document without words).

    block_word: where in the block the piece begins; ``key``: a column that tells rows of one doc_id apart.
    """
    dig = F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit("")))
    words = F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long").alias("size")
    sized = cut(docs.select("doc_id", F.col("source").cast("string").alias("source"), words, dig.alias("dig"), (F.lit(0).cast("long") if key is None else key).alias("key")))
    p = cut(plan(sized.groupBy("source").agg(F.sum("size").alias("source_size")), weights, cap, block_words))
    placed = place(sized, ["source"], ["doc_id", "size", "key"], F.col("size"), digits_for(sized.count()))
    about = p.select(F.col("source").alias("p_source"), "source_size", "rank", "target", "block_len")
    placed = placed.join(about, F.col("source").eqNullSafe(F.col("p_source"))).drop("p_source")
    spread = F.expr("case when size > 0 then sequence(run_start div block_len, (run_start + size - 1) div block_len) end")
    out = placed.withColumn("block", F.explode_outer(spread))
    out = out.withColumn("from_word", F.expr("greatest(run_start, block * block_len) - run_start")).withColumn("block_word", F.expr("greatest(run_start, block * block_len) - block * block_len"))
    return p, out.withColumn("n_words", F.expr("least(run_start + size, (block + 1) * block_len) - greatest(run_start, block * block_len)"))


#: Words of a piece that a slot takes: all, but for the last slot of a source.
_TAKEN = "greatest(0L, least(n_words, words - block_word))"


def mixed_sizes(docs: DataFrame, weights: tuple[float, ...] = WEIGHTS, cap: int = CAP, block_words: int = BLOCK_WORDS) -> DataFrame:
    """One row per document: doc_id, size, source_size, target, taken (words that the shards take, repeats counted)."""
    p, parts = pieces(docs, weights, cap, block_words)
    takes = slots(p).groupBy(F.col("rank").alias("t_rank"), F.col("block").alias("t_block"), "words").agg(F.count(F.lit(1)).alias("times"))
    # the size of ``takes`` can't be seen from the small plan it comes from: without the hint it would be broadcast
    met = parts.join(takes.hint("merge"), (F.col("rank") == F.col("t_rank")) & (F.col("block") == F.col("t_block")), "left")
    row = ["rank", "bkt", "row_no", "doc_id", "size", "source_size", "target"]
    taken = F.coalesce(F.sum(F.expr(_TAKEN) * F.col("times")), F.lit(0)).cast("long").alias("taken")
    return met.groupBy(*row).agg(taken).select("doc_id", "size", "source_size", "target", "taken")


def _holds_map(kind) -> bool:
    return isinstance(kind, MapType) or any(_holds_map(k) for k in ([kind.elementType] if isinstance(kind, ArrayType) else [f.dataType for f in kind.fields] if isinstance(kind, StructType) else []))


def mixed_rows(docs: DataFrame, weights: tuple[float, ...] = WEIGHTS, cap: int = CAP, block_words: int = BLOCK_WORDS, shard_slots: int = SHARD_SLOTS) -> DataFrame:
    """The mix itself: the columns of ``docs`` with the words of each piece as text, plus mix_shard and mix_slot (the slot's number in its source).

    Long texts are cut into pieces once; the pieces, not the documents, meet the slots.
    """
    own = [c for c in docs.schema.fields if not _holds_map(c.dataType)]
    same = F.xxhash64(*[F.col(f"`{c.name}`") for c in own])
    p, parts = pieces(docs, weights, cap, block_words, same)
    spans = F.array_sort(F.collect_list(F.struct("from_word", "n_words", "rank", "block", "block_word")))
    cuts = parts.where("n_words > 0").groupBy(F.col("doc_id").alias("_id"), F.col("key").alias("_same")).agg(spans.alias("_cuts"), F.countDistinct("rank", "bkt", "row_no").alias("_copies"))
    cuts = cut(cuts)
    # the caller's columns travel in one struct, so that none can clash with names used here
    whole = docs.select(F.struct("*").alias("_doc"), F.col("doc_id").alias("_doc_id"), same.alias("_key"), F.col("text").cast("string").alias("_text"))
    on = F.col("_doc_id").eqNullSafe(F.col("_id")) & (F.col("_key") == F.col("_same"))
    each = whole.join(cuts.where("_copies = 1"), on).select("_doc", "_text", "_cuts")
    if cuts.where("_copies > 1").limit(1).count():
        # rows repeated whole share their cuts: one of them emits all.  Texts move a second time, so only where there are such rows
        again = whole.join(cuts.where("_copies > 1"), on).groupBy("_id", "_same").agg(F.first(F.struct("_doc", "_text", "_cuts")).alias("r"))
        each = each.unionByName(again.select("r.*"))
    tokens = F.regexp_extract_all(F.col("_text"), F.lit(r"[^\x20\x09-\x0D]+[\x20\x09-\x0D]*"), F.lit(0))
    each = each.withColumn("_tokens", tokens).withColumn("_cut", F.explode("_cuts"))
    piece = F.slice("_tokens", (F.col("_cut.from_word") + 1).cast("int"), F.col("_cut.n_words").cast("int"))
    each = each.select("_doc", piece.alias("_piece"), F.col("_cut.rank").alias("_rank"), F.col("_cut.block").alias("_block"), F.col("_cut.n_words").alias("n_words"), F.col("_cut.block_word").alias("block_word"))
    s = slots(p, shard_slots)
    met = each.join(s.hint("merge"), (F.col("_rank") == F.col("rank")) & (F.col("_block") == F.col("block"))).where(f"{_TAKEN} > 0")
    text = F.array_join(F.slice("_piece", F.lit(1), F.expr(f"cast({_TAKEN} as int)")), "")
    changed = {"text": text, "n_chars": F.length(text).cast("long")}
    out = [changed.get(c, F.col("_doc").getField(c)).alias(c) for c in docs.columns]
    return met.select(*out, F.col("shard").alias("mix_shard"), F.col("k").alias("mix_slot"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixed_sizes(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def _duck_permuted(x: str, n: str, tag: str) -> str:
    mate = f"((('0x' || substr(md5(concat_ws(':', {tag}, r)), 1, 15))::BIGINT - a) % {n} + {n}) % {n}"
    swap = f"substr(md5(concat_ws(':', {tag}, r, greatest(a, {mate}))), 1, 1) < '8'"
    return f"list_reduce(list_prepend(({x})::BIGINT, range(1, {ROUNDS + 1})), lambda a, r: CASE WHEN {swap} THEN {mate} ELSE a END)"


SQL = rf"""
WITH d AS (SELECT doc_id, source, length(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size, md5(doc_id::VARCHAR) AS dig FROM documents),
s0 AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
s1 AS (SELECT *, row_number() OVER (ORDER BY source NULLS LAST) AS rank, source_size * {CAP} AS most FROM s0),
s2 AS (SELECT *, ([5.0, 2.0, 1.0]::DOUBLE[])[((rank - 1) % 3 + 1)::INT] AS weight FROM s1),
s3 AS (SELECT *, most / weight AS ratio, (sum(source_size) OVER () - coalesce(sum(most) OVER (ORDER BY most / weight, rank ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::DOUBLE
         / sum(weight) OVER (ORDER BY most / weight, rank ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level FROM s2),
s4 AS (SELECT *, max(CASE WHEN ratio > level THEN level END) OVER () AS common FROM s3),
s5 AS (SELECT source, source_size, rank, least(most::DOUBLE, coalesce(common * weight, most::DOUBLE)) AS target, most, ceil(source_size / {BLOCK_WORDS}.0)::BIGINT AS n_blocks FROM s4),
s6 AS (SELECT *, ceil(source_size / greatest(1, n_blocks)::DOUBLE)::BIGINT AS block_len, least(floor(target + 0.5)::BIGINT, most) AS words FROM s5),
s7 AS (SELECT *, CASE WHEN source_size > 0 THEN words % source_size ELSE 0 END AS rest FROM s6),
s8 AS (SELECT *, CASE WHEN source_size > 0 THEN (words // source_size) * n_blocks + ceil(rest / block_len::DOUBLE)::BIGINT ELSE 0 END AS quota FROM s7),
k AS (SELECT rank, n_blocks, block_len, quota, rest, unnest(range(0, quota)) AS k FROM s8),
t AS (SELECT rank, CASE WHEN k = quota - 1 AND rest % block_len > 0 THEN rest % block_len ELSE block_len END AS words,
        {_duck_permuted("k % n_blocks", "n_blocks", f"'{SEED}', rank, k // n_blocks")} AS block FROM k),
takes AS (SELECT rank, block, words, count(*) AS times FROM t GROUP BY ALL),
p AS (SELECT d.*, coalesce(sum(size) OVER (PARTITION BY source ORDER BY dig, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS run_start FROM d),
q AS (SELECT p.*, s8.source_size, s8.rank, s8.target, s8.block_len FROM p JOIN s8 ON p.source IS NOT DISTINCT FROM s8.source),
b AS (SELECT doc_id, rank, unnest(range(run_start // block_len, (run_start + size - 1) // block_len + 1)) AS block, run_start, size, block_len FROM q WHERE size > 0),
w AS (SELECT doc_id, sum(greatest(0, least(run_start + size, b.block * block_len + words) - greatest(run_start, b.block * block_len)) * times) AS taken
      FROM b JOIN takes ON b.rank = takes.rank AND b.block = takes.block GROUP BY doc_id)
SELECT q.doc_id, q.size, q.source_size, q.target, coalesce(w.taken, 0)::BIGINT AS taken FROM q LEFT JOIN w ON q.doc_id = w.doc_id
"""
