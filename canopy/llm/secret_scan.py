"""Secret scans: fixed patterns plus a randomness test battery, with DataFrame functions only.

Spans are code points, end exclusive.  A function that gives all matches gives no places, so places come from the
text between matches: gaps and matches alternate, and one running sum over their lengths finds every start.

Candidates of the method are runs of at least ``LEAST`` encoding characters outside base spans.  For each, an encoding is inferred (hex,
base 32, base 64, letters of one case; digits alone are numbers and stay out) and three tests look at its symbols: chi-squared uniformity over the alphabet,
runs, and lag-one serial correlation.  They are read twice:

* against *random symbols*: a candidate that any test puts further out than ``FAR_OUT`` deviations is not random, whatever else;
* against *ordinary text* of its encoding and length (``TEXT``): text is uneven over the alphabet, changes the kind of character seldom (letters of
  one case: goes from vowel to consonant often), and neighbours resemble (or, for vowels, oppose) each other.  Each test gives a p-value that text would
  come so near to random; the two that look at order depend on each other and count as one (the smaller, doubled), and Fisher's rule joins them with the first.

The longer a string, the smaller its p-value can be.  Benjamini-Hochberg over all candidates of the corpus sets how small it must
be; the step-up rule needs only a histogram of scores -ln p, so no ranking of candidates is ever made.

Cases: null text counts as empty; texts without matches give counts 0, the digest of the empty string and an empty span list; repeated
rows each give a row; an empty table gives no rows; other columns are ignored; texts are scanned whole.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from canopy.llm.common import cut

# The base patterns and their least lengths.
ASSIGN = r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]{24,}"
ASSIGN_LEAST, ACCESS_LEAST = 6, 20
KINDS = ("assign", "access", "hex", "random")

LEAST = 20
CANDIDATE = rf"[A-Za-z0-9+/_-]{{{LEAST},}}={{0,2}}"
ALPHABETS = {"hex": "0123456789abcdef", "base32": "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567", "base64": "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/", "lower": "abcdefghijklmnopqrstuvwxyz", "upper": "ABCDEFGHIJKLMNOPQRSTUVWXYZ"}
#: A candidate passes the battery when no test is further out than this many standard deviations.
FAR_OUT = 4.0
# Fixed values, the text that each encoding might be instead: chance that two symbols are equal, chance that the kind changes from one place to
# the next, serial correlation of the kind.  The kinds of letters of one case are vowel and consonant.
TEXT = {"hex": (0.2, 0.08, 0.4), "base32": (0.065, 0.08, 0.4), "base64": (0.065, 0.08, 0.4), "lower": (0.065, 0.55, -0.3), "upper": (0.065, 0.55, -0.3)}
FALSE_DISCOVERIES = 0.05
LN2 = math.log(2)
BIN, BINS = 0.05, 80_000
BLOCK = 256
#: Code points of a cell in which candidates and base spans meet.
CELL = 64


def _sums(a: Column) -> Column:
    """0 and the running sums of a short array."""
    return F.aggregate(a, F.array(F.lit(0).cast("long")), lambda s, x: F.array_append(s, F.element_at(s, -1) + x))


def running_starts(df: DataFrame, lengths: str, out: str) -> DataFrame:
    """Exclusive running sums of an array column, in blocks so that cost stays near linear in its length."""
    blocks = F.when(F.size(lengths) > 0, F.transform(F.expr(f"sequence(0, (size({lengths}) - 1) div {BLOCK})"), lambda b: F.slice(lengths, b * BLOCK + 1, BLOCK)))
    df = df.withColumn("_pre", F.transform(blocks, _sums))
    df = df.withColumn("_base", _sums(F.transform("_pre", lambda p: F.element_at(p, -1))))
    each = F.flatten(F.transform("_pre", lambda p, i: F.transform(F.slice(p, 1, F.size(p) - 1), lambda x: x + F.get("_base", i))))
    return df.withColumn(out, F.coalesce(each, F.expr("array(0L)"))).drop("_pre", "_base")


def matches(df: DataFrame, pattern: str, name: str, group: int = 0) -> DataFrame:
    """Add ``name``: array of struct(s, e, v) for all leftmost non-overlapping matches; v: the text of ``group``."""
    df = df.withColumn("_m", F.regexp_extract_all("text", F.lit(pattern), F.lit(0)))
    df = df.withColumn("_v", F.regexp_extract_all("text", F.lit(pattern), F.lit(group)) if group else F.col("_m"))
    gaps = F.when(F.size("_m") > 0, F.split("text", pattern, -1)).otherwise(F.expr("cast(array() as array<string>)"))
    steps = F.zip_with(F.slice(gaps, 1, F.size("_m")), "_m", lambda g, m: F.struct(F.length(g).cast("long").alias("g"), F.length(m).cast("long").alias("m")))
    df = df.withColumn("_steps", F.when(F.size("_m") > 0, steps).otherwise(F.expr("cast(array() as array<struct<g:bigint,m:bigint>>)")))
    df = df.withColumn("_len", F.transform("_steps", lambda x: x["g"] + x["m"]))
    df = running_starts(df, "_len", "_at")
    span = F.transform("_steps", lambda x, i: F.struct((F.get("_at", i) + x["g"]).alias("s"), (F.get("_at", i) + x["g"] + x["m"]).alias("e"), F.get("_v", i).alias("v")))
    return df.withColumn(name, span).drop("_m", "_v", "_steps", "_len", "_at")


def _sum(a: Column) -> Column:
    return F.aggregate(a, F.lit(0.0), lambda s, x: s + x.cast("double"))


def _by_encoding(values: dict) -> Column:
    first, *rest = values.items()
    out = F.when(F.col("encoding") == first[0], F.lit(first[1]))
    for k, v in rest:
        out = out.when(F.col("encoding") == k, F.lit(v))
    return out


def _out(z: Column) -> Column:
    """-ln of (a bound of) the normal tail beyond z deviations, 0 on the wrong side."""
    return F.when(z > 0, z * z / 2 + LN2).otherwise(0.0)


def scored(c: DataFrame) -> DataFrame:
    """Candidates (column v) with encoding, the three statistics against random symbols, -ln p of each against text, and the joint score."""
    plain = F.regexp_replace("v", "=+$", "")
    kind = F.when(plain.rlike("^[0-9]+$"), "digits").when(plain.rlike("^([0-9a-f]+|[0-9A-F]+)$") & plain.rlike("[0-9]") & plain.rlike("[A-Fa-f]"), "hex")
    kind = kind.when(plain.rlike("^[a-z]+$"), "lower").when(plain.rlike("^[A-Z]+$"), "upper").when(plain.rlike("^[A-Z2-7]+$"), "base32").otherwise("base64")
    c = c.withColumn("encoding", kind)
    plain = F.when(F.col("encoding") == "hex", F.lower(plain)).otherwise(F.translate(plain, "-_", "+/"))
    c = c.withColumn("plain", plain).where("encoding <> 'digits'").withColumn("letters", _by_encoding(ALPHABETS)).withColumn("k", F.length("letters").cast("double"))
    c = c.withColumn("x", F.transform(F.filter(F.split("plain", ""), lambda ch: ch != ""), lambda ch: F.instr(F.col("letters"), ch) - 1)).withColumn("n", F.size("x").cast("double"))
    # chi-squared uniformity
    squares = F.aggregate(F.array_distinct("x"), F.lit(0.0), lambda s, u: s + F.pow(F.size(F.filter("x", lambda y: y == u)).cast("double"), 2))
    c = c.withColumn("chi2", F.col("k") / F.col("n") * squares - F.col("n"))
    spread = 2 * (F.col("k") - 1) * (F.col("n") - 1) / F.col("n")
    c = c.withColumn("z_chi2", (F.col("chi2") - (F.col("k") - 1)) / F.sqrt(spread))
    # runs above and below the middle of the alphabet
    c = c.withColumn("up", F.transform("x", lambda y: (y * 2 >= F.col("k")).cast("int")))
    c = c.withColumn("n1", _sum(F.col("up"))).withColumn("n2", F.col("n") - F.col("n1"))
    pairs = lambda a: F.zip_with(F.slice(a, 1, F.size("x") - 1), F.slice(a, 2, F.size("x") - 1), lambda p, q: F.struct(p.alias("p"), q.alias("q")))
    changes = lambda a: _sum(F.transform(pairs(a), lambda z: (z["p"] != z["q"]).cast("int")))
    c = c.withColumn("n_runs", 1 + changes("up"))
    both = 2 * F.col("n1") * F.col("n2")
    var = both * (both - F.col("n")) / (F.col("n") * F.col("n") * (F.col("n") - 1))
    c = c.withColumn("z_runs", F.when(var > 0, (F.col("n_runs") - both / F.col("n") - 1) / F.sqrt(var)).otherwise(99.0))

    def serial(a: str) -> Column:
        """Lag-one correlation; null where nothing varies."""
        mean = _sum(F.col(a)) / F.col("n")
        total = _sum(F.transform(a, lambda y: F.pow(y - F.col(f"{a}_mean"), 2)))
        joint = _sum(F.transform(pairs(a), lambda z: (z["p"] - F.col(f"{a}_mean")) * (z["q"] - F.col(f"{a}_mean"))))
        nonlocal c
        c = c.withColumn(f"{a}_mean", mean).withColumn(f"{a}_total", total)
        return F.when(F.col(f"{a}_total") > 0, joint / F.col(f"{a}_total"))

    r = serial("x")
    c = c.withColumn("z_serial", F.coalesce((r + 1 / F.col("n")) * F.sqrt("n"), F.lit(99.0)))
    # against text
    c = c.withColumn("same", _by_encoding({e: t[0] for e, t in TEXT.items()})).withColumn("change", _by_encoding({e: t[1] for e, t in TEXT.items()})).withColumn("alike", _by_encoding({e: t[2] for e, t in TEXT.items()}))
    one_case = F.col("encoding").isin("lower", "upper")
    kinds = lambda ch: F.when(one_case, ch.rlike("[aeiouyAEIOUY]").cast("int")).otherwise(F.when(ch.rlike("[a-z]"), 0).when(ch.rlike("[A-Z]"), 1).when(ch.rlike("[0-9]"), 2).otherwise(3))
    c = c.withColumn("kinds", F.transform(F.filter(F.split("plain", ""), lambda ch: ch != ""), kinds))
    c = c.withColumn("kind", F.transform("kinds", lambda q: F.when(one_case, q).otherwise((q == F.element_at("kinds", 1)).cast("int"))))
    uneven = (F.col("n") - 1) * (F.col("k") * F.col("same") - 1)
    c = c.withColumn("p_chi2", _out((F.col("k") - 1 + uneven - F.col("chi2")) / F.sqrt(spread + 4 * uneven)))
    c = c.withColumn("rate", F.greatest(F.lit(1e-9), F.least(F.lit(1 - 1e-9), changes("kinds") / (F.col("n") - 1))))
    gain = F.col("rate") * F.log(F.col("rate") / F.col("change")) + (1 - F.col("rate")) * F.log((1 - F.col("rate")) / (1 - F.col("change")))
    nearer = F.when(one_case, F.col("rate") < F.col("change")).otherwise(F.col("rate") > F.col("change"))
    c = c.withColumn("p_runs", F.when(nearer, (F.col("n") - 1) * gain).otherwise(0.0))
    r = serial("kind")
    apart = (F.atanh("alike") - F.atanh(F.greatest(F.lit(-0.999), F.least(F.lit(0.999), r)))) * F.sqrt(F.col("n") - 3)
    c = c.withColumn("p_serial", F.coalesce(_out(F.when(one_case, -apart).otherwise(apart)), F.lit(0.0)))
    total = F.col("p_chi2") + F.greatest(F.lit(0.0), F.greatest("p_runs", "p_serial") - LN2)
    c = c.withColumn("score", F.greatest(F.lit(0.0), total - F.log1p(total)))
    return c.withColumn("random", (F.abs("z_chi2") <= FAR_OUT) & (F.abs("z_runs") <= FAR_OUT) & (F.abs("z_serial") <= FAR_OUT))


def least_score(candidates: DataFrame, q: float = FALSE_DISCOVERIES) -> float:
    """Benjamini-Hochberg: the least score -ln p that is a discovery at rate q (infinite if none).  Only a histogram is gathered."""
    b = F.least(F.floor(F.col("score") / BIN), F.lit(BINS))
    rows = candidates.groupBy(b.alias("bin")).agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("random").cast("long")).alias("hits")).collect()
    total, seen, best = sum(r["n"] for r in rows), 0, math.inf
    for r in sorted(rows, key=lambda r: -r["bin"]):
        seen += r["hits"]
        if seen and -r["bin"] * BIN <= math.log(q * seen / total):
            best = r["bin"] * BIN
    return best


def secrets(docs: DataFrame, q: float = FALSE_DISCOVERIES) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans."""
    d = docs.select("doc_id", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"), F.expr("uuid()").alias("row"))
    d = matches(d, ASSIGN, "assign", 2)
    d = matches(d, ACCESS, "access")
    d = matches(d, HEX, "hex")
    d = matches(d, CANDIDATE, "candidates")
    d = d.withColumn("assign", F.filter("assign", lambda x: F.length(x["v"]) >= ASSIGN_LEAST)).withColumn("access", F.filter("access", lambda x: F.length(x["v"]) >= ACCESS_LEAST))
    tag = lambda a, k: F.transform(a, lambda x: F.struct(x["s"].alias("s"), F.lit(k).alias("k"), x["e"].alias("e")))
    base = F.array_sort(F.concat(tag("assign", 0), tag("access", 1), tag("hex", 2)))
    d = d.withColumn("base", base)
    d = cut(d.select("row", "doc_id", *[F.size(k).cast("long").alias(f"n_{k}") for k in KINDS[:3]], "base", "candidates"))
    c = d.select("row", F.explode("candidates").alias("c")).select("row", F.col("c.s").alias("s"), F.col("c.e").alias("e"), F.col("c.v").alias("v"))
    # candidates that overlap no base span: both are dealt over cells of the text, so a text with very many of each costs no more than its length
    cells = F.explode(F.expr(f"sequence(s div {CELL}, (e - 1) div {CELL})")).alias("cell")
    b = d.select("row", F.explode("base").alias("b")).select("row", F.col("b.s").alias("s"), F.col("b.e").alias("e")).select("row", F.col("s").alias("bs"), F.col("e").alias("be"), cells)
    over = c.select("row", "s", "e", cells).join(b, ["row", "cell"]).where("bs < e and s < be").select("row", "s").distinct()
    c = scored(c.join(over, ["row", "s"], "left_anti"))
    c = cut(c.select("row", "s", "e", "score", "random"))
    least = least_score(c, q)
    hit = c.where(F.col("random") & (F.col("score") >= least)) if math.isfinite(least) else c.where("false")
    more = hit.groupBy("row").agg(F.collect_list(F.struct("s", F.lit(3).alias("k"), "e")).alias("more"))
    out = d.drop("candidates").join(more, "row", "left")
    say = lambda a: F.array_join(F.transform(a, lambda x: F.concat_ws(":", F.get(F.array(*map(F.lit, KINDS)), x["k"]), x["s"], x["e"])), ",")
    every = F.array_sort(F.concat("base", F.coalesce("more", F.expr("cast(array() as array<struct<s:bigint,k:int,e:bigint>>)"))))
    return out.select("doc_id", "n_assign", "n_access", "n_hex", F.sha2(say(F.col("base")), 256).alias("base_sha256"), say(every).alias("spans"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets(spark.read.parquet(f"{sf_dir}/documents.parquet"))
