"""Document fingerprints by consistent weighted sampling (operator 1), in DataFrame functions only.

Every distinct word of a text is a term, its count the weight. For sample k a term draws r and c from
Gamma(2, 1) and b from [0, 1), all functions of (word, k); t = floor(ln w / r + b) quantises the weight and
ln a = ln c - r (t - b + 1) is its race time. The term with the least time wins and (word, t) is the sample.
Two texts draw the same sample with the probability of their generalised Jaccard similarity,
sum of min weights / sum of max weights. A fingerprint is the 64 samples, 16 bits each, as hexadecimal digits.

Layout: rows are dealt into ranges of (doc_id, hash of the text), about RANGE_ROWS rows each and at most MAX_RANGES; the bounds
come from a bounded sample of those pairs, so ids in clusters, and rows that share an id or have none, spread too. Each
range also gets one guest row, the row that its first document needs as its neighbour: found by a broadcast of
one key per range. So neighbour lookup, counting and sampling all run inside a range and the texts are shuffled once. A race
is a minimum over BIGINTs (time above, sample below): a hash aggregate.

Edge cases: a null or empty text has one term, the empty word; white space around words does not count; letters
count without case; equal texts have equal fingerprints whatever their ids. Rows may repeat; rows with equal id are ordered
by the hash of their text; doc_id may be null (it sorts first); an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

import bisect
import math

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import table

SAMPLES, GROUP = 64, 8
LEVELS = 1 << 12
RANGE_ROWS, MAX_RANGES = 2048, 1 << 16


def _gamma_quantiles(p: np.ndarray) -> np.ndarray:
    """Quantiles of Gamma(2, 1), whose distribution function is 1 - exp(-x) (1 + x)."""
    low, high = np.zeros(len(p)), np.full(len(p), 60.0)
    for _ in range(90):
        x = (low + high) / 2
        below = -np.expm1(-x) - x * np.exp(-x) < p
        low, high = np.where(below, x, low), np.where(below, high, x)
    return x


def _literal(values: np.ndarray) -> Column:
    """An ARRAY<DOUBLE> that folds to one literal."""
    return F.split(F.lit(",".join(f"{v:.7f}" for v in values)), ",").cast("array<double>")


def _tables() -> tuple[Column, Column, Column]:
    """r by level; ln c by level; and ln c in the lowest level, which is cut into LEVELS more: the least times win races."""
    middle = (np.arange(LEVELS) + 0.5) / LEVELS
    return _literal(_gamma_quantiles(middle)), _literal(np.log(_gamma_quantiles(middle))), _literal(np.log(_gamma_quantiles(middle / LEVELS)))


def race(bits: Column, log_weight: Column, tables: tuple[Column, Column, Column]) -> Column:
    """BIGINT whose minimum over the terms of a text is a sample: race time above, 16 bits of the sample below.

    bits: a 64-bit hash of (term, k), cut into r (12 bits, a level of Gamma(2, 1)), c (12, and 12 more in the lowest level),
    b (12) and the sample's name (16).
    """
    cut = lambda at: F.shiftrightunsigned(bits, at).bitwiseAND(F.lit(LEVELS - 1)).cast("int")
    r = F.get(tables[0], cut(0))
    log_c = F.when(cut(12) == 0, F.get(tables[2], cut(24))).otherwise(F.get(tables[1], cut(12)))
    b = (cut(36) + 0.5) * (1.0 / LEVELS)
    t = F.floor(log_weight / r + b)
    time = log_c - r * (t - b + 1.0)
    sample = F.shiftrightunsigned(bits, 48).bitwiseXOR((t * 40503).bitwiseAND(F.lit(0xFFFF)))
    return F.shiftleft(((time + 128.0) * float(1 << 39)).cast("long"), 16).bitwiseOR(sample)


def signatures(df: DataFrame, keys: list[str], texts: list[str]) -> DataFrame:
    """keys -> one ARRAY<INT> of samples for each of two text columns, one row per key.

    A term with the same weight in both texts runs its races once for both. Hash aggregates only; if df is dealt by
    some of the keys, nothing is shuffled.
    """
    tables = _tables()
    split = lambda c: F.split(F.lower(F.trim(F.regexp_replace(c, r"[\s]+", " "))), " ")
    sides = df.select(*keys, F.explode(F.array(*(F.struct(F.lit(i).alias("e"), F.col(c).alias("t")) for i, c in enumerate(texts)))).alias("_x"))
    counts = (
        sides.select(*keys, F.col("_x.e").alias("_e"), F.explode(split(F.col("_x.t"))).alias("_w"))
        .groupBy(*keys, F.xxhash64("_w").alias("_h"))
        .agg(F.count(F.when(F.col("_e") == 0, 1)).alias("_n0"), F.count(F.when(F.col("_e") == 1, 1)).alias("_n1"))
    )
    same = F.col("_n0") == F.col("_n1")
    part = lambda n, a, b: F.struct(n.cast("double").alias("n"), F.lit(a).alias("a"), F.lit(b).alias("b"))
    terms = counts.select(*keys, "_h", F.explode(F.when(same, F.array(part(F.col("_n0"), True, True))).otherwise(F.array(part(F.col("_n0"), True, False), part(F.col("_n1"), False, True)))).alias("_y"))
    terms = terms.where("_y.n > 0").select(*keys, "_h", F.log("_y.n").alias("_lw"), F.col("_y.a").alias("_a"), F.col("_y.b").alias("_b"))
    dealt = terms.select(*keys, "_h", "_lw", "_a", "_b", F.explode(F.array(*(F.lit(i) for i in range(SAMPLES // GROUP)))).alias("_g"))
    hashed = dealt.select(*keys, "_lw", "_a", "_b", "_g", *(F.xxhash64("_h", F.col("_g") * GROUP + i).alias(f"_k{i}") for i in range(GROUP)))
    raced = hashed.select(*keys, "_a", "_b", "_g", *(race(F.col(f"_k{i}"), F.col("_lw"), tables).alias(f"_m{i}") for i in range(GROUP)))
    mins = raced.groupBy(*keys, "_g").agg(*(F.min(F.when(F.col(w), F.col(f"_m{i}"))).alias(f"{w}{i}") for w in ("_a", "_b") for i in range(GROUP)))
    side = lambda w: F.array(*(F.col(f"{w}{i}").bitwiseAND(F.lit(0xFFFF)).cast("int") for i in range(GROUP)))
    whole = mins.select(*keys, F.struct("_g", side("_a").alias("s0"), side("_b").alias("s1")).alias("_p")).groupBy(*keys).agg(F.array_sort(F.collect_list("_p")).alias("_p"))
    return whole.select(*keys, *(F.flatten(F.col(f"_p.s{i}")).alias(f"sig{i}") for i in range(2)))


def digits(sig: Column) -> Column:
    return F.array_join(F.transform(sig, lambda v: F.lpad(F.hex(v), 4, "0")), "")


def likeness(a: Column, b: Column) -> Column:
    """Share of equal samples: the estimate of generalised Jaccard similarity."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: F.when(x == y, 1.0).otherwise(0.0)), F.lit(0.0), lambda s, v: s + v) / SAMPLES


def _order() -> Column:
    """(doc_id, hash of the text) as a string that sorts like the pair; rows without an id first."""
    digits_ = lambda c: F.lpad(F.hex(c.bitwiseXOR(F.lit(-(1 << 63)))), 16, "0")
    return F.concat(F.when(F.col("doc_id").isNull(), "0").otherwise(F.concat(F.lit("1"), digits_(F.col("doc_id").cast("long")))), digits_(F.xxhash64("text")))


def _range_of(bounds: list[str]) -> Column:
    """The number of bounds up to `_o`, by two steps of about the square root of their number."""
    if not bounds:
        return F.lit(0)
    step = math.isqrt(len(bounds)) + 1
    blocks = [bounds[i : i + step] for i in range(0, len(bounds), step)]
    array = lambda xs: F.split(F.lit(",".join(xs)), ",")
    upto = lambda xs: F.size(F.filter(xs, lambda x: x <= F.col("_o")))
    block = upto(array([b[0] for b in blocks]))
    inner = F.split(F.get(F.split(F.lit(";".join(",".join(b) for b in blocks)), ";"), block - 1), ",")
    return F.when(block == 0, 0).otherwise((block - 1) * step + upto(inner))


def with_neighbour(docs: DataFrame, rows: int = RANGE_ROWS) -> DataFrame:
    """_range, _row, doc_id, _text, _next (text of the next row by descending doc_id), _guest; dealt by _range.

    The driver sees a bounded sample of keys and one key per range; the ring closes at the ends.
    """
    docs = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).withColumn("_o", _order())
    n = docs.count()
    parts = min(MAX_RANGES, -(-n // rows))
    bounds: list[str] = []
    if parts > 1:
        of = max(1, n // (16 * parts))
        sample = sorted(r[0] for r in docs.select("_o").where(F.pmod(F.xxhash64("_o"), F.lit(of)) == 0).distinct().collect())
        bounds = sorted({sample[i * len(sample) // parts] for i in range(1, parts)}) if sample else []
    ends = [r[0] for r in docs.groupBy(_range_of(bounds).alias("_range")).agg(F.max("_o")).select("max(_o)").collect()]
    ends.sort()
    numbers = [bisect.bisect_right(bounds, e) for e in ends]
    after = list(zip(ends, numbers[1:] + numbers[:1]))  # the last row of a range is the guest of the next one in use
    spark = docs.sparkSession
    guests = docs.join(F.broadcast(spark.createDataFrame(after, "_o string, _range int")), "_o").groupBy("_range").agg(F.min(F.struct("_o", "doc_id", "text")).alias("_m")).select("_range", "_m.*")
    columns = lambda df, guest: df.select(F.coalesce("_range", F.lit(0)).alias("_range"), "_o", "doc_id", "text", F.lit(guest).alias("_guest"))
    both = columns(docs.withColumn("_range", _range_of(bounds)), False).unionByName(columns(guests, True)).repartition("_range")
    # every column takes part in the order, so whoever reads this reads the same exchange
    order = Window.partitionBy("_range").orderBy(F.desc("_guest"), "_o", "doc_id")
    return both.select("_range", F.row_number().over(order).alias("_row"), "doc_id", F.col("text").alias("_text"), F.lag("text").over(order).alias("_next"), "_guest")


def fingerprint_documents(docs: DataFrame, rows: int = RANGE_ROWS) -> DataFrame:
    """doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next."""
    near = with_neighbour(docs, rows)
    n = F.length("_text")
    cut = F.floor(n / 3).cast("int")
    edited = F.concat(F.substr("_text", F.lit(1), n - cut), F.substr(F.coalesce("_next", F.lit("")), F.lit(1), cut))
    near = near.select("_range", "_row", "doc_id", "_guest", n.cast("long").alias("n_chars"), "_text", edited.alias("_edited"))
    keys = ["_range", "_row"]  # narrow keys: a row per term carries two numbers, the digests join afterwards
    wide = signatures(near.select(*keys, "_text", "_edited"), keys, ["_text", "_edited"])
    wide = wide.withColumn("next", F.lag("sig0").over(Window.partitionBy("_range").orderBy("_row")))
    told = near.select(*keys, "doc_id", "n_chars", F.sha2("_edited", 256).alias("edited_sha256"), "_guest")  # no filter yet: both sides read one exchange
    follows = told.join(wide, keys).where("not _guest")
    return follows.select(
        "doc_id", "n_chars", "edited_sha256", digits(F.col("sig0")).alias("fingerprint"), digits(F.col("sig1")).alias("edited_fingerprint"), likeness(F.col("sig0"), F.col("sig1")).alias("near_edited"), likeness(F.col("sig0"), F.col("next")).alias("near_next")
    )


def op1_document_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprint_documents(table(spark, sf_dir, "documents"))
