"""Sharding by extendible hashing (operator 7), in DataFrame functions only.

A document hashes to 60 bits of md5 of its id. The directory starts with one bucket; only buckets above the
byte limit split on one more bit, until each fits. Bytes are summed once per prefix of `deep` bits (the depth that
an even spread would need, and a margin); the split decisions then run on those sums, a table whose size follows
the number of shards, not of documents. A cell that is still too large at `deep` bits is split on further by
sums over its own documents, so depth has no limit but the hash.

A single document above the limit, or rows that share an id and so a hash, cannot be split: they end in a bucket of
their own at full depth, marked oversize.

Edge cases: null ids hash as the empty text; null texts weigh 0 bytes; an empty table gives no shards; repeated rows
go to the same shard; further columns stay in place.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import row, table

LIMIT_BYTES = 1 << 20
BITS = 60
SPREAD = 4  # bits beyond an even spread
BROADCAST_ROWS = 200_000


def _hash(df: DataFrame) -> DataFrame:
    """_h: the first 60 bits of md5 of the id, as BIGINT."""
    return df.withColumn("_h", F.conv(F.substring(F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")), 1, 15), 16, 10).cast("long"))


def _leaves(cells: DataFrame, low: int, high: int, limit: int) -> DataFrame:
    """For each cell (prefix of `high` bits) the least depth from `low` whose prefix fits; null if none does."""
    depth = F.lit(None).cast("int")
    for d in range(high, low - 1, -1):
        cells = cells.withColumn(f"_b{d}", F.sum("bytes").over(Window.partitionBy(F.shiftright("cell", high - d)))) if d < high else cells.withColumn(f"_b{d}", F.col("bytes"))
        depth = F.when(F.col(f"_b{d}") <= limit, F.lit(d)).otherwise(depth)
    return cells.select("cell", depth.alias("depth"))


def directory(docs: DataFrame, limit: int = LIMIT_BYTES) -> tuple[DataFrame, int]:
    """(cell, depth) for every cell in use, and the bits in a cell."""
    hashed = _hash(docs).select("_h", F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("bytes"))
    total = hashed.agg(F.sum("bytes")).first()[0] or 0
    deep = min(BITS, max(1, math.ceil(math.log2(max(1, total / limit)))) + SPREAD)
    cells = hashed.groupBy(F.shiftright("_h", BITS - deep).alias("cell")).agg(F.sum("bytes").alias("bytes"))
    return _leaves(cells, 0, deep, limit), deep


def shard(docs: DataFrame, limit: int = LIMIT_BYTES) -> DataFrame:
    """docs and shard_depth INT, shard_id STRING (the hash prefix in binary), shard_oversize BOOLEAN."""
    cells, deep = directory(docs, limit)
    few = cells.count() <= BROADCAST_ROWS
    own = docs.select(row(docs).alias("_row"), "doc_id", "text")  # names of further columns cannot meet ours
    keyed = _hash(own).withColumn("cell", F.shiftright("_h", BITS - deep))
    placed = keyed.join(F.broadcast(cells) if few else cells, "cell")
    # cells above the limit even at `deep` bits: their documents alone are ordered and split on by running prefix sums
    fine = placed.where("depth is null").select("_h", F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("bytes")).groupBy(F.col("_h").alias("cell")).agg(F.sum("bytes").alias("bytes"))
    rest = _deeper(fine, deep, limit)
    out = placed.join(rest, "_h", "left").withColumn("shard_depth", F.coalesce("depth", "deeper", F.lit(BITS)))
    bits = F.lpad(F.conv(F.shiftright("_h", 0).cast("string"), 10, 2), BITS, "0")
    return out.select("_row.*", "shard_depth", F.substring(bits, F.lit(1), F.col("shard_depth")).alias("shard_id"), (F.col("depth").isNull() & F.col("deeper").isNull()).alias("shard_oversize"))


def _deeper(fine: DataFrame, deep: int, limit: int) -> DataFrame:
    """_h -> the least depth beyond `deep` whose prefix fits, for the hashes of oversized cells; one exploded aggregate."""
    levels = fine.select(F.col("cell").alias("_h"), "bytes", F.explode(F.sequence(F.lit(deep + 1), F.lit(BITS))).alias("d"))
    levels = levels.withColumn("prefix", F.expr(f"shiftright(_h, cast({BITS} - d as int))"))
    fits = levels.groupBy("d", "prefix").agg(F.sum("bytes").alias("b")).where(F.col("b") <= limit)
    return levels.join(fits, ["d", "prefix"]).groupBy("_h").agg(F.min("d").cast("int").alias("deeper"))


def op7_extendible_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return shard(docs).select("doc_id", F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("n_bytes"), "shard_depth", "shard_id", "shard_oversize")


OP7_SQL = f"""
WITH docs AS (
  SELECT doc_id, coalesce(octet_length(encode(text)), 0)::BIGINT AS n_bytes,
         ('0x' || substr(md5(coalesce(doc_id::VARCHAR, '')), 1, 15))::BIGINT AS h
  FROM documents),
levels AS (
  SELECT d, (h >> ({BITS} - d)) AS prefix, sum(n_bytes) AS b
  FROM docs, range(0, {BITS} + 1) AS t(d) GROUP BY 1, 2),
placed AS (
  SELECT docs.doc_id, docs.n_bytes, docs.h, min(l.d) AS depth
  FROM docs LEFT JOIN levels l ON l.b <= {LIMIT_BYTES} AND l.prefix = (docs.h >> ({BITS} - l.d))
  GROUP BY docs.doc_id, docs.n_bytes, docs.h)
SELECT doc_id, n_bytes, coalesce(depth, {BITS})::INTEGER AS shard_depth,
       substr(lpad(bin(h), {BITS}, '0'), 1, coalesce(depth, {BITS})) AS shard_id, depth IS NULL AS shard_oversize
FROM placed
"""
