"""Tables, text triples, generated forests and the versioned store."""

from __future__ import annotations

import json
import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import KEY


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def to_triples(df: DataFrame, s, p: str, o) -> DataFrame:
    """One triple per row, from two columns or expressions."""
    return df.select(F.expr(s).alias("s"), F.lit(p).alias("p"), F.expr(o).alias("o")).dropna()


def unpivot(df: DataFrame, key: str, columns: list[str]) -> DataFrame:
    """One triple per row and column."""
    text = df.select(F.expr(key).alias("s"), *(F.col(c).cast("string").alias(c) for c in columns))
    return text.unpivot("s", columns, "p", "o").dropna()


def pivot(triples: DataFrame, properties: list[str]) -> DataFrame:
    return triples.groupBy("s").pivot("p", properties).agg(F.max("o"))


def write_ntriples(triples: DataFrame, path: str) -> None:
    quoted = lambda c: F.concat(F.lit("<"), F.regexp_replace(c, r"([\\<>])", r"\\$1"), F.lit(">"))
    triples.select(F.concat_ws(" ", *(quoted(k) for k in KEY), F.lit("."))).write.mode("overwrite").text(path)


def read_ntriples(spark: SparkSession, path: str) -> DataFrame:
    part = r"<((?:[^\\<>]|\\.)*)>"
    line = rf"^{part} {part} {part} \.$"
    back = lambda i: F.regexp_replace(F.regexp_extract("value", line, i), r"\\(.)", "$1")
    return spark.read.text(path).where(F.col("value").rlike(line)).select(*(back(i + 1).alias(k) for i, k in enumerate(KEY)))


def roundtrip(df: DataFrame, fmt: str, path: str) -> DataFrame:
    """Through CSV or JSON files with an explicit schema."""
    df.write.mode("overwrite").format(fmt).save(path)
    return df.sparkSession.read.schema(df.schema).format(fmt).load(path)


def forest(spark: SparkSession, trees: int, depth: int, fanout: int) -> DataFrame:
    """Edges child isIn parent of complete trees; node 0 of a tree is its root, the children of i are i*fanout+1 ..."""
    nodes = sum(fanout**d for d in range(depth + 1))
    ids = spark.range(trees * nodes).select(F.expr(f"id div {nodes}").alias("t"), F.expr(f"id % {nodes}").alias("n")).where("n > 0")
    name = lambda n: F.concat(F.lit("T"), F.col("t").cast("string"), F.lit("."), F.expr(n).cast("string"))
    return ids.select(name("n").alias("s"), F.lit("isIn").alias("p"), name(f"(n - 1) div {fanout}").alias("o"))


class MaterializationStore:
    """Versioned parquet: facts by property and expiry bucket, a log of changes, a manifest that is written last.

    Loading prunes buckets below `now` by directory; a tick at or below the manifest's is not applied again.
    """

    def __init__(self, spark: SparkSession, path: str, bucket: int = 8):
        self.spark, self.path, self.bucket = spark, path, bucket
        fs = spark._jvm.org.apache.hadoop.fs
        self._path = lambda p: fs.Path(f"{path}/{p}")
        self._fs = fs.Path(path).getFileSystem(spark._jsc.hadoopConfiguration())

    def manifest(self) -> dict:
        if not self._fs.exists(self._path("manifest")):
            return {"version": 0, "tick": None}
        return json.loads("".join(r[0] for r in self.spark.read.text(f"{self.path}/manifest").collect()))

    def apply(self, state: DataFrame, changes: DataFrame, tick: int) -> bool:
        now = self.manifest()
        if now["tick"] is not None and tick <= now["tick"]:
            return False
        version = now["version"] + 1
        bucketed = state.withColumn("bucket", F.when(F.col("expires") < (1 << 62), F.expr(f"expires div {self.bucket}")).otherwise(F.lit(1 << 62)))
        bucketed.write.mode("overwrite").partitionBy("p", "bucket").parquet(f"{self.path}/facts/version={version}")
        changes.write.mode("overwrite").parquet(f"{self.path}/changes/at={tick}")
        text = json.dumps({"version": version, "tick": tick, "bucket": self.bucket})
        self.spark.createDataFrame([(text,)], "value string").coalesce(1).write.mode("overwrite").text(f"{self.path}/manifest.new")
        self._fs.delete(self._path("manifest"), True)
        self._fs.rename(self._path("manifest.new"), self._path("manifest"))
        if version > 1:
            self._fs.delete(self._path(f"facts/version={version - 1}"), True)
        return True

    def load(self, now: int) -> DataFrame:
        m = self.manifest()
        facts = self.spark.read.schema("s string, o string, expires bigint, p string, bucket bigint").parquet(f"{self.path}/facts/version={m['version']}")
        return facts.where((F.col("bucket") >= now // self.bucket) & (F.col("expires") >= now)).select(*KEY, "expires")

    def history(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/changes").drop("at")


def suffix_of(host: str) -> str:
    return re.sub(r"^[^.]*\.", "", host)
