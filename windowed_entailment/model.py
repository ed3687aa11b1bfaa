"""Schemas and constants of triples, tagged facts and changes."""

from __future__ import annotations

import gc
import os
import tempfile
import uuid
from contextlib import contextmanager
from contextvars import ContextVar
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

FOREVER = 9223372036854775807
TRIPLE = "s string, p string, o string"
TAGGED_FACT = f"{TRIPLE}, expires bigint"
KEY = ["s", "p", "o"]
FACT = [*KEY, "expires"]


_SCRATCH: ContextVar[list | None] = ContextVar("scratch", default=None)


@contextmanager
def scratch():
    """Tables stored within, by this thread, are deleted at the end."""
    made: list[DataFrame] = []
    token = _SCRATCH.set(made)
    try:
        yield
    finally:
        _SCRATCH.reset(token)
        forget(*made)


def shared_folder(spark) -> str:
    """The folder of spark.checkpoint.dir; only a session without one gets a folder of its own."""
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir")
    if named:
        return named
    if not sc.getCheckpointDir():
        sc.setCheckpointDir(tempfile.mkdtemp(prefix=f"checkpoint-{os.getpid()}-"))
    return sc.getCheckpointDir()


def checkpoint(df: DataFrame, by: str | None = None) -> DataFrame:
    """Cut lineage: a Parquet table in the shared folder. Unlike an RDD checkpoint it is compressed, prunes columns, and does not
    carry the constraints of the plan that made it into the next plan, where they multiply with every step. `by`: a column with a
    folder per value."""
    path = f"{shared_folder(df.sparkSession)}/facts/{uuid.uuid4().hex}"
    (df.write.partitionBy(by) if by else df.write).parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._stored = path
    if (made := _SCRATCH.get()) is not None:
        made.append(out)
    return out


def forget(*stored: DataFrame) -> None:
    """Delete checkpoints that nothing reads any more."""
    for df in stored:
        path, spark = getattr(df, "_stored", None), df.sparkSession
        if path is not None:
            where = spark._jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def release(spark) -> None:
    """Exchanges of finished jobs stay until the driver collects the objects that stand for them."""
    gc.collect()
    spark._jvm.System.gc()


def facts(df: DataFrame, expires=FOREVER) -> DataFrame:
    """A triple table with a tag column; rows with a null anywhere are no triples and go."""
    tag = df["expires"] if "expires" in df.columns else F.lit(expires).cast("long")
    return df.select("s", "p", "o", tag.alias("expires")).dropna()


@dataclass
class StepMetric:
    method: str
    tick: int
    rounds: int = 0
    raised: int = 0
    over_deleted: int = 0
    rederived: int = 0
    millis: int = 0
    counts: dict = field(default_factory=dict)


@dataclass
class StepResult:
    state: DataFrame
    changes: DataFrame
    metric: StepMetric
