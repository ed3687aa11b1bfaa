"""Structured Streaming: sources, windowed aggregates, keyed tags with timers, and maintenance per micro-batch."""

from __future__ import annotations

import pickle
import uuid
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from ..model import KEY, shared_folder
from ..plans.maintain import Layers

ORIGIN_MS = 1_704_067_200_000  # 2024-01-01 00:00 UTC


def file_stream(spark: SparkSession, path: str, schema, files: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)


def rate(spark: SparkSession, rows: int = 10) -> DataFrame:
    return spark.readStream.format("rate").option("rowsPerSecond", rows).load()


def timed(df: DataFrame, ts: str = "ts") -> DataFrame:
    """Event time as TIMESTAMP, which watermarks need."""
    return df.withColumn("at", F.col(ts).cast("timestamp"))


def drain(df: DataFrame, mode: str = "append", batches: int = 1) -> DataFrame:
    """Run what is available to the end into Parquet files of the shared folder, and return what they hold: the rows of all
    batches, or in complete mode those of the last. No row passes through the driver. `batches`: so many come at least; in complete
    mode those before the last of them move the state on and are not written."""
    spark = df.sparkSession
    home = f"{shared_folder(spark)}/drain-{uuid.uuid4().hex}"
    writer, last = df.writeStream.outputMode(mode).option("checkpointLocation", f"{home}/progress").trigger(availableNow=True), [None]
    ran = [False]
    if mode == "append":
        writer = writer.format("parquet").option("path", f"{home}/rows")
    else:

        def put(batch: DataFrame, batch_id: int) -> None:
            if mode == "complete" and batch_id < batches - 1:
                ran[0] = True
                return batch.write.format("noop").mode("overwrite").save()
            batch.write.mode("overwrite").parquet(f"{home}/rows/batch={batch_id}")
            if mode == "complete" and last[0] not in (None, batch_id):
                old = spark._jvm.org.apache.hadoop.fs.Path(f"{home}/rows/batch={last[0]}")
                old.getFileSystem(spark._jsc.hadoopConfiguration()).delete(old, True)
            last[0] = batch_id

        writer = writer.foreachBatch(put)
    writer.start().awaitTermination()
    if ran[0] and last[0] is None:
        raise ValueError(f"fewer than {batches} batches came")
    rows = spark._jvm.org.apache.hadoop.fs.Path(f"{home}/rows")
    rows.getFileSystem(spark._jsc.hadoopConfiguration()).mkdirs(rows)  # a stream without a batch leaves none
    return spark.read.schema(df.schema).parquet(f"{home}/rows").select(*df.columns)


def looked_up(stream: DataFrame, static: DataFrame, key: str) -> DataFrame:
    """Stream rows with their rows of a table that grows with the data: neither the driver nor a task holds all of it."""
    return stream.join(static.hint("merge"), key)


def tumbling(df: DataFrame, size: str, late: str) -> DataFrame:
    return timed(df).withWatermark("at", late).groupBy(F.window("at", size), "event_type").agg(F.count(F.lit(1)).alias("n"))


def sliding(df: DataFrame, size: str, step: str, late: str) -> DataFrame:
    return timed(df).withWatermark("at", late).groupBy(F.window("at", size, step), "event_type").agg(F.count(F.lit(1)).alias("n"))


def sessions(df: DataFrame, gap: str, late: str) -> DataFrame:
    return timed(df).withWatermark("at", late).groupBy(F.session_window("at", gap), "user_id").agg(F.count(F.lit(1)).alias("n"))


def dedup(df: DataFrame, keys: list[str], late: str) -> DataFrame:
    return timed(df).withWatermark("at", late).dropDuplicatesWithinWatermark(keys)


TAG_GROUPS = 512


def latest_tags(stream: DataFrame, reach: int, groups: int = TAG_GROUPS) -> DataFrame:
    """Per triple the largest tag so far; a batch tells each triple that it holds. The stream carries its event time as `at` with a
    watermark; a tag is removed when the watermark passes its hour (tick = hours since 2024-01-01 00:00 UTC).

    The keyed state is a table of the tags of one of `groups` groups of triples, with a timer for the first of them that ends: a
    call of Python costs the same for a group as for a triple.
    """

    def step(key, batches, state):
        mark = state.getCurrentWatermarkMs()
        kept = pickle.loads(state.get[0]) if state.exists else pd.DataFrame({"s": [], "o": [], "expires": np.zeros(0, np.int64)}, dtype=object).astype({"expires": "int64"})
        kept = kept[ORIGIN_MS + (kept["expires"] + 1) * 3_600_000 > mark]
        if not state.hasTimedOut:
            came = [b.groupby(["s", "o"], as_index=False, sort=False, dropna=False)["tick"].max() for b in batches]
            new = pd.concat(came).groupby(["s", "o"], as_index=False, sort=False, dropna=False)["tick"].max()
            new = pd.DataFrame({"s": new["s"], "o": new["o"], "expires": new["tick"].astype("int64") + reach})
            all_ = pd.concat([kept, new]).groupby(["s", "o"], as_index=False, sort=False, dropna=False)["expires"].max()
            told = all_.merge(new[["s", "o"]], on=["s", "o"])
            kept = all_[ORIGIN_MS + (all_["expires"] + 1) * 3_600_000 > mark]
        if len(kept):
            state.update((pickle.dumps(kept, protocol=5),))
            state.setTimeoutTimestamp(max(ORIGIN_MS + (int(kept["expires"].min()) + 1) * 3_600_000, mark + 1))
        elif state.exists:
            state.remove()
        if not state.hasTimedOut:
            yield told[["s", "o", "expires"]]

    of = F.pmod(F.xxhash64("s", "o"), F.lit(groups)).alias("g")
    keyed = stream.where("tick is not null").withColumn("g", of)
    return keyed.groupBy("g").applyInPandasWithState(step, "s string, o string, expires bigint", "tags binary", "update", GroupStateTimeout.EventTimeTimeout)


class StreamingMaintainer:
    """foreachBatch: a batch slides the window to its latest tick in one step, or, with `every_tick`, through its ticks in order,
    so that changes in between are told too; the state is the same. A batch id seen before changes nothing.

    With a folder, every batch leaves its state and changes there under its id, the id's marker last; a new maintainer on the same
    folder goes on after the last marker, and a batch that was cut off is written again.
    """

    def __init__(self, prog, state: DataFrame, reach: int, folder: str | None = None, every_tick: bool = False):
        self.prog, self.reach, self.folder, self.every_tick = prog, reach, folder, every_tick
        self.layers, self.done, self.now, self.dead = Layers(state), -1, None, 0
        self.changes: list[DataFrame] = []
        if folder is not None:
            self._resume(state.sparkSession)

    @property
    def state(self) -> DataFrame:
        return self.layers.state()

    def _resume(self, spark: SparkSession) -> None:
        fs = spark._jvm.org.apache.hadoop.fs
        home = fs.Path(self.folder)
        files = home.getFileSystem(spark._jsc.hadoopConfiguration())
        if not files.exists(fs.Path(f"{self.folder}/done")):
            return
        last = spark.read.text(f"{self.folder}/done/*").selectExpr("max(struct(cast(split(value, ' ')[0] as bigint) as id, value))['value']").first()[0]
        self.done, self.now, self.dead = (int(x) for x in last.split())
        self.layers = Layers(spark.read.parquet(f"{self.folder}/state/{self.done}"))
        self.layers.floor = self.now

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        if batch_id <= self.done:
            return
        spark = batch.sparkSession
        tagged = batch.select(*KEY, "tick", (F.col("tick") + self.reach).alias("expires")).persist()
        tick = F.greatest("tick", F.lit(self.now)) if self.now is not None else F.col("tick")  # late arrivals belong to the present
        ticks = sorted(r[0] for r in tagged.select((tick if self.every_tick else F.max(tick)).alias("t")).distinct().where("t is not null").collect())
        made = []
        for now in ticks:
            arrived = tagged.where(tick == now) if self.every_tick else tagged
            self.dead += arrived.where(F.col("expires") < now).count()
            made.append(self.layers.step(self.prog, arrived.drop("tick"), now, {}))
            self.now = now
        tagged.unpersist()
        if self.folder is not None and self.now is not None:
            self.layers.state().write.mode("overwrite").parquet(f"{self.folder}/state/{batch_id}")
            if made:
                reduce(DataFrame.unionByName, made).write.mode("overwrite").parquet(f"{self.folder}/changes/batch={batch_id}")
            spark.createDataFrame([(f"{batch_id} {self.now} {self.dead}",)], "value string").coalesce(1).write.mode("overwrite").text(f"{self.folder}/done/{batch_id}")
            self.layers = Layers(spark.read.parquet(f"{self.folder}/state/{batch_id}"))
            self.layers.floor = self.now
        else:
            self.changes += made
        self.done = batch_id

    def drain(self, stream: DataFrame, path: str) -> DataFrame:
        q = stream.writeStream.foreachBatch(self).option("checkpointLocation", path).trigger(availableNow=True).start()
        q.awaitTermination()
        return self.state
