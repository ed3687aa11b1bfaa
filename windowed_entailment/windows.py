"""Windows over streams of triples: ticks, tags, entering and leaving sets.

A tick is a whole number of time units (or of slides, for count windows). A stated triple that arrives in tick t of
a time window with range r is live through tick t + r (`closed="both"`) or t + r - 1 (`closed="right"`).
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .model import KEY


def tick_of(ts: str | Column, unit: str = "HOUR", origin: str = "2024-01-01 00:00:00") -> Column:
    """Whole units since the origin, for TIMESTAMP_NTZ; no session time zone involved."""
    name = ts if isinstance(ts, str) else None
    if name is None:
        raise TypeError("give a column name")
    return F.expr(f"timestampdiff({unit}, TIMESTAMP_NTZ'{origin}', {name})")


@dataclass(frozen=True)
class TimeWindow:
    range: int
    step: int = 1
    closed: str = "both"

    @property
    def reach(self) -> int:
        return self.range if self.closed == "both" else self.range - 1

    def tag(self, stream: DataFrame) -> DataFrame:
        """Arrivals with their expiration: tick + range."""
        return stream.withColumn("expires", F.col("tick") + F.lit(self.reach))

    def content(self, stream: DataFrame, now: int) -> DataFrame:
        """Tagged arrivals that are live at `now`; a range filter on tick that reaches the scan."""
        return self.tag(stream.where(F.col("tick").between(now - self.reach, now)))

    def entering(self, stream: DataFrame, now: int, before: int | None = None) -> DataFrame:
        before = now - self.step if before is None else before
        return self.tag(stream.where((F.col("tick") > before) & (F.col("tick") <= now))).where(F.col("expires") >= now)

    def leaving(self, stream: DataFrame, now: int, before: int | None = None) -> DataFrame:
        """Triples live at `before` without a live copy at `now` (a triple streamed twice leaves with its last copy)."""
        before = now - self.step if before is None else before
        gone = self.content(stream, before).select(*KEY).distinct()
        return gone.join(self.content(stream, now).select(*KEY).distinct(), KEY, "left_anti")


@dataclass(frozen=True)
class CountWindow:
    """The last `size` triples, `step` in and out per slide; positions count from 1 in the order of `seq`."""

    size: int
    step: int

    def number(self, stream: DataFrame, order: str = "seq") -> DataFrame:
        """tick and expires in slide numbers. One range shuffle and a running count over per-partition totals."""
        parts = stream.repartitionByRange(order).withColumn("_part", F.spark_partition_id())
        from .model import checkpoint

        parts = checkpoint(parts)
        sizes = parts.groupBy("_part").agg(F.count(F.lit(1)).alias("_n"))
        before = sizes.select("_part", (F.sum("_n").over(Window.orderBy("_part")) - F.col("_n")).alias("_before"))
        position = F.row_number().over(Window.partitionBy("_part").orderBy(order)) + F.col("_before")
        out = parts.join(F.broadcast(before), "_part").withColumn("position", position).drop("_part", "_before")
        return self.slides(out)

    def slides(self, numbered: DataFrame) -> DataFrame:
        k, w = self.step, self.size
        return numbered.withColumn("tick", F.expr(f"(position + {k - 1}) div {k}")).withColumn("expires", F.expr(f"(position + {w} + {k - 1}) div {k} - 1"))
