"""Connected components of an edge table by alternating star contractions; nothing is collected but two sums."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import NARROW, Scratch, attach, heavy_keys


def _star(edges: DataFrame, large: bool, salted: bool) -> DataFrame:
    """Hang the neighbours above (large) or up to (small) each node on the least node of its neighbourhood."""
    near = edges.select(F.col("u").alias("n"), F.col("v").alias("m"))
    if large:
        near = near.union(edges.select(F.col("v").alias("n"), F.col("u").alias("m")))
    least = near.groupBy("n").agg(F.min("m").alias("x")).select("n", F.least("n", "x").alias("x"))
    moved = near.where("m > n") if large else near.union(least.select("n", F.col("n").alias("m")))
    met = attach(moved, ["n"], "m", least, heavy_keys(near, ["n"])) if salted else moved.join(least, "n")
    return met.select(F.col("m").alias("u"), F.col("x").alias("v")).where("u != v").distinct()


def components(edges: DataFrame, scratch: Scratch) -> DataFrame:
    """(u, v) links -> (node, component), component the least node reachable; nodes without links do not appear. The
    centre of a large star is one hot key: beyond NARROW links, where it no longer fits a task, its rows are salted."""
    now = scratch.store(edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u != v").distinct())
    mark = None
    while True:
        found = tuple(now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        if found == mark or not found[0]:
            break
        mark, old, salted = found, now, found[0] > NARROW
        if salted:
            large = scratch.store(_star(old, True, True))
            now = scratch.store(_star(large, False, True))
            scratch.drop(old, large)
        else:
            now = scratch.store(_star(_star(old, True, False), False, False))
            scratch.drop(old)
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).union(now.select("v", "v").distinct())
