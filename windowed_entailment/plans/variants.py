"""Outlook variants: shared windows, a common core, lazy programs, replay of a whole stream, lapse schedules."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import FACT, FOREVER, KEY, checkpoint, facts
from ..rules import Atom, Program
from .evaluate import bindings, closure, counted, latest, meet, seminaive

BORN = -FOREVER


def shared_windows(prog: Program, stream: DataFrame, background: DataFrame, ranges: list[int], now: int) -> dict[int, DataFrame]:
    """One closure tagged by birth (least arrival of the premises, largest over proofs) serves every range by a filter.

    Exact for windows over one stream with equal closed ends: a fact is in the window of range r iff birth >= now - r.
    """
    longest = max(ranges)
    births = stream.where(F.col("tick").between(now - longest, now)).select(*KEY, F.col("tick").alias("expires"))
    born = checkpoint(closure(prog, births.unionByName(facts(background))))
    tag = lambda r: F.when(F.col("expires") == FOREVER, FOREVER).otherwise(F.col("expires") + r).alias("expires")
    return {r: born.where(F.col("expires") >= now - r).select(*KEY, tag(r)) for r in ranges}


def common_core(prog: Program, stream: DataFrame, background: DataFrame, ranges: list[int], now: int) -> dict[int, DataFrame]:
    """The closure of the part that all windows share, then per window the older remainder as insertions."""
    least = min(ranges)
    part = lambda lo, hi: stream.where(F.col("tick").between(lo, hi)).select(*KEY, F.col("tick").alias("expires"))
    core = checkpoint(closure(prog, part(now - least, now).unionByName(facts(background))))
    out = {}
    for r in ranges:
        whole = core if r == least else latest(core.unionByName(seminaive(prog, core, part(now - r, now - least - 1))))
        out[r] = whole.select(*KEY, F.when(F.col("expires") == FOREVER, FOREVER).otherwise(F.col("expires") + r).alias("expires"))
    return out


def _may_meet(a: Atom, b: Atom) -> bool:
    return all(x.startswith("?") or y.startswith("?") or x == y for x, y in zip(a.terms, b.terms))


def restrict(prog: Program, patterns: list[Atom]) -> Program:
    """The rules that some pattern can reach backwards: eager answers from fewer rules."""
    wanted, kept = list(patterns), []
    todo = list(wanted)
    while todo:
        goal = todo.pop()
        for r in prog.rules:
            if r not in kept and _may_meet(r.head, goal):
                kept.append(r)
                todo += list(r.body)
    return Program(tuple(r for r in prog.rules if r in kept))


def lazy_ancestors(prop: str, base: DataFrame, seeds: DataFrame) -> DataFrame:
    """Pairs of a transitive property from given start nodes only: the goal's constant is pushed into the left atom."""
    base = checkpoint(latest(base.where(F.col("p") == prop)))
    delta, n = counted(base.join(seeds.select("s").distinct(), "s", "left_semi").select(*FACT))
    total = delta
    while n:
        step = delta.select("s", F.col("o").alias("m"), F.col("expires").alias("e")).join(base.select(F.col("s").alias("m"), "o", "expires"), "m")
        found = latest(step.select("s", F.lit(prop).alias("p"), "o", F.least("e", "expires").alias("expires")))
        old = total.select(*KEY, F.col("expires").alias("_old"))
        delta, n = counted(found.join(old, KEY, "left").where("_old is null or expires > _old").select(*FACT))
        if n:
            total = latest(total.unionByName(delta))
    return total


def replay(prog: Program, stream: DataFrame, background: DataFrame, reach: int) -> DataFrame:
    """(s, p, o, from_tick, to_tick): every validity interval of every fact over the whole stream, in one fixpoint.

    Premises meet by intersection; an interval inside another of the same triple goes, overlapping ones stay apart.
    At tick m a fact is live iff an interval covers m; its tag is the largest end among intervals begun by m.
    """
    arrivals = stream.select(*KEY, F.col("tick").alias("from_tick"), (F.col("tick") + reach).alias("to_tick"))
    permanent = background.select(*KEY, F.lit(BORN).alias("from_tick"), F.lit(FOREVER).alias("to_tick"))
    cols = [*KEY, "from_tick", "to_tick"]
    total = checkpoint(_maximal(arrivals.unionByName(permanent)))
    delta = total
    n = total.count()
    while n:
        found = [_meet(r, [delta if i == j else total for j in range(len(r.body))], i) for r in prog.rules for i in range(len(r.body))]
        merged = _maximal(total.unionByName(reduce(DataFrame.unionByName, found)))
        merged = checkpoint(merged)
        delta, n = counted(merged.join(total, cols, "left_anti"))
        total = merged
    return total


def _meet(rule, sources: list[DataFrame], first: int) -> DataFrame:
    names = lambda a: [v[1:] for v in dict.fromkeys(a.variables)]
    got = meet([(names(a), bindings(s.select(*KEY, F.struct("from_tick", "to_tick").alias("expires")), a, f"_i{i}")) for i, (a, s) in enumerate(zip(rule.body, sources))], first)
    n = len(rule.body)
    lo = F.greatest(*(F.col(f"_i{i}.from_tick") for i in range(n))) if n > 1 else F.col("_i0.from_tick")
    hi = F.least(*(F.col(f"_i{i}.to_tick") for i in range(n))) if n > 1 else F.col("_i0.to_tick")
    term = lambda t: F.col(t[1:]) if t.startswith("?") else F.lit(t)
    return got.select(*(term(t).alias(k) for k, t in zip(KEY, rule.head.terms)), lo.alias("from_tick"), hi.alias("to_tick")).where("from_tick <= to_tick")


def _maximal(intervals: DataFrame) -> DataFrame:
    """Without intervals that lie inside another of the same triple."""
    one = intervals.groupBy(*KEY, "from_tick").agg(F.max("to_tick").alias("to_tick"))
    before = Window.partitionBy(*KEY).orderBy("from_tick").rowsBetween(Window.unboundedPreceding, -1)
    return one.withColumn("_m", F.max("to_tick").over(before)).where("_m is null or to_tick > _m").drop("_m")


def at_tick(intervals: DataFrame, now: int) -> DataFrame:
    """The tagged state of a replay at one tick."""
    return intervals.where((F.col("from_tick") <= now) & (F.col("to_tick") >= now)).groupBy(*KEY).agg(F.max("to_tick").alias("expires"))


def lapse_schedule(state: DataFrame) -> DataFrame:
    """How many facts lapse after each coming tick; known in advance."""
    return state.where(F.col("expires") < FOREVER).groupBy("expires").agg(F.count(F.lit(1)).alias("facts"))
