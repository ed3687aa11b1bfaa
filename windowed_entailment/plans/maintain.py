"""One step of maintenance, by each method, and a maintainer that runs steps over a stream.

* expiry: drop by tag, derive from arrivals with least tags, keep the largest tag per triple.
* rederive: over-delete the consequences of leaving triples, bring back what has other support, insert.
* recompute: the whole closure of what is live.
* allcopies: keep every derivation's copy and let each time out; readers take the largest tag.
"""

from __future__ import annotations

import time
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import FACT, FOREVER, KEY, StepMetric, StepResult, checkpoint, facts
from ..rules import Program
from ..windows import TimeWindow
from .evaluate import BROADCAST_ROWS, body, closure, counted, drop_expired, fetched, held, latest, raises, seminaive, small, union


def classify(old: DataFrame, new: DataFrame, now: int) -> DataFrame:
    """Changes between two states with tags: added, renewed, expired, superseded (one row per copy that came or went)."""
    a = old.select(*KEY, F.col("expires").alias("was"))
    b = new.select(*KEY, F.col("expires").alias("is"))
    both = a.join(b, KEY, "full").where(~F.col("was").eqNullSafe(F.col("is")))
    gone = F.when(F.col("was") < now, "expired").otherwise("superseded")
    came = F.when(F.col("was").isNull(), "added").otherwise("renewed")
    rows = F.array(F.struct(came.alias("change"), F.col("is").alias("expires")), F.struct(gone.alias("change"), F.col("was").alias("expires")))
    return both.select(*KEY, F.explode(rows).alias("r")).select(*KEY, "r.expires", "r.change", F.lit(now).cast("long").alias("tick")).where("expires is not null")


def difference(old: DataFrame, new: DataFrame, now: int) -> DataFrame:
    """Changes between two states without tags: added, removed. One exchange of both."""
    sided = old.select(*KEY, F.lit(0).alias("_new")).unionByName(new.select(*KEY, F.lit(1).alias("_new")))
    one = sided.groupBy(*KEY).agg(F.min("_new").alias("_a"), F.max("_new").alias("_b")).where("_a = _b")
    return one.select(*KEY, F.when(F.col("_b") == 1, "added").otherwise("removed").alias("change"), F.lit(now).cast("long").alias("tick"))


class Layers:
    """Tagged state as copies: a base with one row per triple and thin layers of what later steps raised. A triple's
    tag is the largest of its copies, a copy is dead once its tag has passed. Every COMPACT steps, and when they are no
    longer thin, the layers are merged."""

    COMPACT = 8

    def __init__(self, base: DataFrame):
        self.parts, self.steps, self.floor, self.raised = [base], 0, None, 0

    @property
    def copies(self) -> DataFrame:
        """What was live at the last step (dead copies are skipped by a filter on the tag)."""
        every = union(self.parts)
        return every if self.floor is None else every.where(F.col("expires") >= self.floor)

    def state(self) -> DataFrame:
        if len(self.parts) == 1:
            return self.copies
        if self.raised > BROADCAST_ROWS:
            return latest(self.copies)
        live = lambda df: df.where(F.col("expires") >= self.floor)
        top = latest(live(union(self.parts[1:])))  # a layer's copy lives longer than the base's, which is only scanned
        return live(self.parts[0]).join(F.broadcast(top.select(*KEY)), KEY, "left_anti").unionByName(top)

    def step(self, prog: Program, entering: DataFrame, now: int, stats: dict) -> DataFrame:
        """One slide; returns the changes. The state is scanned with broadcasts of small sides: arrivals, what they raise, and what
        lapses at `now`."""
        before = self.copies
        met, n = counted(seminaive(prog, before.where(F.col("expires") >= now), drop_expired(facts(entering), now), stats=stats, past=before))
        raised = met.select(*FACT)
        lapsed, m = counted(latest(before.where(F.col("expires") < now)))
        came = F.struct(F.when(F.col("_old").isNull(), "added").otherwise("renewed").alias("change"), F.col("expires").alias("expires"))
        went = F.struct(F.when(F.col("_old") < now, "expired").otherwise("superseded").alias("change"), F.col("_old").alias("expires"))
        changes = met.select(*KEY, F.explode(F.array(came, went)).alias("r")).select(*KEY, "r.expires", "r.change").where("expires is not null")
        if m:
            live = fetched(before.where(F.col("expires") >= now), lapsed, m)
            gone = lapsed.join(live, KEY, "left_anti").join(raised.select(*KEY), KEY, "left_anti")
            changes = changes.unionByName(gone.select(*FACT, F.lit("expired").alias("change")))
        changes = checkpoint(changes.select(*FACT, "change", F.lit(now).cast("long").alias("tick")))
        self.parts.append(raised)
        self.floor, self.steps, self.raised = now, self.steps + 1, self.raised + n
        if self.steps % self.COMPACT == 0 or self.raised > BROADCAST_ROWS:
            self.parts, self.raised = [checkpoint(latest(self.copies))], 0
        stats["raised"] = n
        return changes


def expiry_step(prog: Program, state: DataFrame, entering: DataFrame, now: int, stats: dict | None = None) -> tuple[DataFrame, DataFrame]:
    """One step on a state of one row per triple; the new state, and the changes."""
    layers = Layers(state)
    changes = layers.step(prog, entering, now, {} if stats is None else stats)
    return layers.state(), changes


def recompute_step(prog: Program, base: DataFrame, stats: dict | None = None) -> DataFrame:
    return closure(prog, base, stats=stats)


def overdelete(prog: Program, stored: DataFrame, leaving: DataFrame) -> DataFrame:
    """Leaving triples and all stored ones with a derivation that uses a marked one."""
    return _overdeleted(prog, stored, *counted(facts(leaving.select(*KEY)).distinct()))[0].select(*KEY)


def _overdeleted(prog: Program, stored: DataFrame, leaving: DataFrame, n: int) -> tuple[DataFrame, int]:
    """The marked triples, stored, and how many; leaving: at most n triples."""
    stored = facts(stored.select(*KEY))
    marked, n = counted(held(leaving, stored, n))
    delta, size = marked, n
    while n:
        found = union([body(r, [small(delta, n) if i == j else stored for j in range(len(r.body))], small=i) for r in prog.rules for i in range(len(r.body))])
        found, n = counted(found.select(*FACT).distinct().join(small(marked.select(*KEY), size), KEY, "left_anti"))
        if n:
            delta, n = counted(held(found, stored, n))
            marked, size = marked.unionByName(delta), size + n
    return marked, size


def rederive_survivors(prog: Program, stored: DataFrame, marked: DataFrame, stated: DataFrame) -> DataFrame:
    """Marked triples that are still stated or follow from what is not marked, repeated until nothing more comes back."""
    return _survivors(prog, stored, *counted(facts(marked).distinct()), stated)[1].select(*KEY)


def _survivors(prog: Program, stored: DataFrame, marked: DataFrame, size: int, stated: DataFrame) -> tuple[DataFrame, DataFrame, int]:
    """What is not marked, stored; the marked triples (size of them) that come back, and how many."""
    lost = small(marked, size)  # the heads that are looked for come first in every body
    base = checkpoint(facts(stored.select(*KEY).join(lost.select(*KEY), KEY, "left_anti")))
    back, n = counted(held(marked, stated, size))
    first, delta, returned = True, back, n
    while n or first:
        now = base.unionByName(back)
        if first:  # bodies wholly in the surviving state
            found = union([body(r, [now] * len(r.body), goal=lost) for r in prog.rules])
        else:
            found = union([body(r, [small(delta, n) if i == j else now for j in range(len(r.body))], small=i) for r in prog.rules for i in range(len(r.body))])
        first = False
        found = found.select(*KEY).join(lost.select(*KEY), KEY, "left_semi").distinct()
        delta, n = counted(facts(found.join(back.select(*KEY), KEY, "left_anti")))
        back, returned = back.unionByName(delta), returned + n
    return base, back, returned


def rederive_step(prog: Program, stored: DataFrame, entering: DataFrame, leaving: DataFrame, stated: DataFrame, stats: dict | None = None) -> DataFrame:
    """The materialization after the step (triples); stated: what is stated before the step and still stated after it."""
    return _rederived(prog, stored, entering, *counted(facts(leaving.select(*KEY)).distinct()), stated, {} if stats is None else stats)[0]


def _rederived(prog: Program, stored: DataFrame, entering: DataFrame, leaving: DataFrame, n: int, stated: DataFrame, stats: dict) -> tuple[DataFrame, DataFrame]:
    """The materialization after the step, and (triple, change), which the small sides of the step tell; leaving: at most n triples."""
    marked, size = _overdeleted(prog, stored, leaving, n)
    base, survivors, returned = _survivors(prog, stored, marked, size, stated)
    kept = base.unionByName(survivors)
    inserted = checkpoint(seminaive(prog, kept, facts(entering.select(*KEY)).distinct()).select(*KEY))
    stats.update(over_deleted=size, rederived=returned)
    lacks = lambda a, b: a.select(*KEY).join(b.select(*KEY), KEY, "left_anti")
    added = lacks(inserted, marked).withColumn("change", F.lit("added"))
    removed = lacks(lacks(marked, survivors), inserted).withColumn("change", F.lit("removed"))
    return checkpoint(kept.select(*KEY).unionByName(inserted)), added.unionByName(removed)


def allcopies_step(prog: Program, copies: DataFrame, entering: DataFrame, now: int) -> DataFrame:
    """Every live (triple, tag) copy; equal copies merge, nothing is superseded."""
    live = drop_expired(copies, now)
    delta, n = counted(drop_expired(facts(entering), now).distinct().join(live, FACT, "left_anti"))
    total = live.unionByName(delta)
    while n:
        found = reduce(DataFrame.unionByName, (body(r, [delta if i == j else total for j in range(len(r.body))], small=i) for r in prog.rules for i in range(len(r.body)))).distinct()
        delta, n = counted(found.select(*FACT).join(total, FACT, "left_anti"))
        total = total.unionByName(delta)
    return checkpoint(total)


class Maintainer:
    """Runs one method over a stream of (s, p, o, tick); `background` never expires."""

    def __init__(self, method: str, prog: Program, window: TimeWindow, stream: DataFrame, background: DataFrame, store=None):
        if method not in ("expiry", "rederive", "recompute", "allcopies"):
            raise ValueError(f"no method {method!r}")
        self.method, self.prog, self.window, self.store = method, prog, window, store
        self.stream = stream.select(*KEY, "tick")
        self.background = self._stored_background(background)
        self.now: int | None = None
        self._kept: DataFrame | Layers | None = None

    def _stored_background(self, background: DataFrame) -> DataFrame:
        return checkpoint(latest(facts(background)))

    def resume(self, state: DataFrame, now: int) -> None:
        """Go on from the tagged state at `now`, whichever method made it: all hold the same facts (allcopies also older copies)."""
        if self.method == "allcopies":
            raise ValueError("the copies of a state can't be told from it")
        self._kept = Layers(state) if self.method == "expiry" else facts(state.select(*KEY)) if self.method == "rederive" else state
        self.now = now

    @property
    def state(self) -> DataFrame | None:
        return self._kept.state() if isinstance(self._kept, Layers) else self._kept

    def _stated(self, now: int) -> DataFrame:
        return latest(self.window.content(self.stream, now).select(*FACT).unionByName(self.background))

    def _closed_background(self) -> DataFrame:
        return closure(self.prog, self.background)

    def start(self) -> None:
        """The closure of the background, with tags that never pass."""
        if self._kept is None:
            closed = self._closed_background()
            self._kept = Layers(closed) if self.method == "expiry" else closed

    def recomputed(self, now: int) -> DataFrame:
        """The closure of what is stated at `now`, from nothing."""
        return recompute_step(self.prog, self._stated(now))

    def advance(self, now: int) -> StepResult:
        before, stats = self.now, {}
        if before is not None and now <= before:
            raise ValueError(f"tick {now} is not after {before}")
        self.start()
        began = time.time()
        since = now - self.window.reach - 1 if before is None else before
        entering = self.window.entering(self.stream, now, since)
        old = self.state
        if self.method == "expiry":
            changes = self._kept.step(self.prog, entering, now, stats)
        elif self.method == "recompute":
            self._kept = recompute_step(self.prog, self._stated(now), stats)
            changes = checkpoint(difference(old, self._kept, now))
        elif self.method == "allcopies":
            self._kept = allcopies_step(self.prog, old, entering, now)
            changes = checkpoint(classify(latest(old), latest(self._kept), now))
        else:
            within = lambda t: self.window.content(self.stream, t).select(*KEY).distinct()
            current = within(now)
            prior = current.limit(0) if before is None else within(before)
            told = self.background.select(*KEY)  # stated at any time
            apart = lambda df, n: df.join(held(df, told, n), KEY, "left_anti")
            gone, n = counted(facts(prior.join(current, KEY, "left_anti")))
            entering = apart(*counted(current.join(prior, KEY, "left_anti")))
            still = told.unionByName(prior.join(current, KEY, "left_semi"))
            new, changes = _rederived(self.prog, old, entering, apart(gone, n), n, still, stats)
            self._kept, changes = facts(new), checkpoint(changes.withColumn("tick", F.lit(now).cast("long")))
        self.now = now
        millis = int(1000 * (time.time() - began))
        new = self.state
        if self.store is not None:
            self.store.apply(new, changes, now)
        metric = StepMetric(self.method, now, stats.get("rounds", 0), stats.get("raised", 0), stats.get("over_deleted", 0), stats.get("rederived", 0), millis, stats)
        return StepResult(new, changes, metric)

    def run(self, ticks) -> DataFrame:
        """Changes of all ticks."""
        return reduce(DataFrame.unionByName, [self.advance(t).changes for t in ticks])


__all__ = ["FOREVER", "Layers", "Maintainer", "allcopies_step", "classify", "difference", "expiry_step", "overdelete", "raises", "recompute_step", "rederive_step", "rederive_survivors"]
