"""Rule bodies as joins, and the fixpoint over the (max, min) algebra of tags.

A derivation lives as long as its shortest-lived premise (min); a fact as long as its best derivation (max). Both make
no new values, so tags only climb through the stated tags and the loop ends, on cycles too.

Work follows the delta: what a round found is looked up in the state by a broadcast of its keys.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from ..model import FACT, KEY, checkpoint, forget, release
from ..rules import Atom, Program, Rule, symmetric, transitive
from . import shapes

BROADCAST_ROWS, PRODUCT_ROWS = 200_000, 10_000
MAX_ROUNDS = 100


def latest(copies: DataFrame) -> DataFrame:
    """One row per triple: its largest tag. Combines before the shuffle."""
    return copies.groupBy(*KEY).agg(F.max("expires").alias("expires"))


def drop_expired(state: DataFrame, now: int) -> DataFrame:
    return state.where(F.col("expires") >= now)


def bindings(source: DataFrame, a: Atom, tag: str) -> DataFrame:
    """Matches of one atom: a column per variable, and the tag. Constants and repeated variables become filters."""
    columns, seen = [], {}
    for name, term in zip(KEY, a.terms):
        if not term.startswith("?"):
            source = source.where(F.col(name) == term)
        elif term in seen:
            source = source.where(F.col(name) == F.col(seen[term]))
        else:
            seen[term] = name
            columns.append(F.col(name).alias(term[1:]))
    return source.select(*columns, F.col("expires").alias(tag))


def meet(parts: list[tuple[list[str], DataFrame]], first: int = 0) -> DataFrame:
    """Joins bindings (variables, rows), starting at `first`; the next part is always one that shares a variable with what
    is bound. Only a body that falls apart needs a product, and then with a part of checked size."""
    left = list(range(len(parts)))
    left.remove(first)
    bound, got = set(parts[first][0]), parts[first][1]
    while left:
        i = next((i for i in left if bound & set(parts[i][0])), None)
        if i is None:
            i = left[0]
            if len(parts[i][1].take(PRODUCT_ROWS + 1)) > PRODUCT_ROWS:
                raise ValueError(f"atoms share no variable, and a side of their product has more than {PRODUCT_ROWS} rows")
            got = got.crossJoin(F.broadcast(parts[i][1]))
        else:
            got = got.join(parts[i][1], [v for v in dict.fromkeys(parts[i][0]) if v in bound])
        left.remove(i)
        bound |= set(parts[i][0])
    return got


def body(rule: Rule, sources: list[DataFrame], combine: Callable[..., Column] = F.least, small: int = 0, goal: DataFrame | None = None) -> DataFrame:
    """Head triples of a rule from one source per body atom; small: the atom whose source may be broadcast. With `goal`
    only heads among its triples are looked for, so its constants reach the body first."""
    names = lambda a: [v[1:] for v in dict.fromkeys(a.variables)]
    parts = [(names(a), bindings(s, a, f"_t{i}")) for i, (a, s) in enumerate(zip(rule.body, sources))]
    if goal is not None:
        small = len(parts)
        parts.append((names(rule.head), bindings(goal, rule.head, "_g").drop("_g")))
    got = meet(parts, small)
    tags = [F.col(f"_t{i}") for i in range(len(rule.body))]
    tag = tags[0] if len(tags) == 1 else combine(*tags)
    term = lambda t: F.col(t[1:]) if t.startswith("?") else F.lit(t)
    return got.select(*(term(t).alias(n) for n, t in zip(KEY, rule.head.terms)), tag.alias("expires"))


def union(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def fetched(copies: DataFrame, keys: DataFrame, n: int) -> DataFrame:
    """The largest tag (`_old`) of the n triples of `keys` among copies. Few keys are broadcast, so copies are only scanned."""
    found = copies.join(small(keys.select(*KEY), n), KEY, "left_semi")
    return found.groupBy(*KEY).agg(F.max("expires").alias("_old"))


def raises(found: DataFrame, copies: DataFrame, n: int) -> DataFrame:
    """Rows of `found` (n of them) that are new to `copies` or live longer there."""
    return found.join(fetched(copies, found, n), KEY, "left").where(F.col("_old").isNull() | (F.col("expires") > F.col("_old"))).select(*FACT)


def held(few: DataFrame, copies: DataFrame, n: int) -> DataFrame:
    """The n rows of `few` whose triple is among copies. Few rows are broadcast, so copies are only scanned."""
    if n <= BROADCAST_ROWS:
        copies = copies.select(*KEY).join(F.broadcast(few.select(*KEY)), KEY, "left_semi")
    return few.join(copies.select(*KEY), KEY, "left_semi")


def small(df: DataFrame, n: int) -> DataFrame:
    return F.broadcast(df) if n <= BROADCAST_ROWS else df


def counted(df: DataFrame, what: Column | None = None) -> tuple[DataFrame, int]:
    """Checkpoint, and the number of its rows (or those where `what` holds), observed by the same job."""
    seen = Observation()
    out = checkpoint(df.observe(seen, F.count(F.lit(1) if what is None else F.when(what, 1)).alias("n")))
    return out, seen.get["n"]


def _positions(prog: Program, delta: DataFrame, total: DataFrame, combine) -> DataFrame:
    """Each body position in turn reads the delta while the others read everything."""
    return union([body(r, [delta if i == j else total for j in range(len(r.body))], combine, small=i) for r in prog.rules for i in range(len(r.body))])


def seminaive(prog: Program, state: DataFrame | None, delta: DataFrame, combine=F.least, stats: dict | None = None, past: DataFrame | None = None) -> DataFrame:
    """What `delta` adds to or raises in the closed `state` (copies of triples, the largest tag counts), itself included; one
    row per triple. With `past`, the state and copies that are dead already, the rows also have the largest tag there (`_old`).

    A delta of up to BROADCAST_ROWS rows is broadcast and the state is only scanned: not shuffled, grouped or written. Rounds
    look up what they found among the rows of this step; the state is asked once, at the end, so a round is one job.
    Facts that the state holds with as late a tag are followed too, but no further than the delta reaches. A larger
    delta, or one that grows beyond, goes through `_bulk`.
    """
    stats = {} if stats is None else stats
    delta, n = counted(latest(delta))
    of_past = lambda new: new if past is None else new.join(fetched(past, new, BROADCAST_ROWS + 1), KEY, "left")
    if state is None or n > BROADCAST_ROWS:
        return of_past(_bulk(prog, state, delta, combine, stats))
    layers, rounds, size = [delta], 0, n
    while n:
        rounds += 1
        if rounds > MAX_ROUNDS:
            raise RuntimeError(f"no fixpoint after {MAX_ROUNDS} rounds")
        known = union(layers)
        found = latest(_positions(prog, F.broadcast(delta), state.unionByName(known), combine))
        old = F.broadcast((latest(known) if len(layers) > 1 else known).select(*KEY, F.col("expires").alias("_old")))
        delta, n = counted(found.join(old, KEY, "left").where(F.col("_old").isNull() | (F.col("expires") > F.col("_old"))).select(*FACT))
        layers.append(delta)
        size += n
        if size > BROADCAST_ROWS:
            stats["rounds"] = stats.get("rounds", 0) + rounds
            return of_past(_bulk(prog, state, union(layers), combine, stats))
    stats["rounds"], stats["derived"] = stats.get("rounds", 0) + rounds, stats.get("derived", 0) + size
    if past is None:
        return raises(latest(union(layers)), state, size) if size else delta
    new = latest(union(layers))
    return new.join(fetched(past, new, size), KEY, "left").where(F.col("_old").isNull() | (F.col("expires") > F.col("_old")))


def _bulk(prog: Program, state: DataFrame | None, delta: DataFrame, combine, stats: dict) -> DataFrame:
    """The same for many rows: one aggregate per round merges what was found into the whole and tells what it raised."""
    start = lambda df, own: df.select(*FACT, F.lit(None).cast("long").alias("_was"), (F.col("expires") if own else F.lit(None).cast("long")).alias("_orig"))
    merge = lambda df: df.groupBy(*KEY).agg(F.max("expires").alias("expires"), F.max("_was").alias("_was"), F.max("_orig").alias("_orig"))
    raised = F.col("_was").isNull() | (F.col("expires") > F.col("_was"))
    fresh = start(delta, False)
    old = None if state is None else state.select(*FACT, F.col("expires").alias("_was"), F.col("expires").alias("_orig"))
    total, n = counted(merge(fresh if old is None else old.unionByName(fresh)), raised)
    rounds = 0
    while n:
        delta = total.where(raised).select(*FACT)
        rounds += 1
        if rounds > MAX_ROUNDS:
            raise RuntimeError(f"no fixpoint after {MAX_ROUNDS} rounds")
        found = _positions(prog, F.broadcast(delta) if n <= BROADCAST_ROWS else delta, total.select(*FACT), combine)
        known, past = total.select(*FACT, F.col("expires").alias("_was"), "_orig"), total
        total, n = counted(merge(known.unionByName(start(latest(found), False))), raised)
        forget(past)
        if n > BROADCAST_ROWS:
            release(total.sparkSession)
    stats["rounds"] = stats.get("rounds", 0) + rounds
    return total.where(F.col("_orig").isNull() | (F.col("expires") > F.col("_orig"))).select(*FACT)


def _shaped(prog: Program, kinds: dict[str, bool], base: DataFrame, stats: dict) -> DataFrame:
    """The closure by properties, each by its shape; few edges of properties that are only transitive stay one fixpoint."""
    base, n = counted(base.select(*FACT))
    if n <= BROADCAST_ROWS and not any(kinds.values()):
        out = _bulk(prog, None, base, F.least, stats)
        out._small = True  # reads a stored table
        return out
    kind = F.when(F.col("p").isin(*kinds), F.col("p"))
    found = {r["p"]: r for r in base.groupBy(kind.alias("p")).agg(F.count(F.lit(1)).alias("n"), F.min("expires").alias("low"), F.max("expires").alias("high")).collect()}
    parts = [latest(base.where(~F.col("p").isin(*kinds)))] if found.pop(None, None) or not found else []
    for p, told in found.items():
        edges = base.where(F.col("p") == p)
        if not kinds[p]:
            close = lambda rest, p=p: _bulk(transitive(p), None, rest, F.least, stats)
            parts.append(shapes.layered(p, edges, told["n"], close, BROADCAST_ROWS, stats))
        elif told["low"] == told["high"]:
            parts.append(shapes.equivalence(p, edges, told["low"]))
        else:
            parts.append(_bulk(transitive(p) + symmetric(p), None, edges, F.least, stats))
    return union(parts)


def entailed(prog: Program, schema: DataFrame, instances: DataFrame, goals: tuple[str, ...] | None = None, apart: tuple[DataFrame, ...] = ()) -> DataFrame:
    """A schema that is closed, and instances with all that follows from both, or only the statements of some properties. `apart`: see
    `shapes.under`."""
    every = union([instances, *apart])
    free = not every.where(F.col("p").isin(*shapes.SCHEMA)).take(1)
    table = shapes.consequences(prog, schema, seminaive) if free else None
    if table is not None:
        return shapes.under(schema, instances, table, goals, apart)
    out = latest(schema.unionByName(seminaive(prog, schema, every)))
    return out if goals is None else out.where(F.col("p").isin(*goals))


def closure(prog: Program, base: DataFrame, strategy: str = "seminaive", combine=F.least, stats: dict | None = None, store: bool = True) -> DataFrame:
    """Every triple that follows from `base`, with its largest tag; stored, unless the caller reads it once.

    seminaive: each round joins what the last one found. naive: each round joins everything (also doubling the
    paths that a transitive rule sees). linear: the right atom of two-atom rules reads the base alone.
    """
    if strategy == "seminaive":
        if combine is F.least and (kinds := shapes.properties(prog)):
            out = _shaped(prog, kinds, base, {} if stats is None else stats)
            return checkpoint(out) if store and not hasattr(out, "_small") else out
        return seminaive(prog, None, base, combine, stats)
    base = checkpoint(latest(base))
    total, rounds = base, 0
    while True:
        rounds += 1
        if rounds > MAX_ROUNDS:
            raise RuntimeError(f"no fixpoint after {MAX_ROUNDS} rounds")
        right = base if strategy == "linear" else total
        derived = latest(union([body(r, [total, *[right] * (len(r.body) - 1)], combine) for r in prog.rules]))
        delta, n = counted(raises(derived, total, BROADCAST_ROWS + 1))
        if not n:
            break
        total = checkpoint(latest(total.unionByName(delta)))
    if stats is not None:
        stats["rounds"] = rounds
    return total
