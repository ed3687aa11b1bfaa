"""Closures of programs whose shape tells more than their rules do one by one. The same facts and tags as by the fixpoint.

* A property that is symmetric and transitive: its classes are found by contraction, and each class is written out once. The
  fixpoint would derive every pair once per member between.
* A transitive property: edges from nodes that no edge leads to are set aside, layer by layer. What is left is closed, and the
  layers are put back from the last to the first, each joined once with what is above it.
* Class and property rules over a closed schema: every rule reads one instance. What an instance of each property, and of each
  class, entails is derived once, on stand-ins; the instances then meet that small table.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import FACT, FOREVER, KEY, checkpoint, forget
from ..rules import Program, symmetric, transitive

PACK, PAIRS = 1000, 1000
SCHEMA = ("subClassOf", "subPropertyOf", "domain", "range")
SUBJECT, OBJECT = "\x00subject", "\x00object"


def properties(prog: Program) -> dict[str, bool] | None:
    """property -> whether it is symmetric too, if the program only says that some are transitive."""
    bodies = {(r.head, r.body) for r in prog.rules}
    shape = lambda make, p: {(r.head, r.body) for r in make(p).rules} <= bodies
    named = {r.head.p for r in prog.rules}
    out = {p: shape(symmetric, p) for p in named if shape(transitive, p)}
    return out if len(bodies) == len(out) + sum(out.values()) else None


def _star(edges: DataFrame, large: bool) -> DataFrame:
    near = edges.select(F.col("u").alias("n"), F.col("v").alias("m"))
    if large:
        near = near.union(edges.select("v", "u"))
    least = near.groupBy("n").agg(F.min("m").alias("x")).select("n", F.least("n", "x").alias("x"))
    moved = near.where("m > n") if large else near.union(least.select("n", F.col("n").alias("m")))
    return moved.join(least, "n").select(F.col("m").alias("u"), F.col("x").alias("v")).where("u != v").distinct()


def classes(edges: DataFrame) -> DataFrame:
    """(node, class) of the nodes of (s, o) edges: class is the least node that can be reached."""
    told = lambda df: df.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
    now = checkpoint(edges.select(F.greatest("s", "o").alias("u"), F.least("s", "o").alias("v")).where("u != v").distinct())
    mark = told(now)
    while mark[0]:
        old, now = now, checkpoint(_star(_star(now, True), False))
        forget(old)
        if (new := told(now)) == mark:
            break
        mark = new
    alone = edges.where("s = o").select(F.col("s").alias("node"), F.col("s").alias("class"))
    return now.select(F.col("u").alias("node"), F.col("v").alias("class")).union(now.select("v", "v")).union(alone).groupBy("node").agg(F.min("class").alias("class"))


def equivalence(p: str, edges: DataFrame, tag: int) -> DataFrame:
    """Every ordered pair of each class. A class of n goes out in pieces of about PAIRS * n pairs."""
    member = checkpoint(classes(edges))
    sizes = member.groupBy("class").agg(F.expr(f"cast(ceil(count(1) / {PAIRS}) as int)").alias("pieces"))
    sized = member.join(sizes, "class")
    left = sized.select("class", F.col("node").alias("s"), F.pmod(F.xxhash64("node"), F.col("pieces")).cast("int").alias("piece"))
    right = sized.select("class", F.col("node").alias("o"), F.explode(F.sequence(F.lit(0), F.col("pieces") - 1)).alias("piece"))
    return left.join(right, ["class", "piece"]).select("s", F.lit(p).alias("p"), "o", F.lit(tag).cast("long").alias("expires"))


def layered(p: str, edges: DataFrame, n: int, close, small: int, stats: dict) -> DataFrame:
    """The transitive closure of n stored edges of p. `close` closes what no layer can be taken from; `small`: the edges that it takes
    in any case. A layer must leave at most three quarters, so long chains and cycles go to `close`."""
    rest, layers = edges.select("s", "o", "expires"), []
    while n > small:
        inner = F.col("_in").isNotNull()
        seen = rest.select(F.col("o").alias("s")).distinct().withColumn("_in", F.lit(True))
        marked = checkpoint(rest.join(seen, "s", "left").select("s", "o", "expires", inner.alias("inside")), by="inside")
        left = marked.where("inside").count()
        if left > n * 0.75:
            forget(marked)
            break
        layers.append(marked.where("not inside").drop("inside"))
        rest, n = marked.where("inside").drop("inside"), left
    stats["rounds"] = stats.get("rounds", 0) + len(layers)
    every = close(rest.select("s", F.lit(p).alias("p"), "o", "expires"))
    if not layers:
        return every
    every = every.select("s", "o", "expires")
    for i, layer in enumerate(reversed(layers)):
        met = _above(layer, every)
        every = every.unionByName(met if i == len(layers) - 1 else checkpoint(met))
    return every.select("s", F.lit(p).alias("p"), "o", "expires")


def _above(layer: DataFrame, every: DataFrame) -> DataFrame:
    """The closure's facts about the sources of a layer. What is above a node travels as lists of about PACK."""
    most = every.groupBy("s").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 0
    pieces = [F.pmod(F.xxhash64("o"), F.lit(1 + most // PACK)).alias("piece")] if most > PACK else []
    lists = every.groupBy(F.col("s").alias("_o"), *pieces).agg(F.collect_list(F.struct(F.col("o").alias("far"), F.col("expires").alias("till"))).alias("above")).select(F.col("_o").alias("o"), "above")
    met = layer.join(lists, "o", "left").repartition("s")
    own = F.array(F.struct(F.col("o").alias("far"), F.col("expires").alias("till")))
    each = met.select("s", "expires", F.explode(F.when(F.col("above").isNull(), own).otherwise(F.concat(own, "above"))).alias("x"))
    return each.groupBy("s", F.col("x.far").alias("o")).agg(F.max(F.least("expires", "x.till")).alias("expires"))


def consequences(prog: Program, schema: DataFrame, close) -> DataFrame | None:
    """(property, class, subject, q, object, till): what one instance of a property, or of type and a class, entails under the
    closed schema; None if that is not settled by the schema (an instance may change it, or types come from objects)."""
    told = schema.where(F.col("p").isin(*SCHEMA))
    used = told.where("p in ('domain', 'range', 'subPropertyOf')").select(F.col("s").alias("k")).distinct()
    known = told.where("p = 'subClassOf'").select(F.col("s").alias("k")).distinct()
    a, b = F.concat(F.lit(SUBJECT + "p"), "k"), F.concat(F.lit(OBJECT + "p"), "k")
    plain = used.where("k <> 'type'").select(a.alias("s"), F.col("k").alias("p"), b.alias("o"))
    typed = known.select(F.concat(F.lit(SUBJECT + "c"), "k").alias("s"), F.lit("type").alias("p"), F.col("k").alias("o"))
    got = checkpoint(close(prog, schema, plain.unionByName(typed).withColumn("expires", F.lit(FOREVER))))
    stands = lambda c: F.substring(c, 1, len(SUBJECT)) == SUBJECT
    object_ = lambda c: F.substring(c, 1, len(OBJECT)) == OBJECT
    pair = stands("s") & object_("o") & (F.substring("s", len(SUBJECT) + 1, 2**30) == F.substring("o", len(OBJECT) + 1, 2**30)) & ~F.col("p").isin("type", *SCHEMA)
    fine = pair | ((stands("s") | object_("s")) & ~object_("o") & (F.col("p") == "type"))
    if used.where("k = 'type'").count() or got.where(~F.coalesce(fine, F.lit(False))).count():
        return None
    from_ = F.when(stands("s"), F.substring("s", len(SUBJECT) + 1, 2**30)).otherwise(F.substring("s", len(OBJECT) + 1, 2**30))
    of_class = F.substring(from_, 1, 1) == "c"
    name = F.substring(from_, 2, 2**30)
    return checkpoint(got.select(F.when(of_class, "type").otherwise(name).alias("property"), F.when(of_class, name).alias("class"), stands("s").alias("of_subject"), F.col("p").alias("q"), F.when(~object_("o"), F.col("o")).alias("o"), F.col("expires").alias("till")))


def under(schema: DataFrame, instances: DataFrame, table: DataFrame, goals: tuple[str, ...] | None = None, apart: tuple[DataFrame, ...] = ()) -> DataFrame:
    """The closed schema and the instances with all that `table` says they entail; only statements of `goals`, if given. `apart`: more
    instances, of other properties than type, as tables without repeated rows that share no (s, o) with each other or the rest. What they
    say needs no exchange."""
    wanted = lambda c: F.lit(True) if goals is None else F.col(c).isin(*goals)
    rest = instances.unionByName(schema.select(*FACT))
    every = reduce(DataFrame.unionByName, apart, rest)
    by = lambda kind, *cols: F.broadcast(table.where(kind & wanted("q")).groupBy("property", "class").agg(F.collect_list(F.struct(*cols)).alias("found")))
    class_ = F.when(F.col("p") == "type", F.col("o"))
    meet = lambda df, found: df.withColumn("_c", class_).join(found, (F.col("p") == F.col("property")) & F.col("_c").eqNullSafe(F.col("class")), "left")
    till = F.least("expires", "x.till").alias("expires")
    parts = []
    if goals is None or "type" in goals:
        found = by(F.col("q") == "type", "of_subject", F.col("o").alias("c"), "till")
        derived = meet(every, found).where("found is not null").select("s", "o", "expires", F.explode("found").alias("x")).select(F.when(F.col("x.of_subject"), F.col("s")).otherwise(F.col("o")).alias("s"), F.lit("type").alias("p"), F.col("x.c").alias("o"), till)
        typed = every.where("p = 'type'").unionByName(derived)
        parts.append(typed.groupBy("s", "o").agg(F.max("expires").alias("expires")).select("s", F.lit("type").alias("p"), "o", "expires"))
    if goals is None or set(goals) - {"type"}:
        latest = lambda df: df.groupBy(*KEY).agg(F.max("expires").alias("expires"))
        more = table.where((F.col("q") != "type") & (F.col("q") != F.col("property")) & wanted("q")).groupBy("property", "q").agg(F.max("till").alias("till"))
        found = F.broadcast(more.groupBy("property").agg(F.collect_list(F.struct("q", "till")).alias("found")))
        own = F.struct(F.col("p").alias("q"), F.col("expires").alias("till"))
        each = F.explode(F.concat(F.array(own), F.coalesce("found", F.array().cast("array<struct<q:string,till:bigint>>")))).alias("x")
        said = lambda df: df.join(found, F.col("p") == F.col("property"), "left").select("s", "o", "expires", each).select("s", F.col("x.q").alias("p"), "o", till).where(wanted("p"))
        parts.append(latest(said(latest(rest.where("p <> 'type'").repartition("s", "o")))))
        parts += [said(part) for part in apart]
    return reduce(DataFrame.unionByName, parts)
