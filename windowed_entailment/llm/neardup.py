"""Near-duplicate detection by bottom-k sketches from one hash function (operator 6).

A document's set is its distinct runs of `width` words (64-bit hashes); its sketch the 64 least of them. Documents
with equal sets form a class, and one member stands for it.

* Inverted lists: every run of three neighbouring values of a sketch is a key; sets of up to five have runs of two
  instead, and every larger size that can reach the threshold with one of them (six at 80 %) has both.
  Two sets with similarity s agree on each of the at least 64 least values of their union with probability s, and
  miss all runs of three with probability about 1e-10 at s = 0.8. Sets of up to 64 shingles are compared whole: d
  shingles that differ cut the shared ones into at most d + 1 stretches, so at s >= 0.8 five or more shared ones leave
  a stretch of three, and four leave one of two. Runs, unlike single values, keep a
  passage that many documents share from filling the lists.
* Stars: in each list the most central member, the one whose keys stand in the longest lists, is compared with all
  others. An original is closer to its copies than they are to each other, so a large group of near copies is joined
  without its pairs. Then only lists that still hold several components give pairs, and only pairs
  between different components. Members of lists above 32 (a line that many documents share) meet again by an exact
  bound: sets this similar must share one of their rarest shingles, as many as may differ and one more, and after the first shared one enough must be left in both.
* Filter and proof: set sizes, then the similarity estimated from the union of both sketches (at least threshold
  minus 0.35; a miss is below 1e-10), then the exact similarity of the full sets, recomputed from the texts.

Hot keys (a line in a tenth of the corpus, the centre of a huge star, a class with a third of all rows) are salted wherever
rows meet them; sizes and pivots of lists are aggregates that combine before the shuffle. Tables between phases are
compressed files that go as soon as no later phase reads them.

Edge cases: a null or empty text, or one without words, has an empty set, no link and itself as component; shorter
texts than `width` words are one shingle; repeated rows fall into one class; rows without doc_id, or with the id of another
row, are documents of their own, a component is named by its least id (null if none has one); further columns are
ignored; an empty table gives no rows.
"""

from __future__ import annotations



import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import NARROW, CodePoints, Scratch, attach, checkpoint, heavy_keys, mix, per_text, row, runs, table
from .components import components

K, RUN, SMALL = 64, 3, 5
LONG = 32
WIDE = 20_000  # rows with a whole set each that one task can take
SLACK = 0.35
BROADCAST_ROWS = 300_000
_LOWER = {c: c + 32 for c in range(65, 91)}


def shingle_sets(texts: list[str], width: int) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each text, as UINT64."""
    texts = [t.translate(_LOWER) for t in texts]
    return [s for a, b in runs(texts) for s in _sets(texts[a:b], width)]


def _sets(texts: list[str], width: int) -> list[np.ndarray]:
    cp = CodePoints(texts)
    word = cp.slices(cp.start, cp.end)
    n = len(word)
    h = np.full(max(0, n - width + 1), np.uint64(width))
    for j in range(width):
        h = mix(h + word[j : n - width + 1 + j]) if n >= width else h
    out = []
    for a, b in zip(cp.first_word, cp.last_word):
        if b - a >= width:
            out.append(np.unique(h[a : b - width + 1]))
        elif b > a:
            x = np.full(1, np.uint64(b - a + 1000))
            for w in word[a:b]:
                x = mix(x + w)
            out.append(x)
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def _as_lists(arrays: list[np.ndarray]) -> pa.Array:
    """ARRAY<BIGINT>; the sign bit is turned so that signed order is hash order."""
    ends = np.cumsum([0, *map(len, arrays)])
    flat = (np.concatenate(arrays) if arrays else np.zeros(0, np.uint64)) ^ np.uint64(1 << 63)
    return pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(flat.view(np.int64)))


def _sketches(width: int):
    def run(texts):
        sets = shingle_sets(texts, width)
        digest = lambda salt: np.array([int(mix(s + np.uint64(salt)).sum(dtype=np.uint64)) if len(s) else 0 for s in sets], np.uint64).view(np.int64)
        return [[len(s) for s in sets], digest(0), digest(0x5BD1E995), _as_lists([s[:K] for s in sets])]

    return run


def _alike(x: Column, y: Column, percent: int) -> Column:
    return F.least(x, y) * 100 >= F.greatest(x, y) * percent


class _Texts:
    """Full sets of representatives, read from the texts when they are needed and kept for the next phase."""

    def __init__(self, docs: DataFrame, reps: DataFrame, width: int, scratch: Scratch):
        self.docs, self.reps, self.width, self.scratch = docs, reps, width, scratch
        self.full: DataFrame | None = None

    def sets(self, wanted: DataFrame) -> DataFrame:
        """rep, full for at least the wanted ones (rep)."""
        new = wanted if self.full is None else wanted.join(self.full.select("rep"), "rep", "left_anti")
        keys = checkpoint(self.reps.select("rep", F.col("doc_id").alias("_d"), F.col("hash").alias("_h")).join(new, "rep", "left_semi"))
        few = F.broadcast(keys) if keys.count() <= BROADCAST_ROWS else keys
        found = self.docs.join(few, F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("hash") == F.col("_h"))).select("rep", "text").dropDuplicates(["rep"])
        width = self.width
        made = self.scratch.store(per_text(found, lambda texts: [_as_lists(shingle_sets(texts, width))], "full array<bigint>"))
        self.full = made if self.full is None else self.full.unionByName(made)
        return self.full


def _heavy(stored: DataFrame, limit: int, *by: list[str]) -> list[DataFrame | None]:
    """The heavy keys by each list of columns, or none where all rows together fit one task."""
    return [None] * len(by) if stored.count() <= limit else [heavy_keys(stored, b) for b in by]


def _only(rows: DataFrame, wanted: DataFrame) -> DataFrame:
    """The rows of wanted reps (rep, may repeat). Few are broadcast, so sketches and sets that are not asked for stay out of exchanges."""
    wanted = checkpoint(wanted.distinct())
    return rows.join(F.broadcast(wanted) if wanted.count() <= BROADCAST_ROWS else wanted, "rep", "left_semi")


def _links(pairs: DataFrame, texts: _Texts, percent: int) -> DataFrame:
    """(u, v) of the candidate pairs (a, b) that pass the estimate and the exact test; stored."""
    scratch = texts.scratch
    some = scratch.store(_only(texts.reps.select("rep", "sketch"), pairs.select(F.col("a").alias("rep")).union(pairs.select("b"))))
    named = lambda df, x, c: df.select(F.col("rep").alias(x), F.col(c).alias(f"{c}_{x}"))
    hot_a, hot_b = _heavy(pairs, WIDE, ["a"], ["b"])
    both = attach(attach(pairs, ["a"], "b", named(some, "a", "sketch"), hot_a), ["b"], "a", named(some, "b", "sketch"), hot_b)
    union = F.slice(F.array_sort(F.array_union("sketch_a", "sketch_b")), 1, K)
    estimate = F.size(F.array_intersect(union, F.array_intersect("sketch_a", "sketch_b"))) / F.size(union)
    near = scratch.store(both.where(estimate >= percent / 100 - SLACK).select("a", "b"))
    scratch.drop(some)
    full = texts.sets(near.select(F.col("a").alias("rep")).union(near.select("b")).distinct())
    hot_a, hot_b = _heavy(near, WIDE, ["a"], ["b"])
    side = lambda x: named(_only(full, near.select(F.col(x).alias("rep"))), x, "full")
    tested = attach(attach(near, ["a"], "b", side("a"), hot_a), ["b"], "a", side("b"), hot_b)
    tested = tested.withColumn("i", F.size(F.array_intersect("full_a", "full_b")))
    out = scratch.store(tested.where(F.col("i") * 100 >= percent * (F.size("full_a") + F.size("full_b") - F.col("i"))).select(F.col("a").alias("u"), F.col("b").alias("v")))
    scratch.drop(near)
    return out


def _posted(reps: DataFrame, percent: int, scratch: Scratch) -> tuple[DataFrame, DataFrame]:
    """The inverted lists with at least two members (rep, n, key, size), and their hot keys."""
    key = lambda r: F.transform(F.sequence(F.lit(1), F.greatest(F.lit(1), F.size("sketch") - (r - 1))), lambda i: F.xxhash64(F.slice("sketch", i, F.lit(r))))
    short = F.col("n") * percent <= SMALL * 100  # a partner may have as few as SMALL
    keys = F.when(F.col("n") <= SMALL, F.array_distinct(key(RUN - 1))).when(short, F.array_union(key(RUN - 1), key(RUN))).otherwise(key(RUN))
    listed = reps.select("rep", "n", F.explode(keys).alias("key"))
    sizes = scratch.store(listed.groupBy("key").agg(F.count(F.lit(1)).alias("_n")).where("_n > 1"))
    hot = checkpoint(heavy_keys(sizes, ["key"], "_n"))
    posted = scratch.store(attach(listed, ["key"], "rep", sizes.withColumnRenamed("_n", "size"), hot))
    scratch.drop(sizes)
    return posted, hot


def _stars(posted: DataFrame, hot: DataFrame, percent: int, scratch: Scratch) -> DataFrame:
    """(a, b): the most central member of each list with every other."""
    central = posted.groupBy("rep").agg((F.sum(F.log("size")) / F.greatest(F.lit(1), F.least(F.max("n"), F.lit(K)) - (RUN - 1))).alias("score"))
    ranked = posted.join(central, "rep").groupBy("key").agg(F.min(F.struct((-F.col("score")).alias("score"), F.xxhash64("rep").alias("h"), "rep", "n")).alias("m"))
    pivots = scratch.store(ranked.select("key", F.col("m.rep").alias("a"), F.col("m.n").alias("na")))
    met = attach(posted.select("key", F.col("rep").alias("b"), F.col("n").alias("nb")), ["key"], "b", pivots, hot)
    out = scratch.store(met.where((F.col("a") != F.col("b")) & _alike(F.col("na"), F.col("nb"), percent)).select("a", "b").distinct())
    scratch.drop(pivots)
    return out


def _mixed(posted: DataFrame, joined: DataFrame, hot: DataFrame, scratch: Scratch) -> DataFrame:
    """The rows of lists that hold several components: key, rep, n, component, size."""
    member = posted.where("size > 2").join(joined.withColumnRenamed("node", "rep"), "rep", "left").withColumn("component", F.coalesce("component", "rep"))
    member = scratch.store(member)
    mixed = member.groupBy("key").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo != hi").select("key")
    out = scratch.store(attach(member, ["key"], "rep", mixed, hot).select("key", "rep", "n", "component", "size"))
    scratch.drop(member)
    return out


def _across(lists: DataFrame, percent: int) -> DataFrame:
    """Pairs of different components in a list. `place`: the key's rank among the rarest of its set. What two sets
    share from their first common key on is at most the shorter rest, which must reach the overlap needed."""
    one = lists.select("key", "rep", "n", "component", "place")
    other = one.select("key", *(F.col(c).alias(f"{c}2") for c in ("rep", "n", "component", "place")))
    enough = (F.least(F.col("n") - F.col("place"), F.col("n2") - F.col("place2")) + 1) * (100 + percent) >= (F.col("n") + F.col("n2")) * percent
    both = one.join(other, "key").where((F.col("rep") < F.col("rep2")) & (F.col("component") != F.col("component2")) & _alike(F.col("n"), F.col("n2"), percent) & enough)
    return both.select(F.col("rep").alias("a"), F.col("rep2").alias("b"))


def _prefix(rest: DataFrame, texts: _Texts, percent: int, scratch: Scratch) -> DataFrame:
    """For members of long lists: the rarest shingles of their full sets, as many as may differ and one more, in the form that
    _across reads."""
    crowd = scratch.store(rest.where(F.col("size") > LONG).select("rep", "n", "component").distinct())
    every = scratch.store(texts.sets(crowd.select("rep")).join(crowd.select("rep"), "rep", "left_semi").select("rep", F.explode("full").alias("key")))
    common = scratch.store(every.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where("n > 1"))
    # a shingle that no other set has holds a place too: it is rarer than any that has a row in `common`
    hot = None if every.count() <= NARROW else heavy_keys(common, ["key"], "n")
    counted = attach(every, ["key"], "rep", common.withColumnRenamed("n", "df"), hot)
    place = F.row_number().over(Window.partitionBy("rep").orderBy("df", "key"))
    shared = counted.withColumn("own", place).join(crowd, "rep")
    alone = F.col("n") - F.count(F.lit(1)).over(Window.partitionBy("rep"))
    ranked = shared.withColumn("place", F.col("own") + alone).where(F.col("place") <= F.col("n") - F.ceil(F.col("n") * percent / 100) + 1)
    out = scratch.store(ranked.select("key", "rep", "n", "component", "place"))
    scratch.drop(every, common, crowd)
    return out


def grouped(docs: DataFrame, width: int = 5, percent: int = 80) -> DataFrame:
    """Per row: doc_id, hash (of its text), n_shingles, class_id (a number per set), component_id (least id of its
    component), first (this row is its component's least by id, rows without an id last). Links: 100 * intersection >= percent * union."""
    scratch = Scratch(docs.sparkSession)
    docs = docs.select("doc_id", "text", F.xxhash64("text").alias("hash"))
    sketched = scratch.store(per_text(docs, _sketches(width), "n bigint, h1 bigint, h2 bigint, sketch array<bigint>").withColumn("row", F.monotonically_increasing_id()))
    least = F.min(F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "row")).alias("least")
    classes = scratch.store(sketched.where("n > 0").groupBy("h1", "h2").agg(least).withColumn("rep", F.col("least.row")))
    rows = scratch.store(sketched.drop("sketch"))
    reps = scratch.store(sketched.join(classes.select(F.col("rep").alias("row")), "row", "left_semi").select(F.col("row").alias("rep"), "n", "doc_id", "hash", "sketch"))
    scratch.drop(sketched)
    texts = _Texts(docs, reps, width, scratch)
    posted, hot = _posted(reps, percent, scratch)
    stars = _stars(posted, hot, percent, scratch)
    links = _links(stars, texts, percent)
    rest = _mixed(posted, components(links, scratch), hot, scratch)
    scratch.drop(posted)
    candidates = _across(rest.where(F.col("size") <= LONG).withColumn("place", F.lit(1)), percent).union(_across(_prefix(rest, texts, percent, scratch), percent)).distinct()
    tried = stars.union(stars.select("b", "a"))
    fresh = scratch.store(candidates.join(tried, ["a", "b"], "left_anti"))
    scratch.drop(rest, stars)
    final = components(links.union(_links(fresh, texts, percent)), scratch)
    named = classes.select("h1", "h2", "rep", "least").join(final.withColumnRenamed("node", "rep"), "rep", "left").withColumn("component", F.coalesce("component", "rep"))
    named = scratch.store(named)
    lowest = named.groupBy("component").agg(F.min("least").alias("lowest"))
    told = scratch.store(attach(named, ["component"], "rep", lowest, *_heavy(named, NARROW, ["component"])).select("h1", "h2", "rep", "lowest"))
    own = rows.where("n = 0").select("doc_id", "hash", F.col("n").alias("n_shingles"), F.col("row").alias("class_id"), F.col("doc_id").alias("component_id"), F.lit(True).alias("first"))
    linked = attach(rows.where("n > 0"), ["h1", "h2"], "row", told, *_heavy(rows, NARROW, ["h1", "h2"]))
    linked = linked.select("doc_id", "hash", F.col("n").alias("n_shingles"), F.col("rep").alias("class_id"), F.col("lowest.doc_id").alias("component_id"), (F.col("row") == F.col("lowest.row")).alias("first"))
    out = checkpoint(own.unionByName(linked))
    scratch.drop(*scratch.paths.values())
    return out


def near_duplicates(docs: DataFrame, width: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id, kept, class_id; links at 100 * intersection >= percent * union."""
    found = grouped(docs, width, percent)
    return found.select("doc_id", "n_shingles", "component_id", F.coalesce(F.col("component_id") == F.col("doc_id"), F.lit(False)).alias("kept"), "class_id")


def op6_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_duplicates(table(spark, sf_dir, "documents"), width=3, percent=85)
    return found.select("doc_id", "n_shingles", "component_id", "kept")


def keep_one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates (five words, similarity 0.8), columns unchanged: the one of least
    doc_id, one without only where no other has one. Of rows with equal id and text one stays; rows that share an id, or have
    none, are told apart by their texts. Texts without words are in no group and stay. Further columns may have any name."""
    best = grouped(docs).where("first").select(F.col("doc_id").alias("_d"), F.col("hash").alias("_h")).distinct()
    own = docs.select(row(docs).alias("row"), F.col("doc_id").alias("id"), F.xxhash64("text").alias("hash"))
    kept = own.join(best, F.col("id").eqNullSafe(F.col("_d")) & (F.col("hash") == F.col("_h")), "left_semi")
    return kept.dropDuplicates(["id", "hash"]).select("row.*")


def op6_sql(width: int = 3, percent: int = 85) -> str:
    shingle = " || ' ' || ".join(f"w[i + {j}]" for j in range(width))
    return f"""
WITH RECURSIVE words AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
shingles AS (
  SELECT DISTINCT doc_id, CASE WHEN len(w) < {width} THEN array_to_string(w, ' ') ELSE {shingle} END AS s
  FROM words, generate_series(1, greatest(1, len(w) - {width - 1})) AS t(i) WHERE len(w) > 0),
sizes AS (SELECT doc_id, count(*) AS n FROM shingles GROUP BY 1),
pairs AS (
  SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS i FROM shingles a JOIN shingles b ON a.s = b.s AND a.doc_id <> b.doc_id GROUP BY 1, 2),
links AS (
  SELECT a, b FROM pairs JOIN sizes x ON x.doc_id = a JOIN sizes y ON y.doc_id = b WHERE 100 * i >= {percent} * (x.n + y.n - i)),
reach AS (
  SELECT doc_id, doc_id AS r FROM words UNION SELECT reach.doc_id, links.b FROM reach JOIN links ON links.a = reach.r)
SELECT w.doc_id, coalesce(n, 0)::BIGINT AS n_shingles, c.component_id, w.doc_id = c.component_id AS kept
FROM words w LEFT JOIN sizes USING (doc_id) JOIN (SELECT doc_id, min(r) AS component_id FROM reach GROUP BY 1) c USING (doc_id)
"""
