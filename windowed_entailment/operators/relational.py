"""Supporting operators around the methods, each a query with equal SQL: scans, joins, aggregates, windows, sets,
scalar functions, streaming and user functions, on triples and ticks of the given tables."""

from __future__ import annotations

import tempfile
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import functions as fn
from .. import sources, streaming
from .. import workloads as w
from ..model import KEY, checkpoint, facts
from ..plans import evaluate, maintain
from ..rules import transitive
from ..sources import table, to_triples
from ..windows import TimeWindow, tick_of

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
TICK = "datediff('hour', TIMESTAMP '2024-01-01', ts)"
EV = f"ev AS (SELECT event_id, user_id, event_type, cast(json_extract_string(props, '$.k') AS INTEGER) AS k, {TICK} AS tick, cast(floor(value * 100) AS BIGINT) AS cents FROM events)"


def op(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


def ev(spark, d) -> DataFrame:
    return table(spark, d, "events").select("event_id", "user_id", "event_type", F.get_json_object("props", "$.k").cast("int").alias("k"), tick_of("ts").alias("tick"), F.floor(F.col("value") * 100).alias("cents"))


def _folder() -> str:
    return tempfile.mkdtemp(prefix="entailment-")


def _shared(spark: SparkSession, name: str) -> str:
    """A folder for written tables: below spark.checkpoint.dir if the session has one."""
    import uuid

    base = spark.sparkContext.getConf().get("spark.checkpoint.dir") or _folder()
    return f"{base}/{name}-{uuid.uuid4().hex}"


# sources and sinks


@op("SELECT p_partkey, p_type FROM part")
def op_scan_parquet(spark, d):
    return table(spark, d, "part").select("p_partkey", "p_type")


@op("SELECT 'O' || o_orderkey AS s, 'placedBy' AS p, 'C' || o_custkey AS o FROM orders")
def op_table_to_triples(spark, d):
    return to_triples(table(spark, d, "orders"), "concat('O', o_orderkey)", "placedBy", "concat('C', o_custkey)")


@op("SELECT 'P' || p_partkey AS s, unnest(['p_type', 'p_brand']) AS p, unnest([p_type, p_brand]) AS o FROM part")
def op_unpivot_triples(spark, d):
    return sources.unpivot(table(spark, d, "part"), "concat('P', p_partkey)", ["p_type", "p_brand"])


@op("SELECT 'P' || p_partkey AS s, p_type, p_brand FROM part")
def op_pivot_triples(spark, d):
    return sources.pivot(op_unpivot_triples(spark, d), ["p_type", "p_brand"])


@op("SELECT 'C' || c_custkey AS s, 'isIn' AS p, 'N' || c_nationkey AS o FROM customer")
def op_text_triples(spark, d):
    path = _shared(spark, "ntriples")
    sources.write_ntriples(to_triples(table(spark, d, "customer"), "concat('C', c_custkey)", "isIn", "concat('N', c_nationkey)"), path)
    return sources.read_ntriples(spark, path)


@op("SELECT n_nationkey, n_name, n_regionkey, f AS fmt FROM nation, (VALUES ('csv'), ('json')) t(f)")
def op_csv_json_roundtrip(spark, d):
    n = table(spark, d, "nation").select("n_nationkey", "n_name", "n_regionkey")
    a, b = (sources.roundtrip(n, f, _shared(spark, f)).withColumn("fmt", F.lit(f)) for f in ("csv", "json"))
    return a.unionByName(b)


@op("SELECT s, 'isIn' AS p, o, max(tick) + 10 AS expires FROM (SELECT 'U' || user_id AS s, 'K' || json_extract_string(props, '$.k') AS o, datediff('hour', TIMESTAMP '2024-01-01', ts) AS tick FROM events) WHERE tick BETWEEN 92 AND 102 GROUP BY s, o")
def op_store_versions(spark, d):
    store = sources.MaterializationStore(spark, _shared(spark, "store"))
    seen = w.mobility_stream(spark, d).where("s like 'U%'")
    for now in (101, 102):
        state = evaluate.latest(TimeWindow(10).content(seen, now))
        store.apply(state, maintain.classify(state.limit(0), state, now), now)
    return store.load(102)


# projection and filter


@op("SELECT event_id FROM events WHERE value >= 30")
def op_filter_duration(spark, d):
    left = F.make_dt_interval(F.lit(0), F.lit(0), F.lit(0), F.col("value") * 60)
    return table(spark, d, "events").where(left >= F.expr("INTERVAL '30' MINUTE")).select("event_id")


@op("SELECT o_orderkey FROM orders WHERE (o_orderstatus IN ('O', 'F') AND o_orderkey BETWEEN 10 AND 900) OR (o_orderpriority LIKE '1%' AND NOT o_custkey > 50) OR o_orderstatus IS NULL")
def op_filter_mixed(spark, d):
    c = F.col
    return table(spark, d, "orders").where((c("o_orderstatus").isin("O", "F") & c("o_orderkey").between(10, 900)) | (c("o_orderpriority").like("1%") & ~(c("o_custkey") > 50)) | c("o_orderstatus").isNull()).select("o_orderkey")


@op("SELECT o_orderkey, CASE WHEN o_orderstatus = 'F' THEN 'done' WHEN o_orderstatus = 'O' THEN 'open' ELSE 'other' END AS kind, coalesce(nullif(o_orderstatus, 'P'), '-') AS status, cast(o_custkey AS VARCHAR) AS cust FROM orders")
def op_project_computed(spark, d):
    s = F.col("o_orderstatus")
    return table(spark, d, "orders").select("o_orderkey", F.when(s == "F", "done").when(s == "O", "open").otherwise("other").alias("kind"), F.coalesce(F.nullif(s, F.lit("P")), F.lit("-")).alias("status"), F.col("o_custkey").cast("string").alias("cust"))


@op(f"WITH {EV} SELECT event_id FROM ev WHERE tick + 10 >= 700")
def op_live_at(spark, d):
    return ev(spark, d).where(fn.is_live(F.col("tick") + 10, 700)).select("event_id")


@op(f"WITH {EV} SELECT DISTINCT user_id, k FROM ev")
def op_distinct(spark, d):
    return ev(spark, d).select("user_id", "k").distinct()


# joins

_JOIN = f"WITH {EV} SELECT e.event_id, c_nationkey FROM ev e JOIN customer ON user_id = c_custkey"


def _joined(hint):
    def run(spark, d):
        c = table(spark, d, "customer").select("c_custkey", "c_nationkey").hint(hint)
        return ev(spark, d).join(c, F.col("user_id") == F.col("c_custkey")).select("event_id", "c_nationkey")

    return run


for _name, _hint in (("broadcast", "broadcast"), ("shuffle_hash", "shuffle_hash"), ("sort_merge", "merge")):
    QUERIES[f"op_join_{_name}"], SQL[f"op_join_{_name}"] = _joined(_hint), _JOIN


@op(f"WITH {EV}, c AS (SELECT DISTINCT user_id, k, tick FROM ev) SELECT a.user_id, a.k, a.tick AS old, b.tick AS new FROM c a JOIN c b ON a.user_id = b.user_id AND a.k = b.k AND b.tick > a.tick")
def op_join_nested_loop(spark, d):
    c = ev(spark, d).select("user_id", "k", "tick").distinct()
    b = c.withColumnRenamed("tick", "new")
    return c.join(b, ["user_id", "k"]).where("new > tick").select("user_id", "k", F.col("tick").alias("old"), "new")


def _outer(how):
    def run(spark, d):
        old = ev(spark, d).where("tick between 90 and 100").select("user_id", "k").distinct().withColumn("was", F.lit(1))
        new = ev(spark, d).where("tick between 91 and 101").select("user_id", "k").distinct().withColumn("now", F.lit(1))
        return old.join(new, ["user_id", "k"], how)

    return run


for _how in ("left", "right", "full"):
    QUERIES[f"op_join_{_how}"] = _outer(_how)
    SQL[f"op_join_{_how}"] = f"WITH {EV}, a AS (SELECT DISTINCT user_id, k, 1 AS was FROM ev WHERE tick BETWEEN 90 AND 100), b AS (SELECT DISTINCT user_id, k, 1 AS now FROM ev WHERE tick BETWEEN 91 AND 101) SELECT user_id, k, was, now FROM a {_how} JOIN b USING (user_id, k)"


@op("SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT user_id FROM events)")
def op_join_semi(spark, d):
    return table(spark, d, "customer").join(table(spark, d, "events"), F.col("c_custkey") == F.col("user_id"), "left_semi").select("c_custkey")


@op("SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT user_id FROM events)")
def op_join_anti(spark, d):
    return table(spark, d, "customer").join(table(spark, d, "events"), F.col("c_custkey") == F.col("user_id"), "left_anti").select("c_custkey")


@op(f"WITH {EV}, i AS (SELECT n_nationkey, n_nationkey * 20 AS lo, n_nationkey * 20 + 30 AS hi FROM nation) SELECT event_id, n_nationkey FROM ev JOIN i ON tick BETWEEN lo AND hi")
def op_join_range(spark, d):
    """Range join by buckets: intervals are listed in each bucket that they touch, then tested."""
    size = 16
    i = table(spark, d, "nation").select("n_nationkey", (F.col("n_nationkey") * 20).alias("lo"), (F.col("n_nationkey") * 20 + 30).alias("hi"))
    i = i.withColumn("b", F.explode(F.sequence(F.expr(f"lo div {size}"), F.expr(f"hi div {size}"))))
    e = ev(spark, d).withColumn("b", F.expr(f"tick div {size}"))
    return e.join(i, "b").where(F.col("tick").between(F.col("lo"), F.col("hi"))).select("event_id", "n_nationkey")


def _overlaps(events):
    c = events.select("user_id", "k", F.col("tick").alias("lo"), (F.col("tick") + 10).alias("hi")).distinct()
    b = c.select("user_id", F.col("k").alias("k2"), F.col("lo").alias("lo2"), F.col("hi").alias("hi2"))
    return c.join(b, "user_id").where("k < k2 and lo <= hi2 and lo2 <= hi").select("user_id", F.col("k").alias("k1"), "k2", F.greatest("lo", "lo2").alias("lo"), F.least("hi", "hi2").alias("hi"))


@op(f"WITH {EV}, c AS (SELECT DISTINCT user_id, k, tick AS lo, tick + 10 AS hi FROM ev WHERE tick < 60) SELECT a.user_id, a.k AS k1, b.k AS k2, greatest(a.lo, b.lo) AS lo, least(a.hi, b.hi) AS hi FROM c a JOIN c b ON a.user_id = b.user_id AND a.k < b.k AND a.lo <= b.hi AND b.lo <= a.hi")
def op_join_interval(spark, d):
    return _overlaps(ev(spark, d).where("tick < 60"))


@op(f"WITH {EV}, c AS (SELECT DISTINCT user_id, k, tick AS lo, tick + 10 AS hi FROM ev) SELECT a.user_id, a.k AS k1, b.k AS k2, greatest(a.lo, b.lo) AS lo, least(a.hi, b.hi) AS hi FROM c a JOIN c b ON a.user_id = b.user_id AND a.k < b.k AND a.lo <= b.hi AND b.lo <= a.hi")
def op_join_interval_whole(spark, d):
    return _overlaps(ev(spark, d))


@op(f"WITH {EV}, t AS (SELECT DISTINCT user_id, n AS at FROM ev, (VALUES (100), (300), (500)) v(n)) SELECT t.user_id, t.at, (SELECT max(event_id) FROM ev WHERE ev.user_id = t.user_id AND ev.tick <= t.at) AS event_id FROM t")
def op_join_asof(spark, d):
    """As-of join: probes and rows in one ordered stream, the last row before each probe carried forward."""
    e = ev(spark, d)
    probes = e.select("user_id").distinct().select("user_id", F.explode(F.array(F.lit(100), F.lit(300), F.lit(500))).alias("tick"), F.lit(None).cast("long").alias("event_id"), F.lit(1).alias("probe"))
    both = e.select("user_id", "tick", "event_id", F.lit(0).alias("probe")).unionByName(probes)
    order = Window.partitionBy("user_id").orderBy("tick", "probe", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("event_id", F.max("event_id").over(order)).where("probe = 1").select("user_id", F.col("tick").cast("int").alias("at"), "event_id")


@op("SELECT 'O' || o_orderkey AS ord, 'C' || c_custkey AS cust, n_name AS nation, r_name AS region FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
def op_join_self_multi(spark, d):
    o = table(spark, d, "orders").join(table(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    o = o.join(table(spark, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(table(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return o.select(F.concat(F.lit("O"), F.col("o_orderkey")).alias("ord"), F.concat(F.lit("C"), F.col("c_custkey")).alias("cust"), F.col("n_name").alias("nation"), F.col("r_name").alias("region"))


@op("SELECT r_regionkey, n AS tick FROM region, range(0, 24) t(n)")
def op_join_cross_ticks(spark, d):
    """Every row with every tick of the list: a product of two relations, the list broadcast."""
    return table(spark, d, "region").select("r_regionkey").crossJoin(F.broadcast(spark.range(24).select(F.col("id").alias("tick"))))


@op(f"WITH {EV} SELECT event_type, count(*) AS n, sum(c_custkey)::BIGINT AS total FROM ev JOIN customer ON user_id = c_custkey GROUP BY 1")
def op_join_skew(spark, d):
    """A hub key salted on the large side, the small side listed once per salt."""
    e = ev(spark, d).withColumn("salt", F.pmod(F.col("event_id"), F.lit(8)).cast("int"))
    c = table(spark, d, "customer").select("c_custkey", F.explode(F.sequence(F.lit(0), F.lit(7))).alias("salt"))
    got = e.join(c, (F.col("user_id") == F.col("c_custkey")) & (e["salt"] == c["salt"]))
    return got.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("c_custkey").alias("total"))


# aggregation


@op(f"WITH {EV} SELECT user_id, k, max(tick) + 10 AS expires FROM ev GROUP BY 1, 2")
def op_agg_latest_tag(spark, d):
    return ev(spark, d).groupBy("user_id", "k").agg((F.max("tick") + 10).alias("expires"))


@op(f"WITH {EV} SELECT k, tick, count(*) AS n, sum(cents)::BIGINT AS cents, min(cents) AS low, max(cents) AS high, (sum(cents) // count(*))::BIGINT AS mean FROM ev GROUP BY 1, 2")
def op_agg_traffic(spark, d):
    return ev(spark, d).groupBy("k", "tick").agg(F.count(F.lit(1)).alias("n"), F.sum("cents").alias("cents"), F.min("cents").alias("low"), F.max("cents").alias("high"), F.expr("sum(cents) div count(1)").alias("mean"))


@op(f"WITH {EV} SELECT k, count(DISTINCT user_id) AS users FROM ev GROUP BY 1")
def op_agg_distinct(spark, d):
    return ev(spark, d).groupBy("k").agg(F.countDistinct("user_id").alias("users"))


@op()
def op_agg_approx_distinct(spark, d):
    return ev(spark, d).groupBy("k").agg(F.approx_count_distinct("user_id", 0.02).alias("users"))


_LEVELS = "SELECT n_regionkey, n_nationkey, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY "


def _levels(spark, d):
    return table(spark, d, "customer").join(table(spark, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).select("n_regionkey", "n_nationkey")


@op(_LEVELS + "GROUPING SETS ((n_regionkey), (n_nationkey), ())")
def op_agg_grouping_sets(spark, d):
    _levels(spark, d).createOrReplaceTempView("levels")
    return spark.sql("SELECT n_regionkey, n_nationkey, count(*) AS n FROM levels GROUP BY GROUPING SETS ((n_regionkey), (n_nationkey), ())")


@op(_LEVELS + "CUBE (n_regionkey, n_nationkey)")
def op_agg_cube(spark, d):
    return _levels(spark, d).cube("n_regionkey", "n_nationkey").agg(F.count(F.lit(1)).alias("n"))


@op(_LEVELS + "ROLLUP (n_regionkey, n_nationkey)")
def op_agg_rollup(spark, d):
    return _levels(spark, d).rollup("n_regionkey", "n_nationkey").agg(F.count(F.lit(1)).alias("n"))


@op(f"WITH {EV} SELECT k, count(*) AS n FROM ev GROUP BY 1 HAVING count(*) > 100")
def op_agg_having(spark, d):
    return ev(spark, d).groupBy("k").agg(F.count(F.lit(1)).alias("n")).where("n > 100")


@op(f"WITH {EV} SELECT user_id, array_to_string(list_sort(list(DISTINCT lpad(k::VARCHAR, 2, '0'))), ' ') AS spots FROM ev GROUP BY 1")
def op_agg_collect(spark, d):
    return ev(spark, d).groupBy("user_id").agg(F.array_join(F.array_sort(F.collect_set(F.lpad(F.col("k").cast("string"), 2, "0"))), " ").alias("spots"))


@op(f"WITH {EV} SELECT k, arg_max(user_id, tick * 1000000 + event_id) AS user_id FROM ev GROUP BY 1")
def op_agg_max_by(spark, d):
    return ev(spark, d).groupBy("k").agg(F.max_by("user_id", F.struct("tick", "event_id")).alias("user_id"))


@op(f"WITH {EV} SELECT k, (2 * quantile_cont(tick, 0.5))::BIGINT AS median2 FROM ev GROUP BY 1")
def op_agg_percentile(spark, d):
    return ev(spark, d).groupBy("k").agg((F.percentile("tick", 0.5) * 2).cast("long").alias("median2"))


@op(f"WITH {EV} SELECT k, count(*) FILTER (WHERE event_type = 'error') AS errors, count(*) FILTER (WHERE cents >= 3000) AS long FROM ev GROUP BY 1")
def op_agg_conditional(spark, d):
    return ev(spark, d).groupBy("k").agg(F.count_if(F.col("event_type") == "error").alias("errors"), F.count_if(F.col("cents") >= 3000).alias("long"))


@op("SELECT n_regionkey, min(n_name) AS first, max(n_name) AS last FROM nation GROUP BY 1")
def op_agg_sort_based(spark, d):
    return table(spark, d, "nation").groupBy("n_regionkey").agg(F.min("n_name").alias("first"), F.max("n_name").alias("last"))


# windows, sorts, sets


@op(f"WITH {EV} SELECT user_id, k, tick FROM (SELECT *, row_number() OVER (PARTITION BY user_id, k ORDER BY tick DESC, event_id DESC) AS r FROM ev) WHERE r = 1")
def op_win_row_number(spark, d):
    order = Window.partitionBy("user_id", "k").orderBy(F.desc("tick"), F.desc("event_id"))
    return ev(spark, d).withColumn("r", F.row_number().over(order)).where("r = 1").select("user_id", "k", "tick")


_CROWD = f"WITH {EV}, c AS (SELECT k, tick, count(*) AS n FROM ev WHERE tick < 48 GROUP BY 1, 2) "


_WHOLE_CROWD = f"WITH {EV}, c AS (SELECT k, tick, count(*) AS n FROM ev GROUP BY 1, 2) "


def _ranked(function, whole=False):
    def run(spark, d):
        e = ev(spark, d) if whole else ev(spark, d).where("tick < 48")
        c = e.groupBy("k", "tick").agg(F.count(F.lit(1)).alias("n"))
        by = Window.partitionBy("tick").orderBy(F.desc("n"), "k") if function == "ntile" else Window.partitionBy("tick").orderBy(F.desc("n"))
        r = {"rank": F.rank, "dense_rank": F.dense_rank, "ntile": lambda: F.ntile(4), "percent_rank": F.percent_rank}[function]().over(by)
        return c.select("k", "tick", (F.round(r * 10000).cast("long") if function == "percent_rank" else r.cast("long")).alias("r"))

    return run


for _f, _sql in (("rank", "rank() OVER (PARTITION BY tick ORDER BY n DESC)"), ("dense_rank", "dense_rank() OVER (PARTITION BY tick ORDER BY n DESC)"), ("ntile", "ntile(4) OVER (PARTITION BY tick ORDER BY n DESC, k)"), ("percent_rank", "round(10000 * percent_rank() OVER (PARTITION BY tick ORDER BY n DESC))")):
    QUERIES[f"op_win_{_f}"], SQL[f"op_win_{_f}"] = _ranked(_f), f"{_CROWD} SELECT k, tick, ({_sql})::BIGINT AS r FROM c"
    QUERIES[f"op_win_{_f}_whole"], SQL[f"op_win_{_f}_whole"] = _ranked(_f, whole=True), f"{_WHOLE_CROWD} SELECT k, tick, ({_sql})::BIGINT AS r FROM c"


def _by_user():
    return Window.partitionBy("user_id").orderBy("event_id")


@op(f"WITH {EV} SELECT event_id, lag(k) OVER w AS before, lead(k) OVER w AS after FROM ev WINDOW w AS (PARTITION BY user_id ORDER BY event_id)")
def op_win_lag_lead(spark, d):
    return ev(spark, d).select("event_id", F.lag("k").over(_by_user()).alias("before"), F.lead("k").over(_by_user()).alias("after"))


@op(f"WITH {EV} SELECT DISTINCT user_id, first_value(k) OVER w AS entry, last_value(k) OVER w AS exit FROM ev WINDOW w AS (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def op_win_first_last(spark, d):
    whole = _by_user().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return ev(spark, d).select("user_id", F.first("k").over(whole).alias("entry"), F.last("k").over(whole).alias("exit")).distinct()


@op(f"WITH {EV} SELECT event_id, count(*) OVER w AS n, sum(k) OVER w::BIGINT AS total FROM ev WINDOW w AS (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 9 PRECEDING AND CURRENT ROW)".replace("sum(k) OVER w::BIGINT", "(sum(k) OVER w)::BIGINT"))
def op_win_rows_frame(spark, d):
    last = _by_user().rowsBetween(-9, 0)
    return ev(spark, d).select("event_id", F.count(F.lit(1)).over(last).alias("n"), F.sum("k").over(last).alias("total"))


@op(f"WITH {EV} SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY tick RANGE BETWEEN 10 PRECEDING AND CURRENT ROW) AS n FROM ev")
def op_win_range_frame(spark, d):
    return ev(spark, d).select("event_id", F.count(F.lit(1)).over(Window.partitionBy("user_id").orderBy("tick").rangeBetween(-10, 0)).alias("n"))


@op(f"WITH {EV}, g AS (SELECT *, CASE WHEN tick - lag(tick) OVER (PARTITION BY user_id ORDER BY event_id) <= 12 THEN 0 ELSE 1 END AS new FROM ev), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY event_id) AS stay FROM g) SELECT user_id, stay::BIGINT AS stay, min(tick) AS lo, max(tick) AS hi, count(*) AS n FROM s GROUP BY 1, 2")
def op_win_sessionize(spark, d):
    g = ev(spark, d).withColumn("new", F.when(F.col("tick") - F.lag("tick").over(_by_user()) <= 12, 0).otherwise(1))
    return g.withColumn("stay", F.sum("new").over(_by_user())).groupBy("user_id", "stay").agg(F.min("tick").alias("lo"), F.max("tick").alias("hi"), F.count(F.lit(1)).alias("n"))


@op(f"WITH {EV} SELECT event_id, tick + 10 AS expires FROM ev ORDER BY expires, event_id")
def op_sort_total(spark, d):
    return ev(spark, d).select("event_id", (F.col("tick") + 10).alias("expires")).orderBy("expires", "event_id")


@op(f"WITH {EV} SELECT event_id, tick + 10 AS expires FROM ev WHERE tick >= 90 ORDER BY expires, event_id LIMIT 20")
def op_topk(spark, d):
    return ev(spark, d).where("tick >= 90").select("event_id", (F.col("tick") + 10).alias("expires")).orderBy("expires", "event_id").limit(20)


@op(f"WITH {EV} SELECT event_type, event_id FROM (SELECT *, row_number() OVER (PARTITION BY event_type ORDER BY tick, event_id) AS r FROM ev) WHERE r <= 3")
def op_topk_group(spark, d):
    r = F.row_number().over(Window.partitionBy("event_type").orderBy("tick", "event_id"))
    return ev(spark, d).withColumn("r", r).where("r <= 3").select("event_type", "event_id")


_SETS = {"union": ("UNION", lambda a, b: a.union(b).distinct()), "union_all": ("UNION ALL", lambda a, b: a.union(b)), "intersect": ("INTERSECT", lambda a, b: a.intersect(b)), "except": ("EXCEPT", lambda a, b: a.subtract(b)), "except_all": ("EXCEPT ALL", lambda a, b: a.exceptAll(b))}


def _sets(f):
    return lambda spark, d: f(ev(spark, d).where("tick between 90 and 100").select("user_id", "k"), ev(spark, d).where("tick between 95 and 105").select("user_id", "k"))


for _n, (_word, _f) in _SETS.items():
    QUERIES[f"op_set_{_n}"] = _sets(_f)
    SQL[f"op_set_{_n}"] = f"WITH {EV} SELECT user_id, k FROM ev WHERE tick BETWEEN 90 AND 100 {_word} SELECT user_id, k FROM ev WHERE tick BETWEEN 95 AND 105"


_UP = f"WITH RECURSIVE base AS ({w.SQL['chain']}), c AS (SELECT s, o, 1 AS n FROM base UNION SELECT c.s, b.o, c.n + 1 FROM c JOIN base b ON c.o = b.s) "


@op(_UP + "SELECT DISTINCT o AS node FROM c WHERE s LIKE 'T%.5'")
def op_rec_ancestors(spark, d):
    from ..plans.variants import lazy_ancestors

    base = facts(w.chain_edges(spark, d))
    return lazy_ancestors("follows", base, base.where("s like 'T%.5'")).select(F.col("o").alias("node")).distinct()


@op(_UP + "SELECT DISTINCT s AS node FROM c WHERE o LIKE 'T%.2'")
def op_rec_descendants(spark, d):
    from ..plans.variants import lazy_ancestors

    turned = facts(w.chain_edges(spark, d)).select(F.col("o").alias("s"), "p", F.col("s").alias("o"), "expires")
    return lazy_ancestors("follows", turned, turned.where("s like 'T%.2'")).select(F.col("o").alias("node")).distinct()


@op(_UP + "SELECT s, o, min(n)::BIGINT AS hops FROM c GROUP BY 1, 2")
def op_rec_depth(spark, d):
    """Least number of hops: the same loop with sums of (negated) hops, larger is shorter."""
    base = w.chain_edges(spark, d).withColumn("expires", F.lit(-1).cast("long"))
    got = evaluate.closure(transitive("follows"), base, combine=lambda *t: sum(t[1:], t[0]))
    return got.select("s", "o", (-F.col("expires")).alias("hops"))


@op(f"WITH RECURSIVE base AS ({w.SQL['chain']}), c AS (SELECT s, o FROM base UNION SELECT c.s, b.o FROM c JOIN base b ON c.o = b.s) SELECT o AS root, count(*) AS below, count(*) FILTER (WHERE s NOT IN (SELECT o FROM base)) AS leaves FROM c WHERE o NOT IN (SELECT s FROM base) GROUP BY 1")
def op_rec_roots_leaves(spark, d):
    base = checkpoint(w.chain_edges(spark, d))
    up = evaluate.closure(transitive("follows"), facts(base)).select("s", "o")
    roots = up.join(base.select(F.col("s").alias("o")).distinct(), "o", "left_anti")
    inner = base.select(F.col("o").alias("s"), F.lit(1).alias("inner")).distinct()
    return roots.join(inner, "s", "left").groupBy(F.col("o").alias("root")).agg(F.count(F.lit(1)).alias("below"), F.count_if(F.col("inner").isNull()).alias("leaves"))


@op(f"WITH RECURSIVE base AS ({w.SQL['chain']}), c AS (SELECT s, o FROM base UNION SELECT c.s, b.o FROM c JOIN base b ON c.o = b.s) SELECT s, o FROM c")
def op_rec_cte(spark, d):
    w.chain_edges(spark, d).createOrReplaceTempView("chain_edges")
    return spark.sql("WITH RECURSIVE c(s, o) AS (SELECT s, o FROM chain_edges UNION ALL SELECT c.s, e.o FROM c JOIN chain_edges e ON c.o = e.s) SELECT DISTINCT s, o FROM c")


def _sub(text):
    def run(spark, d):
        for t in ("customer", "events", "orders"):
            table(spark, d, t).createOrReplaceTempView(t)
        return spark.sql(text)

    return run


for _n, _text in {
    "exists": "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM events e WHERE e.user_id = c.c_custkey AND e.event_type = 'error')",
    "in": "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_orderstatus = 'F')",
    "scalar": "SELECT c_custkey, (SELECT count(*) FROM orders o WHERE o.o_custkey = c.c_custkey) AS n FROM customer c",
}.items():
    QUERIES[f"op_sub_{_n}"], SQL[f"op_sub_{_n}"] = _sub(_text), _text


# scalar functions


@op("SELECT url, upper(substr(url, 1, 4)) AS u, lower(url) AS l, length(url) AS n, md5(url) AS m, regexp_extract(url, '//([^/]+)', 1) AS host, regexp_replace(url, '[0-9]+', '#', 'g') AS masked, lpad(page_id::VARCHAR, 8, '0') AS id, instr(url, '/') AS slash, trim('  ' || page_id || ' ') AS t, split_part(url, '/', 3) AS part FROM pages")
def op_fn_string(spark, d):
    u = F.col("url")
    return table(spark, d, "pages").select("url", F.upper(F.substring(u, 1, 4)).alias("u"), F.lower(u).alias("l"), F.length(u).alias("n"), F.md5(u.cast("binary")).alias("m"), F.regexp_extract(u, "//([^/]+)", 1).alias("host"), F.regexp_replace(u, "[0-9]+", "#").alias("masked"), F.lpad(F.col("page_id").cast("string"), 8, "0").alias("id"), F.instr(u, "/").alias("slash"), F.trim(F.concat(F.lit("  "), F.col("page_id"), F.lit(" "))).alias("t"), F.split_part(u, F.lit("/"), F.lit(3)).alias("part"))


@op(f"SELECT event_id, {TICK} AS tick, date_trunc('day', ts)::TIMESTAMP AS day, extract(hour FROM ts)::INTEGER AS h, datediff('day', DATE '2024-01-01', ts::DATE)::INTEGER AS days, (ts::DATE + 30)::DATE::VARCHAR AS later, ts + INTERVAL 10 HOUR AS ends FROM events")
def op_fn_datetime(spark, d):
    return table(spark, d, "events").select("event_id", tick_of("ts").alias("tick"), F.expr("cast(date_trunc('DAY', ts) as timestamp_ntz)").alias("day"), F.hour("ts").alias("h"), F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date")).alias("days"), F.date_add(F.to_date("ts"), 30).cast("string").alias("later"), (F.col("ts") + F.expr("INTERVAL 10 HOURS")).alias("ends"))


@op("SELECT o_orderkey, floor(o_totalprice)::BIGINT AS f, ceil(o_totalprice)::BIGINT AS c, (o_orderkey % 7)::BIGINT AS m, least(o_orderkey, o_custkey) AS lo, greatest(o_orderkey, o_custkey) AS hi, abs(o_orderkey - o_custkey) AS a FROM orders")
def op_fn_math(spark, d):
    return table(spark, d, "orders").select("o_orderkey", F.floor("o_totalprice").alias("f"), F.ceil("o_totalprice").alias("c"), (F.col("o_orderkey") % 7).alias("m"), F.least("o_orderkey", "o_custkey").alias("lo"), F.greatest("o_orderkey", "o_custkey").alias("hi"), F.abs(F.col("o_orderkey") - F.col("o_custkey")).alias("a"))


@op("SELECT page_id, pos, part, len(string_split(url, '/')) AS n FROM pages, LATERAL (SELECT unnest(string_split(url, '/')) AS part, unnest(range(0, len(string_split(url, '/'))))::INTEGER AS pos)")
def op_fn_array(spark, d):
    parts = F.split("url", "/")
    return table(spark, d, "pages").select("page_id", F.size(parts).cast("long").alias("n"), F.posexplode(parts).alias("pos", "part"))


@op("SELECT n_nationkey, n_name AS name, 2::INTEGER AS n FROM nation")
def op_fn_map(spark, d):
    m = F.map_from_arrays(F.array(F.lit("name"), F.lit("region")), F.array("n_name", F.col("n_regionkey").cast("string")))
    return table(spark, d, "nation").select("n_nationkey", F.element_at(m, "name").alias("name"), F.size(F.map_keys(m)).alias("n"))


@op("SELECT event_id, json_extract_string(props, '$.k')::INTEGER AS k, '{\"k\":' || json_extract_string(props, '$.k') || '}' AS back FROM events")
def op_fn_json(spark, d):
    s = F.from_json("props", "k int")
    return table(spark, d, "events").select("event_id", s["k"].alias("k"), F.to_json(s).alias("back"))


@op("SELECT o_custkey, sum(cast(o_totalprice AS DECIMAL(18, 2)))::VARCHAR AS total FROM orders GROUP BY 1")
def op_fn_decimal(spark, d):
    return table(spark, d, "orders").groupBy("o_custkey").agg(F.sum(F.col("o_totalprice").cast("decimal(18,2)")).cast("string").alias("total"))


@op("SELECT doc_id, coalesce(quality, -1) AS q, nullif(toxic, 0) AS t, quality IS NOT DISTINCT FROM toxic AS same FROM documents LEFT JOIN labels USING (doc_id)")
def op_fn_null(spark, d):
    j = table(spark, d, "documents").select("doc_id").join(table(spark, d, "labels"), "doc_id", "left")
    return j.select("doc_id", F.coalesce("quality", F.lit(-1)).alias("q"), F.nullif(F.col("toxic"), F.lit(0)).alias("t"), F.col("quality").eqNullSafe(F.col("toxic")).alias("same"))


@op("SELECT 'O' || o_orderkey AS s, md5('O' || o_orderkey || '|isIn|C' || o_custkey) AS seq FROM orders")
def op_fn_hash(spark, d):
    o = to_triples(table(spark, d, "orders"), "concat('O', o_orderkey)", "isIn", "concat('C', o_custkey)")
    return o.select("s", F.md5(F.concat_ws("|", *KEY).cast("binary")).alias("seq"))


# streaming

PACE = 240
_EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def _stream(spark, d, name, *columns):
    """The events, or some columns (event_id among them), in three files by id, a file a batch; `_batches`: how many there are."""
    path, e = _shared(spark, name), table(spark, d, "events")
    e = e.select(*columns) if columns else e
    e.repartitionByRange(3, "event_id").sortWithinPartitions("event_id").write.parquet(path)
    out = streaming.file_stream(spark, path, ", ".join(c for c in _EVENTS.split(", ") if not columns or c.split()[0] in columns))
    out._batches = len(spark.read.schema(out.schema).parquet(path).inputFiles())
    return out


@op("SELECT event_id, user_id FROM events")
def st_file_source(spark, d):
    return streaming.drain(_stream(spark, d, "files").select("event_id", "user_id"))


_BIN = "SELECT {start} AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2"


@op("SELECT date_trunc('day', ts)::TIMESTAMP AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def st_tumbling(spark, d):
    q = streaming.tumbling(_stream(spark, d, "tumbling"), "1 day", "60 days")
    return streaming.drain(q.select(F.col("window.start").cast("timestamp_ntz").alias("start"), "event_type", "n"), "complete")


@op("SELECT date_trunc('day', ts)::TIMESTAMP - INTERVAL 1 DAY * i AS start, event_type, count(*) AS n FROM events, range(2) t(i) GROUP BY 1, 2")
def st_sliding(spark, d):
    q = streaming.sliding(_stream(spark, d, "sliding"), "2 days", "1 day", "60 days")
    return streaming.drain(q.select(F.col("window.start").cast("timestamp_ntz").alias("start"), "event_type", "n"), "complete")


@op("WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS x FROM g) SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, x")
def st_session(spark, d):
    e = _stream(spark, d, "session", "event_id", "ts", "user_id")
    q = streaming.sessions(e, "6 hours", "60 days")
    return streaming.drain(q.select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("start"), "n"), "complete", e._batches)


@op("SELECT DISTINCT user_id, event_type FROM events")
def st_dedup(spark, d):
    q = streaming.dedup(_stream(spark, d, "dedup"), ["user_id", "event_type"], "60 days")
    return streaming.drain(q.select("user_id", "event_type"))


@op("SELECT event_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey")
def st_static_join(spark, d):
    c = table(spark, d, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    e = _stream(spark, d, "static", "event_id", "user_id")
    return streaming.drain(streaming.looked_up(e, c, "user_id").select("event_id", "c_mktsegment"))


@op(f"SELECT event_id, {TICK} AS tick FROM events WHERE ts IS NOT NULL")
def st_rate_source(spark, d):
    """The events at the pace of the rate source: each of its values releases an hour, PACE hours a batch."""
    e = table(spark, d, "events").select("event_id", tick_of("ts").alias("tick")).where("tick is not null")
    first, last = e.agg(F.min("tick"), F.max("tick")).first()
    if first is None:
        return e
    out, mark = _shared(spark, "rate_out"), _shared(spark, "rate_mark")
    values = spark.readStream.format("rate-micro-batch").option("rowsPerBatch", PACE).load().select("value")
    paced = values.join(e.withColumn("value", F.col("tick") - first), "value").select("event_id", "tick")
    for _ in range(0, last - first + 1, PACE):  # a run takes one batch
        paced.writeStream.format("parquet").option("path", out).option("checkpointLocation", mark).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema("event_id bigint, tick bigint").parquet(out)


@op("SELECT event_id, event_type FROM events")
def st_sinks(spark, d):
    """A stream into Parquet files with a checkpoint, read back; a second run on the same checkpoint adds nothing."""
    out, mark, s = _shared(spark, "sink"), _shared(spark, "mark"), _stream(spark, d, "sinks").select("event_id", "event_type")
    for _ in range(2):
        s.writeStream.format("parquet").option("path", out).option("checkpointLocation", mark).trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(out)


def _in_turn(spark, d, name, key):
    """The events in three files by a key, and a folder that gets one after the other."""
    path, inbox = _shared(spark, name), _shared(spark, f"{name}_inbox")
    table(spark, d, "events").repartitionByRange(3, key).sortWithinPartitions(key).write.parquet(path)
    files = [r[0] for r in spark.read.parquet(path).groupBy(F.col("_metadata.file_path").alias("f")).agg(F.min(key).alias("k")).orderBy("k").collect()]
    return [lambda f=f: spark.read.parquet(f).coalesce(1).write.mode("append").parquet(inbox) for f in files], inbox


@op("SELECT date_trunc('day', ts)::TIMESTAMP AS start, count(*) AS n FROM events GROUP BY 1 HAVING date_trunc('day', min(ts)) + INTERVAL 1 DAY <= (SELECT max(ts) FROM events) - INTERVAL 1 DAY")
def st_watermark_late(spark, d):
    """Daily counts that the watermark (one day) has closed, on files in the order of event time. The first file comes once
    more at the end: all its days are closed by then, so the late rows count nowhere."""
    puts, inbox = _in_turn(spark, d, "late", "ts")
    out, mark = _shared(spark, "late_out"), _shared(spark, "late_mark")
    for put in [*puts, puts[0]]:
        put()
        days = streaming.timed(streaming.file_stream(spark, inbox, _EVENTS)).withWatermark("at", "1 day").groupBy(F.window("at", "1 day")).agg(F.count(F.lit(1)).alias("n"))
        days.select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n").writeStream.format("parquet").option("path", out).option("checkpointLocation", mark).outputMode("append").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema("start timestamp_ntz, n bigint").parquet(out)


@op("SELECT a.event_id AS event_id, b.event_id AS other_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'error' AND b.event_type <> 'error' AND b.ts BETWEEN a.ts - INTERVAL 2 HOUR AND a.ts + INTERVAL 2 HOUR")
def st_stream_join(spark, d):
    """Two streams by user within two hours; watermarks bound what either side keeps."""
    side = lambda name: streaming.timed(_stream(spark, d, name)).withWatermark("at", "60 days")
    a = side("left").where("event_type = 'error'").select("event_id", F.col("user_id").alias("u"), F.col("at").alias("t"))
    b = side("right").where("event_type <> 'error'").select(F.col("event_id").alias("other_id"), "user_id", "at")
    met = a.join(b, F.expr("u = user_id AND at BETWEEN t - INTERVAL 2 HOURS AND t + INTERVAL 2 HOURS"))
    return streaming.drain(met.select("event_id", "other_id"))


@op(f"SELECT 'U' || user_id AS s, 'K' || json_extract_string(props, '$.k') AS o, max({TICK}) + 10 AS expires FROM events GROUP BY 1, 2")
def st_latest_tag(spark, d):
    """Keyed state per triple; the last row of each key is its tag."""
    e = streaming.timed(_stream(spark, d, "tags")).withWatermark("at", "60 days")
    s = e.select("at", F.concat(F.lit("U"), "user_id").alias("s"), F.concat(F.lit("K"), F.get_json_object("props", "$.k")).alias("o"), tick_of("ts").alias("tick"))
    got = streaming.drain(streaming.latest_tags(s, 10), "update")
    return got.groupBy("s", "o").agg(F.max("expires").alias("expires"))


@op(f"WITH {EV} SELECT 'K' || k AS s, 'crowd' AS p, count(*)::VARCHAR AS o, tick FROM ev GROUP BY k, tick")
def st_lift(spark, d):
    """Aggregate per spot and hour first, then triples."""
    e = streaming.timed(_stream(spark, d, "lift")).withWatermark("at", "60 days").withColumn("k", F.get_json_object("props", "$.k")).withColumn("tick", tick_of("ts"))
    q = e.groupBy("k", "tick").agg(F.count(F.lit(1)).alias("n"))
    return streaming.drain(q.select(F.concat(F.lit("K"), "k").alias("s"), F.lit("crowd").alias("p"), F.col("n").cast("string").alias("o"), "tick"), "complete")


@op(f"SELECT s, 'isIn' AS p, o, max(tick) + 10 AS expires FROM (SELECT 'U' || user_id AS s, 'K' || json_extract_string(props, '$.k') AS o, {TICK} AS tick FROM events) WHERE tick + 10 >= (SELECT max({TICK}) FROM events) GROUP BY s, o")
def st_maintain(spark, d):
    s = _stream(spark, d, "maintain").select(F.concat(F.lit("U"), "user_id").alias("s"), F.lit("isIn").alias("p"), F.concat(F.lit("K"), F.get_json_object("props", "$.k")).alias("o"), tick_of("ts").alias("tick"))
    empty = spark.createDataFrame([], "s string, p string, o string, expires bigint")
    return streaming.StreamingMaintainer(transitive("isIn"), empty, 10).drain(s, _shared(spark, "progress"))


@op(f"SELECT s, 'isIn' AS p, o, max(tick) + 10 AS expires FROM (SELECT 'U' || user_id AS s, 'K' || json_extract_string(props, '$.k') AS o, {TICK} AS tick FROM events) WHERE tick + 10 >= (SELECT max({TICK}) FROM events) GROUP BY s, o")
def st_recover(spark, d):
    """Maintenance that is broken off after the first file; another maintainer goes on from the folder and the stream's checkpoint."""
    puts, inbox = _in_turn(spark, d, "recover", "event_id")
    folder, mark = _shared(spark, "recover_state"), _shared(spark, "recover_mark")
    empty, m = spark.createDataFrame([], "s string, p string, o string, expires bigint"), None
    for put in puts:
        put()
        s = streaming.file_stream(spark, inbox, _EVENTS).select(F.concat(F.lit("U"), "user_id").alias("s"), F.lit("isIn").alias("p"), F.concat(F.lit("K"), F.get_json_object("props", "$.k")).alias("o"), tick_of("ts").alias("tick"))
        m = streaming.StreamingMaintainer(transitive("isIn"), empty, 10, folder)
        m.drain(s, mark)
    return m.state


# user functions


@op("SELECT 'O' || o_orderkey AS id, 'O' AS kind FROM orders")
def udf_term_kind(spark, d):
    f = fn.register(spark)["term_kind"]
    x = table(spark, d, "orders").select(F.concat(F.lit("O"), "o_orderkey").alias("id"))
    return x.select("id", f("id").alias("kind"))


@op("SELECT event_id, (floor(value)::BIGINT * 60)::BIGINT AS seconds FROM events")
def udf_parse_duration(spark, d):
    f = fn.register(spark)["parse_duration"]
    return table(spark, d, "events").select("event_id", f(F.concat(F.lit("PT"), F.floor("value").cast("string"), F.lit("M"))).alias("seconds"))


@op(f"WITH {EV} SELECT k, max(tick) + 10 AS expires FROM ev GROUP BY 1")
def udaf_best_tag(spark, d):
    return fn.best_tag(ev(spark, d).select("k", (F.col("tick") + 10).alias("expires")), ["k"])


@op(f"WITH {EV} SELECT event_id, tick + i AS live FROM ev, range(0, 3) t(i) WHERE tick < 50")
def udtf_window_ticks(spark, d):
    fn.register(spark)
    ev(spark, d).where("tick < 50").select("event_id", F.col("tick").cast("int").alias("tick")).createOrReplaceTempView("early")
    return spark.sql("SELECT event_id, live FROM early, LATERAL live_ticks(early.tick, 2)")


@op(f"WITH {EV} SELECT event_id, tick + i AS live FROM ev, range(0, 3) t(i)")
def udtf_window_ticks_whole(spark, d):
    fn.register(spark)
    ev(spark, d).select("event_id", F.col("tick").cast("int").alias("tick")).createOrReplaceTempView("every_event")
    return spark.sql("SELECT event_id, live FROM every_event, LATERAL live_ticks(every_event.tick, 2)")


@op(f"WITH RECURSIVE base AS (SELECT conv_id, 'T' || turn AS s, 'T' || (turn - 1) AS o FROM conversations WHERE turn > 0), c AS (SELECT conv_id, s, o FROM base UNION SELECT c.conv_id, c.s, b.o FROM c JOIN base b ON c.conv_id = b.conv_id AND c.o = b.s) SELECT conv_id, s, o FROM c")
def udf_small_closure(spark, d):
    c = table(spark, d, "conversations").where("turn > 0").select("conv_id", F.concat(F.lit("T"), "turn").alias("s"), F.concat(F.lit("T"), F.col("turn") - 1).alias("o"))
    return fn.small_closure(c, "conv_id")
