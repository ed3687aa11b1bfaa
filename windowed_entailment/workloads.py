"""The paper's workloads on the given tables. Node ids are a kind prefix and a key; one property unless said otherwise."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .sources import table, to_triples
from .windows import tick_of

RANGE = 10


def _union(*parts: DataFrame) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def forest_edges(spark: SparkSession, d: str) -> DataFrame:
    """line isIn order isIn customer isIn nation isIn region."""
    return _union(
        to_triples(table(spark, d, "lineitem").select("l_orderkey", "l_linenumber").distinct(), "concat('L', l_orderkey, '.', l_linenumber)", "isIn", "concat('O', l_orderkey)"),
        to_triples(table(spark, d, "orders"), "concat('O', o_orderkey)", "isIn", "concat('C', o_custkey)"),
        to_triples(table(spark, d, "customer"), "concat('C', c_custkey)", "isIn", "concat('N', c_nationkey)"),
        to_triples(table(spark, d, "nation"), "concat('N', n_nationkey)", "isIn", "concat('R', n_regionkey)"),
    )


def dag_edges(spark: SparkSession, d: str) -> DataFrame:
    """The forest and line isIn supplier isIn nation: facts with several derivations."""
    return _union(
        forest_edges(spark, d),
        to_triples(table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_suppkey").distinct(), "concat('L', l_orderkey, '.', l_linenumber)", "isIn", "concat('SU', l_suppkey)"),
        to_triples(table(spark, d, "supplier"), "concat('SU', s_suppkey)", "isIn", "concat('N', s_nationkey)"),
    )


def mobility_stream(spark: SparkSession, d: str) -> DataFrame:
    """user isIn spot, spot isIn event type, by hour."""
    ev = table(spark, d, "events").select("user_id", "event_type", F.get_json_object("props", "$.k").alias("k"), tick_of("ts").alias("tick"))
    edge = lambda s, o: ev.select(F.expr(s).alias("s"), F.lit("isIn").alias("p"), F.expr(o).alias("o"), "tick")
    return edge("concat('U', user_id)", "concat('K', k)").unionByName(edge("concat('K', k)", "concat('E', event_type)"))


def mobility_background(spark: SparkSession, d: str) -> DataFrame:
    """user isIn nation isIn region, event type isIn the one site."""
    return _union(
        to_triples(table(spark, d, "customer"), "concat('U', c_custkey)", "isIn", "concat('N', c_nationkey)"),
        to_triples(table(spark, d, "nation"), "concat('N', n_nationkey)", "isIn", "concat('R', n_regionkey)"),
        to_triples(table(spark, d, "events").select("event_type").distinct(), "concat('E', event_type)", "isIn", "'S1'"),
    )


def order_stream(spark: SparkSession, d: str) -> DataFrame:
    """order isIn customer, by day since 1995-01-01."""
    o = table(spark, d, "orders").select("o_orderkey", "o_custkey", tick_of("o_orderdate", "DAY", "1995-01-01 00:00:00").alias("tick"))
    return o.select(F.expr("concat('O', o_orderkey)").alias("s"), F.lit("isIn").alias("p"), F.expr("concat('C', o_custkey)").alias("o"), "tick")


def chain_edges(spark: SparkSession, d: str) -> DataFrame:
    """Each turn follows the one before."""
    c = table(spark, d, "conversations").select("conv_id", "turn").where("turn > 0")
    return to_triples(c, "concat('T', conv_id, '.', turn)", "follows", "concat('T', conv_id, '.', turn - 1)")


def clique_edges(spark: SparkSession, d: str) -> DataFrame:
    """Documents of equal text: each is the same as the first of its group (closure makes the clique)."""
    # Texts are read and hashed once: h can't be null, so no side of the join gets a filter of its own, and both read one exchange.
    h = F.coalesce(F.md5(F.col("text").cast("binary")), F.lit("")).alias("h")
    docs = table(spark, d, "documents").where("doc_id is not null and text is not null").select("doc_id", h).repartition("h")
    first = docs.groupBy("h").agg(F.min("doc_id").alias("f")).where("f is not null")
    return to_triples(docs.join(first, "h").where("doc_id <> f"), "concat('D', doc_id)", "sameAs", "concat('D', f)")


def web_edges(spark: SparkSession, d: str) -> DataFrame:
    """page isIn host isIn suffix (the host without its first label)."""
    p = table(spark, d, "pages").select("page_id", F.regexp_extract("url", "^https?://([^/?#]+)", 1).alias("h"))
    hosts = p.select("h").distinct()
    return to_triples(p, "concat('P', page_id)", "isIn", "concat('H', h)").unionByName(to_triples(hosts.withColumn("x", F.regexp_replace("h", r"^[^.]*\.", "")), "concat('H', h)", "isIn", "concat('X', x)"))


def ontology(spark: SparkSession, d: str) -> DataFrame:
    """Classes and properties with domains, ranges and super-properties."""
    part = table(spark, d, "part").select(F.regexp_replace("p_type", " ", "_").alias("t"), F.regexp_replace("p_brand", " ", "_").alias("b")).distinct()
    segment = table(spark, d, "customer").select(F.regexp_replace("c_mktsegment", " ", "_").alias("g")).distinct()
    status = table(spark, d, "orders").select("o_orderstatus").distinct()
    fixed = spark.createDataFrame(
        [
            ("Customer", "subClassOf", "Agent"), ("Supplier", "subClassOf", "Agent"),
            ("placedBy", "domain", "Order"), ("placedBy", "range", "Customer"), ("hasItem", "domain", "Order"), ("hasItem", "range", "Item"), ("suppliedBy", "domain", "Item"), ("suppliedBy", "range", "Supplier"),
            ("Order", "subClassOf", "Deal"), ("placedBy", "subPropertyOf", "involves"), ("suppliedBy", "subPropertyOf", "involves"), ("hasItem", "subPropertyOf", "mentions"), ("involves", "subPropertyOf", "relatedTo"), ("mentions", "subPropertyOf", "relatedTo"),
        ],
        "s string, p string, o string",
    )
    return _union(
        fixed,
        to_triples(segment, "concat('G_', g)", "subClassOf", "'Customer'"),
        to_triples(part.select("t").distinct(), "concat('T_', t)", "subClassOf", "'Item'"),
        to_triples(part, "concat('B_', t, '_', b)", "subClassOf", "concat('T_', t)"),
        to_triples(status, "concat('ST_', o_orderstatus)", "subClassOf", "'Order'"),
    )


def instances(spark: SparkSession, d: str) -> DataFrame:
    """Typed customers, parts and orders, and their statements."""
    return _union(
        to_triples(table(spark, d, "customer"), "concat('C', c_custkey)", "type", "concat('G_', replace(c_mktsegment, ' ', '_'))"),
        to_triples(table(spark, d, "part"), "concat('P', p_partkey)", "type", "concat('B_', replace(p_type, ' ', '_'), '_', replace(p_brand, ' ', '_'))"),
        to_triples(table(spark, d, "orders"), "concat('O', o_orderkey)", "type", "concat('ST_', o_orderstatus)"),
        to_triples(table(spark, d, "orders"), "concat('O', o_orderkey)", "placedBy", "concat('C', o_custkey)"),
    )


def whole_ontology(spark: SparkSession, d: str) -> DataFrame:
    """The ontology and the classes of documents: by language, by source, reviewed ones."""
    docs = table(spark, d, "documents")
    fixed = spark.createDataFrame([("GoodQuality", "subClassOf", "Reviewed"), ("Toxic", "subClassOf", "Reviewed"), ("hasPart", "type", "ContainerMembershipProperty")], "s string, p string, o string")
    return _union(
        ontology(spark, d),
        fixed,
        to_triples(docs.select("lang").distinct(), "concat('LG_', replace(lang, ' ', '_'))", "subClassOf", "'Document'"),
        to_triples(docs.select("source").distinct(), "concat('SRC_', replace(source, ' ', '_'))", "subClassOf", "'Document'"),
    )


def whole_instances(spark: SparkSession, d: str) -> DataFrame:
    """The instances, the statements of order lines (repeated where lines repeat them), and typed documents."""
    line, docs, labels = table(spark, d, "lineitem"), table(spark, d, "documents"), table(spark, d, "labels")
    return _union(
        instances(spark, d),
        to_triples(line, "concat('O', l_orderkey)", "hasItem", "concat('P', l_partkey)"),
        to_triples(line, "concat('P', l_partkey)", "suppliedBy", "concat('SU', l_suppkey)"),
        to_triples(docs, "concat('D', doc_id)", "type", "concat('LG_', replace(lang, ' ', '_'))"),
        to_triples(docs, "concat('D', doc_id)", "type", "concat('SRC_', replace(source, ' ', '_'))"),
        to_triples(labels.where("quality = 1"), "concat('D', doc_id)", "type", "'GoodQuality'"),
        to_triples(labels.where("toxic = 1"), "concat('D', doc_id)", "type", "'Toxic'"),
    )


def whole_statements(spark: SparkSession, d: str) -> list[DataFrame]:
    """The statements of orders and order lines once each, a table per property. Keys are made distinct as numbers; the prefixes tell
    the tables' (s, o) apart."""
    line, orders = table(spark, d, "lineitem"), table(spark, d, "orders")
    return [
        to_triples(orders.select("o_orderkey", "o_custkey").distinct(), "concat('O', o_orderkey)", "placedBy", "concat('C', o_custkey)"),
        to_triples(line.select("l_orderkey", "l_partkey").distinct(), "concat('O', l_orderkey)", "hasItem", "concat('P', l_partkey)"),
        to_triples(line.select("l_partkey", "l_suppkey").distinct(), "concat('P', l_partkey)", "suppliedBy", "concat('SU', l_suppkey)"),
    ]


TIMELINE = [("A", "isIn", "B", 1), ("B", "isIn", "C", 2), ("C", "isIn", "D", 3), ("A", "isIn", "E", 4), ("E", "isIn", "D", 4)]


def timeline(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(TIMELINE, "s string, p string, o string, tick bigint")


# SQL of the same relations, as common table expressions for DuckDB.
SQL = {
    "forest": "SELECT DISTINCT 'L' || l_orderkey || '.' || l_linenumber AS s, 'O' || l_orderkey AS o FROM lineitem UNION SELECT 'O' || o_orderkey, 'C' || o_custkey FROM orders UNION SELECT 'C' || c_custkey, 'N' || c_nationkey FROM customer UNION SELECT 'N' || n_nationkey, 'R' || n_regionkey FROM nation",
    "mobility": "SELECT 'U' || user_id AS s, 'K' || json_extract_string(props, '$.k') AS o, datediff('hour', TIMESTAMP '2024-01-01', ts) AS tick FROM events UNION ALL SELECT 'K' || json_extract_string(props, '$.k'), 'E' || event_type, datediff('hour', TIMESTAMP '2024-01-01', ts) FROM events",
    "background": "SELECT 'U' || c_custkey AS s, 'N' || c_nationkey AS o FROM customer UNION SELECT 'N' || n_nationkey, 'R' || n_regionkey FROM nation UNION SELECT DISTINCT 'E' || event_type, 'S1' FROM events",
    "chain": "SELECT 'T' || conv_id || '.' || turn AS s, 'T' || conv_id || '.' || (turn - 1) AS o FROM conversations WHERE turn > 0",
    "cliques": "SELECT 'D' || doc_id AS s, 'D' || f AS o FROM (SELECT doc_id, min(doc_id) OVER (PARTITION BY text) AS f FROM documents) WHERE doc_id <> f",
    "web": "SELECT 'P' || page_id AS s, 'H' || regexp_extract(url, '^https?://([^/?#]+)', 1) AS o FROM pages UNION SELECT DISTINCT 'H' || regexp_extract(url, '^https?://([^/?#]+)', 1), 'X' || regexp_replace(regexp_extract(url, '^https?://([^/?#]+)', 1), '^[^.]*\\.', '') FROM pages",
}
SQL["dag"] = SQL["forest"] + " UNION SELECT DISTINCT 'L' || l_orderkey || '.' || l_linenumber, 'SU' || l_suppkey FROM lineitem UNION SELECT 'SU' || s_suppkey, 'N' || s_nationkey FROM supplier"
