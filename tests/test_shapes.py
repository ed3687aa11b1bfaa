import random

import pytest
from pyspark.sql import functions as F

from windowed_entailment.metrics import diff
from windowed_entailment.model import FOREVER, facts
from windowed_entailment.plans import evaluate, shapes
from windowed_entailment.rules import class_rules, owl_transitive_family, symmetric, transitive

FACTS = "s string, p string, o string, expires bigint"
rows = lambda df: sorted(map(tuple, df.collect()))


def test_a_class_is_written_once_and_not_derived_through_every_member(spark):
    """900 members of one class: the fixpoint derives 729 million pairs, the class has 810,000."""
    base = spark.range(1, 900).selectExpr("concat('D', id) AS s", "'sameAs' AS p", "'D0' AS o")
    got = evaluate.closure(transitive("sameAs") + symmetric("sameAs"), facts(base), store=False)
    assert (got.count(), got.select("s", "o").distinct().count()) == (810_000, 810_000)
    assert "_was" not in got._jdf.queryExecution().toString()


def test_texts_are_read_and_hashed_once(spark):
    from windowed_entailment import workloads

    held = {"spark.sql.adaptive.enabled": "false", "spark.sql.autoBroadcastJoinThreshold": "-1"}
    for k, v in held.items():
        spark.conf.set(k, v)
    try:
        plan = workloads.clique_edges(spark, "/root/testdata/sf0.001")._jdf.queryExecution().executedPlan().toString()
    finally:
        for k in held:
            spark.conf.unset(k)
    assert plan.count("FileScan") == 1 and plan.count("ReusedExchange") == 1


@pytest.mark.parametrize("tags", [(FOREVER,), (5, 9)])
def test_classes_equal_the_fixpoint(spark, tags, monkeypatch):
    monkeypatch.setattr(shapes, "PAIRS", 3)
    rng = random.Random(3)
    base = spark.createDataFrame([(f"n{rng.randrange(30)}", rng.choice(["sameAs", "subClassOf", "other"]), f"n{rng.randrange(30)}", rng.choice(tags)) for _ in range(40)] + [("n1", "sameAs", "n1", tags[0])], FACTS)
    prog = owl_transitive_family()
    assert rows(evaluate.closure(prog, base)) == rows(evaluate.seminaive(prog, None, base))


@pytest.mark.parametrize("pack", [1000, 2])
def test_layers_equal_the_fixpoint(spark, monkeypatch, pack):
    """A pool with several derivations, a cycle and different tags, layer by layer."""
    monkeypatch.setattr(evaluate, "BROADCAST_ROWS", 10)
    monkeypatch.setattr(shapes, "PACK", pack)
    rng = random.Random(5)
    edges = [(f"{a}{rng.randrange(n)}", "isIn", f"{b}{rng.randrange(m)}", rng.randrange(1, 20)) for a, n, b, m in (("L", 60, "O", 20), ("L", 60, "S", 5), ("O", 20, "C", 8), ("C", 8, "N", 3), ("S", 5, "N", 3), ("N", 3, "N", 3)) for _ in range(n)]
    base = spark.createDataFrame([*edges, ("a", "likes", "b", 3)], FACTS)
    stats = {}
    assert rows(evaluate.closure(transitive("isIn"), base, stats=stats)) == rows(evaluate.seminaive(transitive("isIn"), None, base))
    assert stats["rounds"] >= 3


RULES = class_rules(("rdfs2", "rdfs3", "rdfs5a", "rdfs6", "rdfs8", "rdfs9"))
SCHEMA = [("A", "subClassOf", "B", 30), ("B", "subClassOf", "C", 20), ("p", "domain", "A", FOREVER), ("q", "range", "B", 40), ("p", "subPropertyOf", "q", 50), ("q", "subPropertyOf", "r", FOREVER), ("x", "type", "A", 7)]


@pytest.mark.parametrize("more", [[], [("r", "subPropertyOf", "type", FOREVER)], [("type", "domain", "D", FOREVER)]])
def test_instances_under_a_schema_equal_the_fixpoint(spark, more):
    schema = evaluate.closure(class_rules(("rdfs5a", "rdfs8")), spark.createDataFrame(SCHEMA + more, FACTS))
    told = spark.createDataFrame([("a", "p", "b", 9), ("a", "q", "b", 60), ("c", "type", "A", 25), ("c", "type", "Z", 8), ("d", "s", "a", 4), ("a", "p", "b", 3)], FACTS)
    want = evaluate.closure(RULES, schema.unionByName(told))
    assert diff(evaluate.entailed(RULES, schema, told), want if not more else evaluate.latest(schema.unionByName(evaluate.seminaive(RULES, schema, told)))) == 0
    assert diff(evaluate.entailed(RULES, schema, told, ("type",)), evaluate.entailed(RULES, schema, told).where("p = 'type'")) == 0
    assert diff(evaluate.entailed(RULES, schema, told, ("q", "r")), evaluate.entailed(RULES, schema, told).where("p in ('q', 'r')")) == 0
    assert (shapes.consequences(RULES, schema, evaluate.seminaive) is None) == bool(more)


def test_tables_apart_equal_one_table_and_are_not_exchanged(spark):
    """A property below itself must not repeat the statement, and two ways to a property give one row, with the later tag."""
    more = [("p", "subPropertyOf", "p", FOREVER), ("p", "subPropertyOf", "r", 45)]
    schema = evaluate.closure(class_rules(("rdfs5a", "rdfs8")), spark.createDataFrame(SCHEMA + more, FACTS))
    rest = spark.createDataFrame([("c", "type", "A", 25), ("a", "p", "b", 9), ("a", "q", "b", 3)], FACTS)
    apart = (spark.createDataFrame([("d", "p", "e", 60), ("d", "p", "f", 70)], FACTS), spark.createDataFrame([("g", "q", "e", 8), ("h", "s", "e", 2)], FACTS))
    table, every = shapes.consequences(RULES, schema, evaluate.seminaive), evaluate.union([rest, *apart])
    for goals in (None, ("type",), ("p", "q", "r")):
        assert rows(shapes.under(schema, rest, table, goals, apart)) == rows(shapes.under(schema, every, table, goals))
    assert rows(shapes.under(schema, rest.limit(0), table, ("q", "r"), apart)) == [("d", "q", "e", 50), ("d", "q", "f", 50), ("d", "r", "e", 50), ("d", "r", "f", 50), ("g", "q", "e", 8), ("g", "r", "e", 8)]


def test_statements_that_change_the_schema_are_followed(spark):
    schema = spark.createDataFrame([("A", "subClassOf", "B", FOREVER)], FACTS)
    told = spark.createDataFrame([("B", "subClassOf", "C", FOREVER), ("a", "type", "A", FOREVER)], FACTS)
    assert {r.o for r in evaluate.entailed(RULES, schema, told).where("s = 'a'").collect()} == {"A", "B", "C"}


def test_rounds_of_a_large_fixpoint_leave_one_table(spark, tmp_path, monkeypatch):
    from windowed_entailment import model

    monkeypatch.setattr(model, "shared_folder", lambda _: str(tmp_path))
    base = spark.range(9).select(F.concat(F.lit("n"), "id").alias("s"), F.lit("p").alias("p"), F.concat(F.lit("n"), F.col("id") + 1).alias("o"))
    got = evaluate.closure(transitive("p"), facts(base))
    assert got.count() == 45 and len(list((tmp_path / "facts").iterdir())) == 2  # what is stated, and the closure
