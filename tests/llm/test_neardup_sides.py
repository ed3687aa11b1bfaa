from windowed_entailment.llm import neardup


def test_sets_that_no_pair_asks_for_stay_out_of_exchanges(spark):
    rows = spark.range(1000).selectExpr("id AS rep", "array(id) AS full")
    got = neardup._only(rows, spark.createDataFrame([(3,), (3,), (5,)], "rep bigint"))
    assert sorted(map(tuple, got.collect())) == [(3, [3]), (5, [5])]
    assert "Broadcast" in got._jdf.queryExecution().toString() and "hashpartitioning" not in got._jdf.queryExecution().toString()
