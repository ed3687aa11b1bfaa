import pytest
from pyspark.sql import functions as F

from windowed_entailment import streaming

D = "/root/testdata/sf0.001"


def source(spark, tmp_path, files):
    """A stream of one file per list of (s, o, tick)."""
    schema = "s string, o string, tick bigint"
    for rows in files:
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    at = F.timestamp_millis(F.lit(streaming.ORIGIN_MS) + F.col("tick") * 3_600_000)
    return streaming.file_stream(spark, str(tmp_path / "in"), schema).withColumn("at", at)


@pytest.mark.parametrize("name", ["st_file_source", "st_static_join", "st_session", "st_rate_source"])
def test_drained_rows_are_in_files_and_equal_sql(spark, name):
    import duckdb

    from windowed_entailment import registry

    con = duckdb.connect()
    for t in ("events", "customer"):
        con.execute(f"CREATE VIEW {t} AS FROM '{D}/{t}.parquet'")
    got = registry.QUERIES[name](spark, D)
    assert got.inputFiles()  # a memory sink has all rows on the driver and no file
    assert sorted(map(tuple, got.collect())) == sorted(con.execute(registry.SQL[name]).fetchall())


def test_drain_keeps_every_update_and_the_last_complete_batch(spark, tmp_path):
    s = source(spark, tmp_path, [[("a", "x", 1)], [("a", "x", 3)], [("b", "x", 2)]])
    n = s.groupBy("s").agg(F.count(F.lit(1)).alias("n"))
    assert sorted(map(tuple, streaming.drain(n, "complete").collect())) == [("a", 2), ("b", 1)]
    assert sorted(map(tuple, streaming.drain(n, "update").collect())) == [("a", 1), ("a", 2), ("b", 1)]


def test_complete_batches_before_the_last_are_not_written(spark, tmp_path, monkeypatch):
    from pyspark.sql.readwriter import DataFrameWriter

    written, put = [], DataFrameWriter.parquet
    monkeypatch.setattr(DataFrameWriter, "parquet", lambda self, path, *a, **b: (written.append(path), put(self, path, *a, **b))[1])
    s = source(spark, tmp_path, [[("a", "x", 1)], [("a", "x", 3)], [("b", "x", 2)]])
    n, began = s.groupBy("s").agg(F.count(F.lit(1)).alias("n")), len(written)
    assert sorted(map(tuple, streaming.drain(n, "complete", 3).collect())) == [("a", 2), ("b", 1)]
    assert [p[-7:] for p in written[began:]] == ["batch=2"]
    with pytest.raises(ValueError):
        streaming.drain(n, "complete", 4)


def test_a_stream_meets_a_table_without_a_broadcast(spark):
    e, c = spark.range(9).withColumnRenamed("id", "k"), spark.range(5).selectExpr("id AS k", "id AS v")
    got = streaming.looked_up(e, c, "k")
    assert "Broadcast" not in got._jdf.queryExecution().executedPlan().toString() and got.count() == 5


def test_tags_of_many_triples_share_a_call_and_lapse(spark, tmp_path, monkeypatch):
    """One group for all triples, nulls among the keys; a tag that the watermark has passed no longer counts (b), later rows are dropped (a)."""
    s = source(spark, tmp_path, [[("a", "x", 5), ("a", "x", 2), (None, "x", 1), ("b", "y", 3)], [("a", "x", 4), ("c", "z", 90)], [("b", "y", 1), ("c", "z", 80)], [("a", "x", 1)]])
    got = streaming.drain(streaming.latest_tags(s.withWatermark("at", "60 hours"), 10, groups=1), "update")
    assert sorted((r.s or "", r.o, r.expires) for r in got.collect()) == [("", "x", 11), ("a", "x", 15), ("a", "x", 15), ("b", "y", 11), ("b", "y", 13), ("c", "z", 100), ("c", "z", 100)]
