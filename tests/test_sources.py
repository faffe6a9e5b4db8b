"""Sources and sinks: queries equal SQL, round trips keep hard strings, plans prune and do not shuffle."""

import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from tests.test_queries import SF, duck, rows_of  # noqa: F401
from twinfold.plans import stores
from twinfold.runtime import Workspace
from twinfold.sources import feed, files

HARD = [(1, None), (2, ""), (3, 'a "quoted", text\nof two lines\r\n'), (4, "back\\slash and \\N inside"), (5, " spaces "), (6, "é漢😀"), (None, "x" * 200_000)]


@pytest.mark.parametrize("name", sorted(stores.QUERIES))
def test_store_query_equals_sql(spark, duck, name):  # noqa: F811
    df = entry.queries()[name](spark, SF)
    rel = duck.sql(entry.oracle_sql()[name])
    assert rows_of(df.columns, [tuple(r) for r in df.collect()]) == rows_of(rel.columns, rel.fetchall())


@pytest.mark.parametrize("kind", stores.FORMATS)
def test_hard_strings_come_back(spark, tmp_path, kind):
    rows = spark.createDataFrame(HARD, "doc_id long, text string")
    files.write(rows, kind, str(tmp_path / kind))
    back = files.read(spark, kind, str(tmp_path / kind), rows.schema)
    assert sorted(map(repr, (tuple(r) for r in back.collect()))) == sorted(map(repr, HARD))
    files.write(rows.limit(0), kind, str(tmp_path / "none"))
    assert files.read(spark, kind, str(tmp_path / "none"), rows.schema).count() == 0


def test_plans_of_stores(spark, tmp_path):
    rows = spark.range(1000).select(F.col("id").alias("doc_id"), (F.col("id") % 5).cast("int").alias("date_bin"))
    files.write_by_bin(rows, str(tmp_path / "bins"), "date_bin", spread=2)
    one = files.read(spark, "parquet", str(tmp_path / "bins"), "doc_id long, date_bin int").filter("date_bin = 3")
    assert one.count() == 200 and len(one.inputFiles()) >= 1
    assert "PartitionFilters: [isnotnull(date_bin" in one._jdf.queryExecution().toString()
    name = "twinfold_test_buckets"
    store = files.write_bucketed(rows.select("doc_id", F.sha1(F.col("date_bin").cast("string")).alias("key")), name, str(tmp_path / "keys"), "key", 4)
    try:
        grouped = store.groupBy("key").count()
        assert {r["count"] for r in grouped.collect()} == {200}
        assert "Exchange" not in grouped._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.sql(f"DROP TABLE IF EXISTS {name}")


def test_feed_steps_and_empty_feed(spark):
    ws = Workspace(spark, "t")
    feed.register(spark)
    rows = spark.createDataFrame([("add", i, None if i % 2 else "t", i) for i in range(20)], feed.SCHEMA)
    rows.repartition(5).write.parquet(ws.path("feed"))
    stream = spark.readStream.format("change_feed").option("path", ws.path("feed")).option("filesPerStep", "2").load()
    steps = []
    q = stream.writeStream.foreachBatch(lambda b, n: steps.append(b.count())).option("checkpointLocation", ws.path("state")).start()
    try:
        q.processAllAvailable()
    finally:
        q.stop()
    assert sum(steps) == 20 and len(steps) >= 3
    rows.limit(0).write.parquet(ws.path("none"))
    assert spark.read.format("change_feed").option("path", ws.path("none")).load().count() == 0
