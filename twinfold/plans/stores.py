"""Queries over sources and sinks, with SQL: what is written by a sink and read back equals the table."""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twinfold.operators import near
from twinfold.runtime import Workspace, table
from twinfold.sources import feed, files

QUERIES, ORACLES = {}, {}

FORMATS = ("parquet", "orc", "csv", "json")


def query(sql: str):
    def register(f):
        QUERIES[f.__name__], ORACLES[f.__name__] = f, sql
        return f

    return register


_SUMS = "SELECT '{}' AS format, count(*) AS n, sum(o_orderkey)::BIGINT AS keys, round(sum(o_totalprice), 2) AS price, count(DISTINCT o_orderpriority) AS priorities FROM orders"


@query(" UNION ALL ".join(_SUMS.format(k) for k in FORMATS))
def src_formats(spark: SparkSession, sf: str) -> DataFrame:
    """Orders through each file format and back, read with the schema given."""
    ws, rows = Workspace(spark, "formats"), table(spark, sf, "orders").select("o_orderkey", "o_totalprice", "o_orderpriority")
    sums = []
    for kind in FORMATS:
        files.write(rows, kind, ws.path(kind))
        back = files.read(spark, kind, ws.path(kind), rows.schema)
        sums.append(back.agg(F.count("*").alias("n"), F.sum("o_orderkey").cast("long").alias("keys"), F.round(F.sum("o_totalprice"), 2).alias("price"), F.countDistinct("o_orderpriority").alias("priorities")).select(F.lit(kind).alias("format"), "n", "keys", "price", "priorities"))
    return reduce(DataFrame.unionByName, sums)


@query("SELECT doc_id, md5(text) AS text_md5, source FROM documents")
def snk_json_lines(spark, sf):
    """Whole texts as JSON lines and back."""
    ws, rows = Workspace(spark, "lines"), table(spark, sf, "documents").select("doc_id", "text", "source")
    files.write(rows, "json", ws.path("json"))
    return files.read(spark, "json", ws.path("json"), rows.schema).select("doc_id", F.md5("text").alias("text_md5"), "source")


@query("SELECT length(line)::BIGINT AS chars, count(*) AS lines FROM (SELECT unnest(string_split(text, chr(10))) AS line FROM documents) GROUP BY 1")
def src_text_lines(spark, sf):
    """Texts as plain text files, read line by line."""
    ws = Workspace(spark, "text")
    files.write(table(spark, sf, "documents").filter("text is not null").select(F.col("text").alias("value")), "text", ws.path("text"))
    return files.read(spark, "text", ws.path("text"), "value string").groupBy(F.length("value").cast("long").alias("chars")).agg(F.count("*").alias("lines"))


@query("SELECT date_diff('day', DATE '1980-01-01', DATE '2002-08-01' + (doc_id % 92)::INT)::INT // 42 AS date_bin, count(*) AS docs, sum(n_chars)::BIGINT AS chars FROM documents GROUP BY 1")
def snk_date_bins(spark, sf):
    """A store in folders by bins of six weeks; a bin's rows come from its own folder."""
    ws = Workspace(spark, "bins")
    day = F.datediff(near.stand_in_date(F.col("doc_id")), F.lit("1980-01-01").cast("date"))
    files.write_by_bin(table(spark, sf, "documents").select("doc_id", "n_chars", F.floor(day / 42).cast("int").alias("date_bin")), ws.path("bins"), "date_bin", spread=4)
    store = files.read(spark, "parquet", ws.path("bins"), "doc_id long, n_chars long, date_bin int")
    return store.groupBy("date_bin").agg(F.count("*").alias("docs"), F.sum("n_chars").cast("long").alias("chars"))


@query("SELECT key, count(*) AS copies, min(doc_id) AS first_doc FROM (SELECT doc_id, sha1(coalesce(text, '')) AS key FROM documents) GROUP BY key HAVING count(*) > 1")
def snk_bucketed(spark, sf):
    """A store bucketed by key; groups of equal keys are formed without another shuffle."""
    ws = Workspace(spark, "buckets")
    keyed = table(spark, sf, "documents").select("doc_id", F.sha1(F.coalesce("text", F.lit(""))).alias("key"))
    store = files.write_bucketed(keyed, f"twinfold_keys_{uuid.uuid4().hex[:12]}", ws.path("keys"), "key", 8)
    return store.groupBy("key").agg(F.count("*").alias("copies"), F.min("doc_id").alias("first_doc")).filter("copies > 1")


def _write_feed(spark: SparkSession, sf: str, ws: Workspace) -> str:
    """Adds of all documents, reloads of every 89th and removals of every 97th, in that order."""
    d = table(spark, sf, "documents").select("doc_id", "text")
    one = lambda op, rows, text, step: rows.select(F.lit(op).alias("op"), F.col("doc_id").cast("long").alias("doc_id"), text.alias("text"), (F.col("doc_id") * 3 + step).cast("long").alias("seq"))
    log = one("add", d, F.col("text"), 0).unionByName(one("reload", d.filter("doc_id % 89 = 0"), F.concat("text", F.lit(" reloaded")), 1)).unionByName(one("remove", d.filter("doc_id % 97 = 0"), F.lit(None).cast("string"), 2))
    log.write.mode("overwrite").parquet(ws.path("feed"))
    feed.register(spark)
    return ws.path("feed")


_STATE = "SELECT doc_id, (length(text) + CASE WHEN doc_id % 89 = 0 THEN 9 ELSE 0 END)::BIGINT AS chars FROM documents WHERE doc_id % 97 <> 0"


def _newest(log: DataFrame) -> DataFrame:
    last = log.groupBy("doc_id").agg(F.max_by(F.struct("op", F.length("text").alias("chars")), "seq").alias("last"))
    return last.filter("last.op <> 'remove'").select("doc_id", F.col("last.chars").cast("long").alias("chars"))


@query(_STATE)
def src_change_feed(spark, sf):
    """The change feed as a batch, compacted to the newest state of each document."""
    return _newest(spark.read.format("change_feed").option("path", _write_feed(spark, sf, Workspace(spark, "feed"))).load())


@query(_STATE)
def src_change_stream(spark, sf):
    """The change feed as a stream of several steps; each step's rows go to a folder of their own."""
    ws = Workspace(spark, "feed")
    stream = spark.readStream.format("change_feed").option("path", _write_feed(spark, sf, ws)).option("filesPerStep", "2").load()
    q = stream.writeStream.foreachBatch(lambda batch, n: batch.write.mode("overwrite").parquet(ws.path(f"seen/step={n}"))).option("checkpointLocation", ws.path("state")).start()
    try:
        q.processAllAvailable()
    finally:
        q.stop()
    return _newest(spark.read.parquet(ws.path("seen")))
