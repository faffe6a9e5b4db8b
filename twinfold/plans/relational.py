"""Relational operators around the methods, one query each, with SQL."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from twinfold.operators import groups
from twinfold.runtime import Workspace, table

QUERIES, ORACLES = {}, {}


def query(sql: str | None = None, name: str | None = None):
    def register(f):
        QUERIES[name or f.__name__] = f
        if sql:
            ORACLES[name or f.__name__] = sql
        return f

    return register


@query("SELECT doc_id, n_chars FROM documents WHERE n_chars BETWEEN 500 AND 2000")
def op_scan_prune(spark, sf):
    return table(spark, sf, "documents").filter(F.col("n_chars").between(500, 2000)).select("doc_id", "n_chars")


@query("SELECT o_orderkey, CASE WHEN o_totalprice >= 200000 THEN 'high' WHEN o_totalprice >= 50000 THEN 'mid' ELSE 'low' END AS band, coalesce(nullif(o_orderstatus, 'P'), '-') AS status, o_orderpriority IN ('1-URGENT', '2-HIGH') AS urgent, o_orderpriority LIKE '%IGH' AS liked, regexp_matches(o_orderpriority, '^[0-9]-[M-N]') AS matched FROM orders")
def op_case_null_in_like(spark, sf):
    o = table(spark, sf, "orders")
    p, price = F.col("o_orderpriority"), F.col("o_totalprice")
    band = F.when(price >= 200000, "high").when(price >= 50000, "mid").otherwise("low")
    return o.select("o_orderkey", band.alias("band"), F.coalesce(F.nullif("o_orderstatus", F.lit("P")), F.lit("-")).alias("status"), p.isin("1-URGENT", "2-HIGH").alias("urgent"), p.like("%IGH").alias("liked"), p.rlike("^[0-9]-[M-N]").alias("matched"))


JOINS = {"inner": "JOIN", "left": "LEFT JOIN", "full": "FULL JOIN"}


def _join(how):
    def run(spark, sf):
        o, c = table(spark, sf, "orders").filter("o_totalprice > 100000"), table(spark, sf, "customer").filter("c_acctbal > 0")
        return o.join(c, F.col("o_custkey") == F.col("c_custkey"), how).select("o_orderkey", "c_custkey") if how in JOINS else o.join(c, F.col("o_custkey") == F.col("c_custkey"), f"left_{how}").select("o_orderkey")

    return run


for _how, _sql in JOINS.items():
    query(f"SELECT o_orderkey, c_custkey FROM (SELECT * FROM orders WHERE o_totalprice > 100000) {_sql} (SELECT * FROM customer WHERE c_acctbal > 0) ON o_custkey = c_custkey", f"op_join_{_how}")(_join(_how))
for _how, _sql in (("semi", "IN"), ("anti", "NOT IN")):
    query(f"SELECT o_orderkey FROM orders WHERE o_totalprice > 100000 AND o_custkey {_sql} (SELECT c_custkey FROM customer WHERE c_acctbal > 0)", f"op_join_{_how}")(_join(_how))


def _hinted(hint):
    def run(spark, sf):
        li, p = table(spark, sf, "lineitem"), table(spark, sf, "part")
        return li.join(p.hint(hint), F.col("l_partkey") == F.col("p_partkey")).groupBy("l_returnflag").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))

    return run


for _name, _hint in (("broadcast", "broadcast"), ("merge", "merge"), ("shuffle_hash", "shuffle_hash")):
    query("SELECT l_returnflag, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1", f"op_join_{_name}")(_hinted(_hint))


@query("SELECT a.n_nationkey AS x, b.n_nationkey AS y FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey")
def op_join_theta(spark, sf):
    n = table(spark, sf, "nation").select("n_nationkey")
    return n.select(F.col("n_nationkey").alias("x")).join(n.select(F.col("n_nationkey").alias("y")), F.col("x") < F.col("y"))


def range_join(left: DataFrame, right: DataFrame, key: str, x: str, y: str, reach: int) -> DataFrame:
    """Equal keys and |x - y| <= reach, x and y whole numbers: rows meet in bins of the reach, then exactly."""
    bins = lambda c: F.floor(F.col(c) / (reach + 1))
    near = right.withColumn("__bin", F.explode(F.array(bins(y) - 1, bins(y), bins(y) + 1)))
    return left.withColumn("__bin", bins(x)).join(near, [key, "__bin"]).filter(F.abs(F.col(x) - F.col(y)) <= reach).drop("__bin")


@query("SELECT a.o_orderkey AS x, b.o_orderkey AS y FROM orders a JOIN orders b ON a.o_custkey = b.o_custkey AND a.o_orderkey < b.o_orderkey AND abs(date_diff('day', a.o_orderdate::DATE, b.o_orderdate::DATE)) <= 42")
def op_join_range(spark, sf):
    o = table(spark, sf, "orders").select(F.col("o_custkey").alias("k"), "o_orderkey", F.datediff(F.col("o_orderdate").cast("date"), F.lit("1990-01-01").cast("date")).alias("d"))
    a, b = o.select("k", F.col("o_orderkey").alias("x"), F.col("d").alias("dx")), o.select("k", F.col("o_orderkey").alias("y"), F.col("d").alias("dy"))
    return range_join(a, b, "k", "dx", "dy", 42).filter("x < y").select("x", "y")


@query("SELECT p.event_id, max(v.event_id) AS view_id FROM events p LEFT JOIN events v ON v.user_id = p.user_id AND v.event_type = 'view' AND v.event_id < p.event_id WHERE p.event_type = 'purchase' GROUP BY 1")
def op_join_asof(spark, sf):
    """For each purchase the latest earlier view of its user: one window over the union, no join."""
    e = table(spark, sf, "events").select("event_id", "user_id", "event_type")
    seen = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, -1))
    return e.withColumn("view_id", seen).filter("event_type = 'purchase'").select("event_id", "view_id")


AGG = "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM lineitem GROUP BY {by}"


def _revenue(df):
    return df.agg(F.count("*").alias("n"), F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"))


@query(AGG.format(by="1, 2"))
def op_agg_partial(spark, sf):
    return _revenue(table(spark, sf, "lineitem").groupBy("l_returnflag", "l_linestatus"))


@query("SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1")
def op_agg_distinct(spark, sf):
    return table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers"))


@query("SELECT l_linestatus, count(*) FILTER (WHERE l_discount > 0.05) AS discounted, count(*) FILTER (WHERE l_quantity < 10) AS small FROM lineitem GROUP BY 1")
def op_agg_filter(spark, sf):
    return table(spark, sf, "lineitem").groupBy("l_linestatus").agg(F.count_if(F.col("l_discount") > 0.05).alias("discounted"), F.count_if(F.col("l_quantity") < 10).alias("small"))


for _name, _by in (("grouping_sets", "GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())"), ("cube", "CUBE (l_returnflag, l_linestatus)"), ("rollup", "ROLLUP (l_returnflag, l_linestatus)")):
    _text = AGG.format(by=_by).replace("count(*) AS n", "grouping(l_returnflag)::INT AS gf, grouping(l_linestatus)::INT AS gs, count(*) AS n")

    def _grouped(spark, sf, text=_text.replace("::INT", "")):
        table(spark, sf, "lineitem").createOrReplaceTempView("lineitem_view")
        return spark.sql(text.replace("FROM lineitem", "FROM lineitem_view")).withColumn("gf", F.col("gf").cast("int")).withColumn("gs", F.col("gs").cast("int"))

    query(_text, f"op_{_name}")(_grouped)


@query("SELECT l_returnflag, count(*) FILTER (WHERE l_linestatus = 'O') AS o, count(*) FILTER (WHERE l_linestatus = 'F') AS f FROM lineitem GROUP BY 1")
def op_pivot(spark, sf):
    p = table(spark, sf, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["O", "F"]).count()
    return p.select("l_returnflag", F.coalesce("O", F.lit(0).cast("long")).alias("o"), F.coalesce("F", F.lit(0).cast("long")).alias("f"))


def _orders(spark, sf):
    return table(spark, sf, "orders").withColumn("day", F.datediff(F.col("o_orderdate").cast("date"), F.lit("1990-01-01").cast("date")))


def by_customer():
    return Window.partitionBy("o_custkey").orderBy("day", "o_orderkey")


DAY = "date_diff('day', DATE '1990-01-01', o_orderdate::DATE)"
OVER = f"OVER (PARTITION BY o_custkey ORDER BY {DAY}, o_orderkey"


@query(f"SELECT o_orderkey, row_number() {OVER})::INT AS rn, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority)::INT AS rk, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority)::INT AS dr, round(percent_rank() {OVER}), 6) AS pr FROM orders")
def op_win_rank(spark, sf):
    p = Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return _orders(spark, sf).select("o_orderkey", F.row_number().over(by_customer()).alias("rn"), F.rank().over(p).alias("rk"), F.dense_rank().over(p).alias("dr"), F.round(F.percent_rank().over(by_customer()), 6).alias("pr"))


@query(f"SELECT o_orderkey, lag(o_orderkey) {OVER}) AS before, lead(o_orderkey) {OVER}) AS after, first_value(o_orderkey) {OVER}) AS first_key, last_value(o_orderkey) {OVER}) AS last_key FROM orders")
def op_win_lag(spark, sf):
    return _orders(spark, sf).select("o_orderkey", F.lag("o_orderkey").over(by_customer()).alias("before"), F.lead("o_orderkey").over(by_customer()).alias("after"), F.first("o_orderkey").over(by_customer()).alias("first_key"), F.last("o_orderkey").over(by_customer()).alias("last_key"))


@query(f"SELECT o_orderkey, round(sum(o_totalprice) {OVER} ROWS BETWEEN 6 PRECEDING AND CURRENT ROW), 2) AS last7 FROM orders")
def op_win_rows(spark, sf):
    return _orders(spark, sf).select("o_orderkey", F.round(F.sum("o_totalprice").over(by_customer().rowsBetween(-6, 0)), 2).alias("last7"))


@query(f"SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY {DAY} RANGE BETWEEN 42 PRECEDING AND CURRENT ROW) AS in42 FROM orders")
def op_win_range(spark, sf):
    return _orders(spark, sf).select("o_orderkey", F.count("*").over(Window.partitionBy("o_custkey").orderBy("day").rangeBetween(-42, 0)).alias("in42"))


@query(f"SELECT o_orderkey, ntile(4) {OVER})::INT AS quarter FROM orders")
def op_win_ntile(spark, sf):
    return _orders(spark, sf).select("o_orderkey", F.ntile(4).over(by_customer()).alias("quarter"))


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def op_topk_global(spark, sf):
    return table(spark, sf, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20).select("o_orderkey", "o_totalprice")


@query("SELECT o_custkey, o_orderkey, n::INT AS n FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS n FROM orders) WHERE n <= 3")
def op_topk_group(spark, sf):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return table(spark, sf, "orders").withColumn("n", F.row_number().over(w)).filter("n <= 3").select("o_custkey", "o_orderkey", "n")


A, B = "(SELECT doc_id % 700 AS d FROM documents WHERE doc_id % 1000 < 848)", "(SELECT doc_id % 700 AS d FROM documents WHERE doc_id % 1000 >= 600)"
SET_OPS = {"union_all": ("UNION ALL", lambda a, b: a.unionByName(b)), "intersect": ("INTERSECT", lambda a, b: a.intersect(b)), "intersect_all": ("INTERSECT ALL", lambda a, b: a.intersectAll(b)), "except": ("EXCEPT", lambda a, b: a.subtract(b)), "except_all": ("EXCEPT ALL", lambda a, b: a.exceptAll(b))}
for _name, (_op, _f) in SET_OPS.items():

    def _set(spark, sf, f=_f):
        d = table(spark, sf, "documents").select("doc_id")
        return f(d.filter("doc_id % 1000 < 848").selectExpr("doc_id % 700 AS d"), d.filter("doc_id % 1000 >= 600").selectExpr("doc_id % 700 AS d"))

    query(f"SELECT d FROM {A} {_op} SELECT d FROM {B}", f"op_{_name}")(_set)


@query("SELECT doc_id, lower(source) AS lo, upper(lang) AS up, substr(text, 1, 5) AS head, replace(source, 'src', 's') AS rep, length(text)::INT AS n, levenshtein(lang, source)::INT AS lev, reverse(source) AS rev, lpad(lang, 5, '*') AS pad, string_split(source, 'c')[2] AS part, translate(lang, 'en', 'xy') AS tr FROM documents")
def op_string(spark, sf):
    return table(spark, sf, "documents").select("doc_id", F.lower("source").alias("lo"), F.upper("lang").alias("up"), F.substring("text", 1, 5).alias("head"), F.replace(F.col("source"), F.lit("src"), F.lit("s")).alias("rep"), F.length("text").alias("n"), F.levenshtein("lang", "source").alias("lev"), F.reverse("source").alias("rev"), F.lpad("lang", 5, "*").alias("pad"), F.split("source", "c")[1].alias("part"), F.translate("lang", "en", "xy").alias("tr"))


@query("SELECT o_orderkey, year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, (o_orderdate::DATE + 42)::DATE AS later, date_trunc('month', o_orderdate)::DATE AS month_start, date_diff('day', DATE '1992-01-01', o_orderdate::DATE)::INT AS days, last_day(o_orderdate::DATE) AS month_end FROM orders")
def op_date(spark, sf):
    d = F.col("o_orderdate").cast("date")
    return table(spark, sf, "orders").select("o_orderkey", F.year(d).alias("y"), F.month(d).alias("m"), F.date_add(d, 42).alias("later"), F.trunc(d, "month").alias("month_start"), F.datediff(d, F.lit("1992-01-01").cast("date")).alias("days"), F.last_day(d).alias("month_end"))


@query("SELECT o_orderkey, round(ln(o_totalprice), 6) AS l, round(sqrt(o_totalprice), 6) AS s, ceil(o_totalprice)::BIGINT AS c, floor(o_totalprice)::BIGINT AS f, round(pow(o_totalprice / 1000, 2), 3) AS p, o_orderkey % 7 AS m FROM orders")
def op_math(spark, sf):
    x = F.col("o_totalprice")
    return table(spark, sf, "orders").select("o_orderkey", F.round(F.log(x), 6).alias("l"), F.round(F.sqrt(x), 6).alias("s"), F.ceil(x).alias("c"), F.floor(x).alias("f"), F.round(F.pow(x / 1000, F.lit(2.0)), 3).alias("p"), (F.col("o_orderkey") % 7).alias("m"))


@query("SELECT vec_id, len(embedding)::INT AS n, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 6) AS norm2, len(list_filter(embedding, lambda x: x > 0))::INT AS positive, round(list_max(embedding)::DOUBLE, 6) AS top FROM embeddings")
def op_array(spark, sf):
    e = F.col("embedding")
    return table(spark, sf, "embeddings").select("vec_id", F.size(e).alias("n"), F.round(F.aggregate(e, F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")), 6).alias("norm2"), F.size(F.filter(e, lambda x: x > 0)).alias("positive"), F.round(F.array_max(e).cast("double"), 6).alias("top"))


@query("WITH c AS (SELECT doc_id, lang, source FROM documents) SELECT doc_id, source AS looked_up, 2 AS entries, doc_id * 2 AS doubled FROM c")
def op_map(spark, sf):
    m = F.create_map(F.lit("lang"), F.col("lang"), F.lit("source"), F.col("source"))
    n = F.transform_values(F.create_map(F.lit("k"), F.col("doc_id")), lambda k, v: v * 2)
    return table(spark, sf, "documents").select("doc_id", m["source"].alias("looked_up"), F.size(m).alias("entries"), n["k"].alias("doubled"))


@query("SELECT event_id, (props->>'$.k')::INT AS k FROM events")
def op_json(spark, sf):
    return table(spark, sf, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@query("SELECT l_returnflag, round(quantile_cont(l_quantity, 0.5), 6) AS median FROM lineitem GROUP BY 1")
def op_percentile(spark, sf):
    return table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.round(F.percentile("l_quantity", 0.5), 6).alias("median"))


@query("SELECT round(corr(l_quantity, l_extendedprice), 6) AS r FROM lineitem")
def op_corr(spark, sf):
    return table(spark, sf, "lineitem").agg(F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"))


@query("SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY 1")
def op_listagg(spark, sf):
    return table(spark, sf, "nation").groupBy("n_regionkey").agg(F.array_join(F.sort_array(F.collect_list("n_name")), ",").alias("names"))


@query("SELECT abs(approx_count_distinct(l_partkey) - count(DISTINCT l_partkey)) <= 0.1 * count(DISTINCT l_partkey) AS close FROM lineitem")
def op_approx(spark, sf):
    exact = F.countDistinct("l_partkey")
    return table(spark, sf, "lineitem").agg((F.abs(F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey")) - exact) <= 0.1 * exact).alias("close"))


COPIES = "SELECT lag(doc_id) OVER (PARTITION BY text ORDER BY doc_id) AS a, doc_id AS b FROM documents"


@query(f"WITH RECURSIVE e AS (SELECT a, b FROM ({COPIES}) WHERE a IS NOT NULL), both_ways AS (SELECT a, b FROM e UNION ALL SELECT b, a FROM e), r AS (SELECT DISTINCT a AS doc_id, a AS seen FROM both_ways UNION SELECT r.doc_id, e.b FROM r JOIN both_ways e ON e.a = r.seen) SELECT doc_id, min(seen) AS set_id FROM r GROUP BY doc_id")
def op_recursive(spark, sf):
    """Components of the pairs of each copy with the one before it. The recursion goes by written rounds that contract the
    pairs, as a chain of copies is longer than the levels of a recursive WITH; digests stand for the texts."""
    by_text = Window.partitionBy("key").orderBy("doc_id")
    copies = table(spark, sf, "documents").select("doc_id", F.sha2("text", 256).alias("key"))
    pairs = copies.select(F.lag("doc_id").over(by_text).alias("a"), F.col("doc_id").alias("b")).filter("a is not null")
    return groups.components(pairs, Workspace(spark, "recursive"))


@query("SELECT doc_id, unnest(string_split(substr(text, 1, 40), ' ')) AS word FROM documents")
def op_lateral(spark, sf):
    table(spark, sf, "documents").createOrReplaceTempView("documents_view")
    return spark.sql("SELECT d.doc_id, w.word FROM documents_view d, LATERAL (SELECT explode(split(substr(d.text, 1, 40), ' ')) AS word) w")


IDF = "SELECT l_partkey, round(ln((1000 + 0.5) / count(*)) / ln(1001.0), 6) AS idf FROM lineitem GROUP BY 1"


def _part_counts(spark, sf):
    return table(spark, sf, "lineitem").groupBy("l_partkey").agg(F.count("*").alias("n"))


@query(IDF)
def op_sql_function(spark, sf):
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION norm_idf(df BIGINT, n BIGINT) RETURNS DOUBLE RETURN ln((n + 0.5D) / df) / ln(n + 1.0D)")
    return _part_counts(spark, sf).selectExpr("l_partkey", "round(norm_idf(n, 1000L), 6) AS idf")


@query(IDF)
def op_pandas_udf(spark, sf):
    import numpy as np

    @F.pandas_udf("double")
    def idf(n: pd.Series) -> pd.Series:
        return np.log(1000.5 / n) / np.log(1001.0)

    return _part_counts(spark, sf).select("l_partkey", F.round(idf("n"), 6).alias("idf"))


def _tokens_sql(select: str) -> str:
    from twinfold.plans import methods as m

    return f"WITH {m.TOK}, {m.tab()} {select}"


@query(_tokens_sql("SELECT df::BIGINT AS df, round(avg(term_id), 6) AS mid_rank FROM tab GROUP BY df"))
def op_grouped_agg_udf(spark, sf):
    """Mid ranks of tied counts by a grouped-aggregate function, over at most 64 sums a count, made before it."""
    from twinfold.operators.rarity import rarity_table

    @F.pandas_udf("double")
    def mid(total: pd.Series, n: pd.Series) -> float:
        return float(total.sum() / n.sum())

    sums = rarity_table(table(spark, sf, "documents")).groupBy("df", F.pmod("term_id", F.lit(64))).agg(F.sum("term_id").alias("total"), F.count("*").alias("n"))
    return sums.groupBy("df").agg(F.round(mid("total", "n"), 6).alias("mid_rank"))


@query(_tokens_sql("SELECT term, count(*) AS n FROM tok GROUP BY term"))
def op_udtf(spark, sf):
    """The tokenizer as a table function; its native twin is ``t1_tokens``."""
    from twinfold.functions.text import TOKEN

    @F.udtf(returnType="term string")
    class Tokenize:
        def __init__(self):
            import regex

            self.token = regex.compile(TOKEN)

        def eval(self, text: str):
            for m in self.token.finditer((text or "").lower()):
                yield (m[0],)

    spark.udtf.register("twinfold_tokenize", Tokenize)
    table(spark, sf, "documents").createOrReplaceTempView("documents_view")
    return spark.sql("SELECT w.term, count(*) AS n FROM documents_view d, LATERAL twinfold_tokenize(d.text) w GROUP BY w.term")


def _fold_sql() -> str:
    from twinfold.plans import methods as m

    return f"""WITH RECURSIVE g AS (SELECT substr(text, 1, 12) AS query_id, n_chars, min(doc_id) AS doc_id FROM documents WHERE text IS NOT NULL GROUP BY ALL),
      lst AS (SELECT query_id, doc_id, n_chars, row_number() OVER (PARTITION BY query_id ORDER BY doc_id) AS rank FROM g),
      pr AS (SELECT x.query_id, x.doc_id AS a, y.doc_id AS b FROM lst x JOIN lst y ON x.query_id = y.query_id AND x.doc_id < y.doc_id WHERE abs(x.n_chars - y.n_chars) * 1000 <= 20 * greatest(x.n_chars, y.n_chars)), {m.walk_sql('pr', 'lst')} SELECT doc_id, lead FROM set_pr"""


@query(_fold_sql())
def op_apply_in_pandas(spark, sf):
    """Leader fold of documents that begin alike: each joins the first earlier leader of nearly its length. Equal lengths
    are one row before, so a group holds at most the distinct lengths."""

    def fold(pdf: pd.DataFrame) -> pd.DataFrame:
        leaders: list[tuple[int, int]] = []
        out = []
        for d, n in sorted(zip(pdf["doc_id"].tolist(), pdf["n_chars"].tolist())):
            lead = next((x for x, m in leaders if abs(n - m) * 1000 <= 20 * max(n, m)), None)
            if lead is None:
                leaders.append((d, n))
            out.append((d, d if lead is None else lead))
        return pd.DataFrame(out, columns=["doc_id", "lead"])

    rows = table(spark, sf, "documents").filter("text is not null").groupBy(F.substr("text", F.lit(1), F.lit(12)).alias("start"), "n_chars").agg(F.min("doc_id").alias("doc_id"))
    return rows.groupBy("start").applyInPandas(fold, "doc_id long, lead long")


def _events(spark, sf):
    return table(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))


@query("SELECT date_trunc('hour', ts)::TIMESTAMP AS start, count(*) AS n FROM events GROUP BY 1")
def op_tumbling(spark, sf):
    return _events(spark, sf).groupBy(F.window("ts", "1 hour").alias("w")).count().select(F.col("w.start").cast("timestamp_ntz").alias("start"), F.col("count").alias("n"))


@query("SELECT time_bucket(INTERVAL 15 MINUTE, ts) - k * INTERVAL 15 MINUTE AS start, count(*) AS n FROM events, (SELECT unnest(range(0, 4)) AS k) GROUP BY 1")
def op_sliding(spark, sf):
    return _events(spark, sf).groupBy(F.window("ts", "1 hour", "15 minutes").alias("w")).count().select(F.col("w.start").cast("timestamp_ntz").alias("start"), F.col("count").alias("n"))


@query("WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS brk FROM events), s AS (SELECT *, sum(brk) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS sid FROM g) SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, sid")
def op_session(spark, sf):
    return _events(spark, sf).groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).count().select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), F.col("count").alias("n"))
