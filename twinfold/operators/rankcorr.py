"""Rank correlation of two term tables on their intersection."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def paired(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("term", F.col("df").alias("x")).join(b.select("term", F.col("df").alias("y")), "term")


def midranks(pairs: DataFrame, column: str, name: str) -> DataFrame:
    """Mid rank of each distinct value, from its count: a running sum over distinct values only."""
    per = pairs.groupBy(column).count()
    upto = F.sum("count").over(Window.orderBy(column))
    return per.select(column, (upto - (F.col("count") - 1) / 2.0).alias(name), F.col("count").cast("double").alias(f"{name}_ties"))


def ranked(pairs: DataFrame) -> DataFrame:
    """pairs(term, x, y) plus mid ranks rx and ry; ranking by df is ranking by idf reversed, which leaves
    the coefficient as it is."""
    return pairs.join(midranks(pairs, "x", "rx"), "x").join(midranks(pairs, "y", "ry"), "y")


def spearman_ties(pairs: DataFrame) -> DataFrame:
    """One row (n, r): tie-corrected coefficient; null for fewer than two terms or when one side is all tied."""
    r = ranked(pairs)
    sums = r.agg(F.count("*").cast("double").alias("n"), F.sum(F.pow(F.col("rx") - F.col("ry"), 2)).alias("d2"),
        F.sum(F.pow("rx_ties", F.lit(2.0)) - 1).alias("f"), F.sum(F.pow("ry_ties", F.lit(2.0)) - 1).alias("g"), F.greatest(F.max("rx_ties"), F.max("ry_ties")).alias("tied"))  # a tie group of t terms adds t * (t^2 - 1)
    cube = F.nullif(F.pow("n", F.lit(3.0)) - F.col("n"), F.lit(0.0))
    top = 1 - 6 / cube * (F.col("d2") + F.col("f") / 12 + F.col("g") / 12)
    below = F.sqrt(1 - F.col("f") / cube) * F.sqrt(1 - F.col("g") / cube)
    return sums.select(F.col("n").cast("long").alias("n"), F.when(F.col("tied") < F.col("n"), F.try_divide(top, below)).alias("r"))  # sums of many ties are rounded, so one side all tied is told by its count


def spearman_plain(pairs: DataFrame) -> DataFrame:
    """The form without ties, equal values ordered by term: the misleading baseline."""
    order = lambda c, name: _dense_order(pairs, c, name)
    r = order("x", "rx").join(order("y", "ry"), "term")
    sums = r.agg(F.count("*").cast("double").alias("n"), F.sum(F.pow(F.col("rx") - F.col("ry"), 2)).alias("d2"))
    return sums.select(F.col("n").cast("long").alias("n"), (1 - 6 * F.col("d2") / F.nullif(F.pow("n", F.lit(3.0)) - F.col("n"), F.lit(0.0))).alias("r"))


def _dense_order(pairs: DataFrame, column: str, name: str) -> DataFrame:
    per = pairs.groupBy(column).count()
    before = per.select(column, (F.sum("count").over(Window.orderBy(column)) - F.col("count")).alias("before"))
    inside = pairs.select("term", column).withColumn("inside", F.row_number().over(Window.partitionBy(column).orderBy("term")))
    return inside.join(before, column).select("term", (F.col("before") + F.col("inside")).cast("double").alias(name))


def pearson_midrank(pairs: DataFrame) -> DataFrame:
    return ranked(pairs).agg(F.count("*").alias("n"), F.corr("rx", "ry").alias("r"))
