"""Accuracy measures on duplicate sets."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def as_sets(pairs: DataFrame) -> DataFrame:
    """(query_id, lead, members) of pairs(query_id, lead, doc_id), sets of two or more."""
    return pairs.groupBy("query_id", "lead").agg(F.sort_array(F.collect_set("doc_id")).alias("members")).filter(F.size("members") > 1)


def links_of(sets: DataFrame) -> DataFrame:
    """(query_id, a, b) of the pairs inside sets, which a result list bounds."""
    return sets.select("query_id", F.explode("members").alias("a"), "members").select("query_id", "a", F.explode("members").alias("b")).filter("a < b").distinct()


def agreement(found: DataFrame, truth: DataFrame, match: str = "overlap", by: Column | None = None) -> DataFrame:
    """(by.., agree, misses, over) of found and truth (query_id, lead, doc_id); one row without ``by``, a column over query_id.

    ``exact``: the same members; ``overlap``: at least two members in common; ``pairs``: counted on linked pairs.
    """
    f, t = as_sets(found), as_sets(truth)
    if match == "pairs":
        f, t = links_of(f), links_of(t)
        hold = (F.col("f.query_id") == F.col("t.query_id")) & (F.col("f.a") == F.col("t.a")) & (F.col("f.b") == F.col("t.b"))
    else:
        same = F.col("f.members") == F.col("t.members") if match == "exact" else F.size(F.array_intersect("f.members", "t.members")) > 1
        hold = (F.col("f.query_id") == F.col("t.query_id")) & same
    a, b = f.alias("f"), t.alias("t")
    one = lambda d, p, kind: d.select(F.col(f"{p}.query_id").alias("query_id"), F.lit(kind).alias("kind"))
    rows = one(b.join(a, hold, "left_semi"), "t", "agree").unionByName(one(b.join(a, hold, "left_anti"), "t", "misses")).unionByName(one(a.join(b, hold, "left_anti"), "f", "over"))
    counts = [F.count_if(F.col("kind") == k).alias(k) for k in ("agree", "misses", "over")]
    return rows.groupBy(by).agg(*counts) if by is not None else rows.agg(*counts)


def half(query_id: Column | str = "query_id") -> Column:
    """Odd queries train, even ones test."""
    return F.when((F.col(query_id) if isinstance(query_id, str) else query_id) % 2 == 1, "train").otherwise("test").alias("half")


def precision_recall(counts: DataFrame) -> DataFrame:
    p = F.try_divide(F.col("agree"), F.col("agree") + F.col("over"))
    r = F.try_divide(F.col("agree"), F.col("agree") + F.col("misses"))
    other = [c for c in counts.columns if c not in ("agree", "misses", "over")]
    return counts.select(*other, "agree", "misses", "over", r.alias("recall"), p.alias("precision"), F.try_divide(2 * p * r, p + r).alias("f1"))


def failures(found: DataFrame, truth: DataFrame, narrower: DataFrame, numeric: DataFrame) -> DataFrame:
    """(cause, sets) of the over-identified sets: gone in ``narrower`` (a smaller date window), holding a
    document of ``numeric``, or neither."""
    hold = (F.col("f.query_id") == F.col("t.query_id")) & (F.size(F.array_intersect("f.members", "t.members")) > 1)
    over = as_sets(found).alias("f").join(as_sets(truth).alias("t"), hold, "left_anti")
    kept = as_sets(narrower).select(F.col("query_id").alias("q"), F.col("members").alias("m"))
    stays = over.alias("f").join(kept, (F.col("query_id") == F.col("q")) & (F.size(F.array_intersect("members", "m")) > 1), "left_semi").select("query_id", "lead", F.lit(True).alias("stays"))
    quant = over.select("query_id", "lead", F.explode("members").alias("doc_id")).join(numeric, "doc_id", "left_semi").select("query_id", "lead", F.lit(True).alias("quant")).distinct()
    cause = F.when(F.col("stays").isNull(), "date window").when(F.col("quant"), "numeric").otherwise("debatable")
    return over.join(stays, ["query_id", "lead"], "left").join(quant, ["query_id", "lead"], "left").groupBy(cause.alias("cause")).agg(F.count("*").alias("sets"))


def query_split(results: DataFrame, sets: DataFrame, by: Column | None = None) -> DataFrame:
    """(by.., queries, with_sets, without_sets)."""
    held = as_sets(sets).select("query_id").distinct().withColumn("has", F.lit(1))
    rows = results.select("query_id").distinct().join(held, "query_id", "left")
    return rows.groupBy(*([by] if by is not None else [])).agg(F.count("*").alias("queries"), F.count("has").alias("with_sets"), (F.count("*") - F.count("has")).alias("without_sets"))


def size_hist(sets: DataFrame, by: Column | None = None) -> DataFrame:
    """(by.., size, sets)."""
    return as_sets(sets).groupBy(*([by] if by is not None else []), F.size("members").alias("size")).agg(F.count("*").alias("sets"))


def arbitrate(first: DataFrame, second: DataFrame, third: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Judgements (a, b) of two judges, a third deciding where they differ: the final pairs, and (both, one, share_agreed)."""
    votes = first.select("a", "b", F.lit(1).alias("j1")).join(second.select("a", "b", F.lit(1).alias("j2")), ["a", "b"], "full_outer")
    tie = votes.join(third.select("a", "b", F.lit(1).alias("j3")), ["a", "b"], "left")
    final = tie.filter("(j1 = 1 and j2 = 1) or j3 = 1").select("a", "b")
    both = F.count_if((F.col("j1") == 1) & (F.col("j2") == 1))
    return final, votes.agg(both.alias("both"), (F.count("*") - both).alias("one"), F.try_divide(both, F.count("*")).alias("share_agreed"))


def describe(results: DataFrame, lengths: DataFrame) -> DataFrame:
    return results.join(lengths, "doc_id").agg(F.count("*").alias("examined"), F.countDistinct("doc_id").alias("distinct_docs"), F.avg("len").alias("mean_len"))
