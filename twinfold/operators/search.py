"""Queries and ranked lists: a stand-in for the retrieval systems the workloads assume."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from twinfold.functions.text import TokenRules, distinct_terms, explode_terms, explode_tokens
from twinfold.runtime import broadcast_if_small, spread


def ranked_lists(queries: DataFrame, docs: DataFrame, table: DataFrame, top: int = 20, rules: TokenRules = TokenRules()) -> DataFrame:
    """queries(query_id, text) to (query_id, rank, doc_id, score): summed rarity, in millionths, of the
    distinct matched terms; ties to the smaller doc_id."""
    weight = table.select("term", F.round(F.col("idf") * 1_000_000).cast("long").alias("w"))
    asked = explode_terms(queries, rules, keep=("query_id",)).join(weight, "term")
    held = explode_terms(spread(docs.select("doc_id", "text")), rules)
    scored = held.join(broadcast_if_small(asked, asked.count()), "term").groupBy("query_id", "doc_id").agg(F.sum("w").alias("score"))
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "doc_id")
    return scored.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= top).select("query_id", "rank", "doc_id", "score")


def phrase(docs: DataFrame, *words: str) -> DataFrame:
    """doc_ids in which the words follow each other."""
    return within(docs, words, [1] * (len(words) - 1), exact=True)


def near_words(docs: DataFrame, first: str, second: str, distance: int = 3) -> DataFrame:
    """doc_ids with both words at most ``distance`` apart, in either order."""
    t = explode_tokens(docs).filter(F.col("term").isin(first, second))
    a = t.filter(F.col("term") == first).select("doc_id", F.col("pos").alias("p"))
    b = t.filter(F.col("term") == second).select("doc_id", F.col("pos").alias("q"))
    return a.join(b, "doc_id").filter((F.abs(F.col("p") - F.col("q")) <= distance) & (F.col("p") != F.col("q"))).select("doc_id").distinct()


def within(docs: DataFrame, words: tuple[str, ...], steps: list[int], exact: bool) -> DataFrame:
    t = explode_tokens(docs).filter(F.col("term").isin(*words))
    found = t.filter(F.col("term") == words[0]).select("doc_id", "pos")
    for word, step in zip(words[1:], steps):
        nxt = t.filter(F.col("term") == word).select("doc_id", F.col("pos").alias("next"))
        found = found.join(nxt, "doc_id").filter(F.col("next") == F.col("pos") + step).select("doc_id", F.col("next").alias("pos"))
    return found.select("doc_id").distinct()


def prefixed(docs: DataFrame, start: str) -> DataFrame:
    return explode_tokens(docs).filter(F.startswith("term", F.lit(start))).select("doc_id").distinct()


def having(docs: DataFrame, word: str) -> DataFrame:
    return docs.filter(F.array_contains(distinct_terms("text", TokenRules("all")), word)).select("doc_id")


def boolean(docs: DataFrame, ast: tuple) -> DataFrame:
    """doc_ids of ("word", w), ("phrase", w..), ("prefix", p), ("near", w, v, n), ("after", date column, day), ("and" | "or", ..)."""
    op, *args = ast
    if op == "word":
        return having(docs, args[0])
    if op == "phrase":
        return phrase(docs, *args)
    if op == "prefix":
        return prefixed(docs, args[0])
    if op == "near":
        return near_words(docs, *args)
    if op == "after":
        return docs.filter(args[0] >= F.lit(args[1]).cast("date")).select("doc_id")
    parts = [boolean(docs, a) for a in args]
    out = parts[0]
    for p in parts[1:]:
        out = out.join(p, "doc_id", "left_semi") if op == "and" else out.unionByName(p).distinct()
    return out
