"""Showing duplicate sets in a ranking without deleting anything."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def nested(sets: DataFrame) -> DataFrame:
    """sets(query_id, rank, doc_id, lead) to (query_id, display_pos, indent, doc_id): followers go,
    indented, right after the first ranked member."""
    per_set = Window.partitionBy("query_id", "lead")
    lead_rank = sets.withColumn("lead_rank", F.min("rank").over(per_set))
    indent = (F.col("rank") > F.col("lead_rank")).cast("int")
    order = Window.partitionBy("query_id").orderBy("lead_rank", "rank", "doc_id")
    return lead_rank.select("query_id", F.row_number().over(order).alias("display_pos"), indent.alias("indent"), "doc_id")


def pick(sets: DataFrame, by: str, docs: DataFrame | None = None) -> DataFrame:
    """(query_id, lead, doc_id) of the representative of each set; docs(doc_id, pub_day, len) for the rules that need them.

    Ties go to the smaller doc_id.
    """
    s = sets.join(docs, "doc_id") if docs is not None else sets
    order = {
        "best_rank": F.struct(F.col("rank"), F.col("doc_id")),
        "first_published": F.struct(F.col("pub_day"), F.col("doc_id")) if docs is not None else None,
        "last_published": F.struct(-F.col("pub_day"), F.col("doc_id")) if docs is not None else None,
        "longest": F.struct(-F.col("len"), F.col("doc_id")) if docs is not None else None,
    }[by]
    return s.groupBy("query_id", "lead").agg(F.min_by("doc_id", order).alias("doc_id"))


def suppressed(sets: DataFrame) -> DataFrame:
    """What hiding duplicates would lose: every member but the first ranked of its set."""
    first = pick(sets, "best_rank").select("query_id", "doc_id")
    return sets.join(first, ["query_id", "doc_id"], "left_anti")
