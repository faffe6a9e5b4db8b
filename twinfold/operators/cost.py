"""Cost measures: bytes, term comparisons and the funnel of pairs."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twinfold.operators import near


def job_cost(spark: SparkSession, action: Callable[[], object]) -> tuple[object, dict[str, float]]:
    """What the action gives, and its wall seconds, shuffled and spilled bytes, from the status store, of the stages that it ended.

    Actions of one session at the same time count each other's stages.
    """
    store = spark.sparkContext._jsc.sc().statusStore()
    no_quantiles = spark.sparkContext._gateway.new_array(spark._jvm.double, 0)

    def stages() -> dict:
        rows = store.stageList(None, False, False, no_quantiles, None)
        return {(s.stageId(), s.attemptId()): s for s in (rows.apply(i) for i in range(rows.size()))}

    before, began = set(stages()), time.time()
    out = action()
    seconds = time.time() - began
    new = [s for k, s in stages().items() if k not in before]
    return out, {"seconds": seconds, "stages": len(new), "shuffle_bytes": sum(s.shuffleWriteBytes() for s in new), "spilled_bytes": sum(s.diskBytesSpilled() for s in new), "input_bytes": sum(s.inputBytes() for s in new)}


def signature_bytes(sig: DataFrame) -> DataFrame:
    packed = F.octet_length(near.pack(F.col("pub_day"), F.col("len"), F.col("vec")))
    return sig.agg(F.count("*").alias("docs"), F.max(packed).alias("max_bytes"), F.sum(packed).alias("total_bytes"))


def comparisons(sig: DataFrame, n: int = 60, goal: int = 48, mode: str = "cross") -> DataFrame:
    """(a, b, shared, compared, decision) of the pairs of full vectors: all of them, or prefix candidates."""
    full = sig.filter(F.size("vec") == n)
    a, b = full.select(F.col("doc_id").alias("a"), F.col("vec").alias("a_vec")), full.select(F.col("doc_id").alias("b"), F.col("vec").alias("b_vec"))
    if mode == "cross":
        met = a.join(b, F.col("a") < F.col("b"))
    else:
        first = lambda d, p: d.select(p, F.explode(F.slice(f"{p}_vec", 1, n - goal + 1)).alias("id"))
        met = first(a, "a").join(first(b, "b"), "id").filter("a < b").select("a", "b").distinct().join(a, "a").join(b, "b")
    return met.select("a", "b", near.compare(F.col("a_vec"), F.col("b_vec"), goal).alias("c")).select("a", "b", "c.*")


def comparison_summary(compared: DataFrame, n: int = 60) -> DataFrame:
    return compared.agg(F.count("*").alias("pairs"), F.avg(F.when(~F.col("decision"), F.col("compared"))).alias("mean_reject"), F.avg(F.when(F.col("decision"), F.col("compared"))).alias("mean_accept"), F.try_divide(F.avg("compared"), F.lit(n)).alias("c"))


def funnel(results: DataFrame, sig: DataFrame, date_window: int = 42, len_tol_permille: int = 200, ratio_permille: int = 800) -> DataFrame:
    """(stage, pairs) inside result lists: all pairs, then left after the date, the length and the vector test."""
    held = results.select("query_id", "doc_id").join(sig, "doc_id")
    side = lambda p: held.select("query_id", *[F.col(c).alias(f"{p}_{c}") for c in ("doc_id", "pub_day", "len", "vec")])
    met = side("a").join(side("b"), "query_id").filter("a_doc_id < b_doc_id")
    date = F.abs(F.col("a_pub_day") - F.col("b_pub_day")) <= date_window
    length = date & (F.abs(F.col("a_len") - F.col("b_len")) * 1000 <= F.greatest("a_len", "b_len") * len_tol_permille)
    shared = near.shared_count(F.col("a_vec"), F.col("b_vec"))
    size = F.greatest(F.size("a_vec"), F.size("b_vec"))
    vector = F.when(length & (size > 0), shared * 1000 >= size * ratio_permille)  # vectors are compared only where both windows hold
    one = met.agg(F.count("*").alias("all"), F.count_if(date).alias("date"), F.count_if(length).alias("length"), F.count_if(vector).alias("vector"))
    return one.unpivot([], ["all", "date", "length", "vector"], "stage", "pairs")
