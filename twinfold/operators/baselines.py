"""What the methods are compared with."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twinfold.functions.text import TokenRules, explode_terms, tokens_of
from twinfold.operators.setjoin import by_members, flat_sets, set_pairs, verified_in_passes
from twinfold.operators.taxonomy import shingles
from twinfold.runtime import Workspace, spread


def text_hash(docs: DataFrame, normalized: bool = False) -> DataFrame:
    """(key, n) of texts that more than one document has, byte by byte or token by token."""
    body = F.array_join(tokens_of("text"), " ") if normalized else F.coalesce("text", F.lit(""))
    return docs.groupBy(F.sha1(body).alias("key")).agg(F.count("*").alias("n")).filter("n > 1")


def shingle_sets(docs: DataFrame, width: int = 5) -> DataFrame:
    return spread(docs.select("doc_id", "text")).select("doc_id", shingles(tokens_of("text"), width).alias("s"))


def resemblance(docs: DataFrame, permille: int = 500, width: int = 5) -> DataFrame:
    """(a, b, score): Jaccard of shingle sets."""
    return set_pairs(shingle_sets(docs, width).filter(F.size("s") > 0), permille, "jaccard").select("a", "b", (F.col("shared") / (F.col("na") + F.col("nb") - F.col("shared"))).alias("score"))


def containment(docs: DataFrame, permille: int = 800, width: int = 5) -> DataFrame:
    """(a, b, score): share of the smaller shingle set that the other has."""
    return set_pairs(shingle_sets(docs, width).filter(F.size("s") > 0), permille, "shorter").select("a", "b", (F.col("shared") / F.least("na", "nb")).alias("score"))


def word_sets(docs: DataFrame, min_words: int = 20) -> DataFrame:
    """(doc_id, s): distinct words of all kinds of the documents that have enough of them."""
    return spread(docs.select("doc_id", "text")).select("doc_id", F.array_distinct(tokens_of("text")).alias("s")).filter(F.size("s") >= min_words)


def word_containment(docs: DataFrame, permille: int = 800, base: str = "longer", min_words: int = 20) -> DataFrame:
    """(a, b, shared): the definition itself, on distinct words of all kinds, by rare prefixes with df over this very corpus."""
    return set_pairs(word_sets(docs, min_words), permille, base).select("a", "b", "shared")


def truth_in_results(results: DataFrame, docs: DataFrame, permille: int = 800, min_words: int = 20) -> DataFrame:
    """(query_id, a, b): the definition, base the longer, on the pairs inside each result list; only listed documents are read."""
    listed = results.select("query_id", "doc_id")
    sets = word_sets(docs.join(listed.select("doc_id").distinct(), "doc_id", "left_semi"), min_words)
    met = listed.withColumnRenamed("doc_id", "a").join(listed.withColumnRenamed("doc_id", "b"), "query_id").filter("a < b")
    both = met.select("a", "b").distinct().join(sets.select(F.col("doc_id").alias("a"), F.col("s").alias("x")), "a").join(sets.select(F.col("doc_id").alias("b"), F.col("s").alias("y")), "b")
    true = both.filter(F.size(F.array_intersect("x", "y")) * 1000 >= permille * F.greatest(F.size("x"), F.size("y"))).select("a", "b")
    return met.join(true, ["a", "b"]).select("query_id", "a", "b")


P1, P2, P3, P4, P5 = (np.uint64(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))


def spark_hash(h: np.ndarray, seed: int) -> np.ndarray:
    """``xxhash64`` of columns (h long, seed int), as Spark has it, so that rows are the same wherever keys are made."""
    turn = lambda x, n: (x << np.uint64(n)) | (x >> np.uint64(64 - n))

    def mixed(x):
        x = (x ^ (x >> np.uint64(33))) * P2
        x = (x ^ (x >> np.uint64(29))) * P3
        return x ^ (x >> np.uint64(32))

    with np.errstate(over="ignore"):
        x = (np.uint64(42) + P5 + np.uint64(8)) ^ (turn(h.view(np.uint64) * P2, 31) * P1)
        x = mixed(turn(x, 27) * P1 + P4)
        x = (x + P5 + np.uint64(4)) ^ (np.uint64(seed) * P1)
        return mixed(turn(x, 23) * P2 + P3).view(np.int64)


def minhash(docs: DataFrame, permille: int = 500, width: int = 5, bands: int = 20, rows: int = 4) -> DataFrame:
    """(a, b, score): the resemblance join over candidates that share a MinHash band; approximate.

    Equal sets are one class. Classes meet by bands, and whole sets are compared in passes of bounded size.
    """
    ws = Workspace(docs.sparkSession, "minhash")
    hashed = shingle_sets(docs, width).filter(F.size("s") > 0).select("doc_id", F.array_sort(F.array_distinct(F.transform("s", lambda x: F.xxhash64(x)))).alias("vec"))
    sets = ws.keep(hashed.select(F.col("doc_id").cast("long"), F.xxhash64("vec").alias("cid"), F.size("vec").alias("m"), "vec"), "ordered")  # by hash, as no rarity is needed

    def least(batches):
        for batch in batches:
            flat, ends = flat_sets(batch)
            cid = batch.column("cid").to_numpy()
            own = [np.minimum.reduceat(spark_hash(flat, k), ends[:-1]) if len(cid) else flat for k in range(bands * rows)]
            for b in range(bands):
                yield pa.RecordBatch.from_arrays([pa.array(cid), pa.array(np.full(len(cid), b, np.int32)), *map(pa.array, own[b * rows : (b + 1) * rows])], ["cid", "b", *names])

    names = [f"l{r}" for r in range(rows)]
    keys = sets.select("cid", "vec").mapInArrow(least, "cid long, b int, " + ", ".join(f"{x} long" for x in names))
    k = ws.keep(keys.select("cid", F.xxhash64("b", *names).alias("k")).distinct(), "keys")
    met = k.withColumnRenamed("cid", "a").join(k.withColumnRenamed("cid", "b"), "k").filter("a < b").select("a", "b").distinct()
    return by_members(verified_in_passes(ws.keep(met, "candidates"), sets, permille, "jaccard", ws), sets, ws).select("a", "b", (F.col("shared") / (F.col("na") + F.col("nb") - F.col("shared"))).alias("score"))


def idf_band_hash(docs: DataFrame, table: DataFrame, low: float = 0.3, high: float = 0.7, rules: TokenRules = TokenRules()) -> DataFrame:
    """(doc_id, key): hash of all a document's terms inside a rarity band, in term order; null without any."""
    inside = table.filter((F.col("idf") >= low) & (F.col("idf") <= high)).select("term")
    rows = explode_terms(spread(docs.select("doc_id", "text")), rules).join(inside, "term", "left_semi")
    keys = rows.groupBy("doc_id").agg(F.sha1(F.array_join(F.sort_array(F.collect_list("term")), " ")).alias("key"))
    return docs.select("doc_id").join(keys, "doc_id", "left")
