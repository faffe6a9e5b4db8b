"""The six types of duplication, as rules on pairs; a stand-in for hand sorting."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from twinfold.functions.text import paragraphs, tokens_of
from twinfold.operators import setjoin
from twinfold.operators.setjoin import flat_sets
from twinfold.runtime import Workspace, broadcast_if_small, spread

TYPES = ("exact", "excerpt", "elaboration", "insertion", "focus", "other")


def shingles(tokens: Column, width: int = 3) -> Column:
    """Distinct runs of ``width`` tokens; none for shorter texts. The tokens are bound once, not evaluated per run."""

    def runs(t: Column) -> Column:
        starts = F.sequence(F.lit(1), F.greatest(F.size(t) - width + 1, F.lit(1)))
        each = F.array_distinct(F.transform(starts, lambda i: F.array_join(F.slice(t, i, width), " ")))
        return F.when(F.size(t) >= width, each).otherwise(F.array().cast("array<string>"))

    return F.transform(F.array(tokens), runs)[0]


def features(docs: DataFrame) -> DataFrame:
    toks = docs.select("doc_id", "text", tokens_of("text").alias("toks"))
    return toks.select("doc_id", F.size("toks").alias("n"), F.array_join("toks", " ").alias("joined"), F.transform(paragraphs(F.col("text")), lambda p: F.sha1(F.array_join(tokens_of(p), " "))).alias("paras"), F.transform(shingles(F.col("toks")), lambda g: F.xxhash64(g)).alias("grams"))  # 3-grams by 64-bit hashes: pairs carry them


def gram_sets(docs: DataFrame, width: int = 3) -> DataFrame:
    """(doc_id, h) of documents with runs of ``width`` tokens: distinct 64-bit hashes of the runs, made of those of the tokens."""

    def run(batches):
        for batch in batches:
            flat, ends = flat_sets(batch, "t")
            h, grams = flat.view(np.uint64), []
            last = max(0, len(h) - width + 1)
            mixed = np.zeros(last, np.uint64)
            for k in range(width):
                mixed = (mixed ^ (mixed >> np.uint64(29))) * np.uint64(0x9E3779B97F4A7C15) + h[k : k + last]
            for i, j in zip(ends[:-1], ends[1:]):
                grams.append(np.unique(mixed[i : j - width + 1]) if j - i >= width else mixed[:0])
            held = np.array([len(g) for g in grams], np.int32)
            some = pa.array(held > 0)
            lists = pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum(held)].astype(np.int32)), pa.array(np.concatenate([mixed[:0], *grams]).view(np.int64)))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), lists], ["doc_id", "h"]).filter(some)

    toks = spread(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")).select("doc_id", F.transform(tokens_of("text"), lambda t: F.xxhash64(t)).alias("t"))
    return toks.mapInArrow(run, "doc_id long, h array<long>")


MOST_A, MOST_B, ALL_A, ALL_B, PARAS_A, PARAS_B, NEAR, LIKE, START = (1 << k for k in range(9))  # what is known of a pair


def bits(**known: Column) -> Column:
    return reduce(lambda x, y: x.bitwiseOR(y), [F.when(hold, globals()[name]).otherwise(0) for name, hold in known.items()])


def typed(docs: DataFrame, near_pairs: DataFrame, ws: Workspace, whole: bool = True, focus: tuple[int, int] = (400, 800)) -> DataFrame:
    """(a, b, type), by the rules of ``classify``, of near_pairs(a, b, shared, longest), all whose vectors overlap by ``focus[0]`` at least.

    With ``whole`` also of all pairs that types 1 to 4 can hold of: equal token streams, nine tenths of the smaller set of
    3-grams in the other, or all distinct paragraphs of one in the other. What the rules ask of a pair comes from the joins that find
    it, as bits; no pair carries a text or a set. A start is told by hashes of as many tokens as the excerpts at hand have.
    """
    toks = spread(docs.select("doc_id", "text")).select("doc_id", tokens_of("text").alias("t"))
    about = ws.keep(toks.select("doc_id", F.size("t").alias("n"), F.xxhash64(F.array_join("t", " ")).alias("h"), F.xxhash64(F.get("t", F.lit(0))).alias("first")), "about")
    small = broadcast_if_small(about, about.count(), 1_000_000)
    shared, na, nb = F.col("shared"), F.col("na"), F.col("nb")
    grams = setjoin.set_pairs(None, 900, "shorter", hashed=gram_sets(docs))
    found = [ws.keep(grams.select("a", "b", bits(MOST_A=shared * 10 >= na * 9, MOST_B=shared * 10 >= nb * 9, ALL_A=shared == na, ALL_B=shared == nb).alias("bits")), "grams")]
    paras = docs.select("doc_id", F.array_distinct(F.transform(paragraphs(F.col("text")), lambda p: F.array_join(tokens_of(p), " "))).alias("s")).filter(F.size("s") > 0)
    found.append(ws.keep(setjoin.set_pairs(paras, 1000, "shorter").select("a", "b", bits(PARAS_A=shared == na, PARAS_B=shared == nb).alias("bits")), "paras"))
    found.append(ws.keep(near_pairs.select("a", "b", bits(NEAR=F.lit(True), LIKE=shared * 1000 >= F.col("longest") * focus[1]).alias("bits")), "near"))
    if whole:
        side = lambda p: about.select("n", "h", F.col("doc_id").alias(p))
        found.append(ws.keep(side("a").join(side("b"), ["n", "h"]).filter("a < b").select("a", "b", F.lit(0).alias("bits")), "same"))
    with_about = lambda p: p.join(small.select(*[F.col(c).alias(f"a_{c}" if c != "doc_id" else "a") for c in about.columns]), "a").join(small.select(*[F.col(c).alias(f"b_{c}" if c != "doc_id" else "b") for c in about.columns]), "b")
    has = lambda name: F.col("bits").bitwiseAND(F.lit(globals()[name])) != 0
    swap = F.col("a_n") > F.col("b_n")
    of = lambda x, y: F.when(swap, y).otherwise(x)
    may = with_about(reduce(DataFrame.unionByName, found[:3])).filter((F.col("a_n") != F.col("b_n")) & (F.col("a_first") == F.col("b_first"))).filter((F.least("a_n", "b_n") < 3) | of(has("ALL_A"), has("ALL_B")))
    may = ws.keep(may.select("a", "b", of(F.col("b"), F.col("a")).alias("doc_id"), F.least("a_n", "b_n").alias("n"), of(F.col("a_h"), F.col("b_h")).alias("h")), "starts")
    asked = may.groupBy("doc_id").agg(F.collect_set("n").alias("ns"))
    begun = docs.select("doc_id", "text").join(asked, "doc_id").select("doc_id", "ns", tokens_of("text").alias("t"))
    starts = begun.select("doc_id", F.explode(F.transform("ns", lambda n: F.struct(n.alias("n"), F.xxhash64(F.array_join(F.slice("t", 1, n), " ")).alias("h")))).alias("x")).select("doc_id", "x.*")
    found.append(ws.keep(may.join(starts, ["doc_id", "n", "h"], "left_semi").select("a", "b", F.lit(START).alias("bits")), "started"))
    met = ws.keep(reduce(DataFrame.unionByName, found).groupBy("a", "b").agg(F.bit_or("bits").alias("bits")), "met")
    for done in ("grams", "paras", "near", "same", "starts", "started"):
        if done in ws.written:
            ws.drop(done)
    kind = (F.when((F.col("a_n") == F.col("b_n")) & (F.col("a_h") == F.col("b_h")), "exact")
        .when(has("START"), "excerpt")
        .when(of(has("PARAS_A") & ~has("PARAS_B"), has("PARAS_B") & ~has("PARAS_A")), "elaboration")
        .when(of(has("MOST_A"), has("MOST_B")) & (F.col("a_n") != F.col("b_n")), "insertion")
        .when(has("NEAR") & ~has("LIKE"), "focus").otherwise("other"))
    return with_about(met if whole else met.filter(has("NEAR"))).select("a", "b", kind.alias("type"))


def classify(pairs: DataFrame, docs: DataFrame, focus: tuple[float, float] = (0.4, 0.8)) -> DataFrame:
    """pairs(a, b, share) to (a, b, type): s is the shorter (smaller id on ties), l the longer document.

    ``share`` is the overlap of the term vectors as a fraction of the larger.
    """
    f = features(docs)
    side = lambda p: f.select(F.col("doc_id").alias(p), *[F.col(c).alias(f"{p}_{c}") for c in ("n", "joined", "paras", "grams")])
    j = pairs.join(side("a"), "a").join(side("b"), "b")
    swap = F.col("a_n") > F.col("b_n")
    s = lambda c: F.when(swap, F.col(f"b_{c}")).otherwise(F.col(f"a_{c}"))
    l = lambda c: F.when(swap, F.col(f"a_{c}")).otherwise(F.col(f"b_{c}"))  # noqa: E731, E741
    grams = F.size(s("grams"))
    kind = (F.when(F.col("a_joined") == F.col("b_joined"), "exact")
        .when(F.startswith(l("joined"), F.concat(s("joined"), F.lit(" "))), "excerpt")
        .when((F.size(F.array_except(s("paras"), l("paras"))) == 0) & (F.size(F.array_except(l("paras"), s("paras"))) > 0), "elaboration")
        .when((grams > 0) & (F.size(F.array_intersect(s("grams"), l("grams"))) * 10 >= grams * 9) & (l("n") > s("n")), "insertion")
        .when((F.col("share") >= focus[0]) & (F.col("share") < focus[1]), "focus").otherwise("other"))
    return j.select("a", "b", kind.alias("type"))


def census(typed: DataFrame, sets: DataFrame, results: DataFrame, titles: DataFrame) -> dict[str, DataFrame]:
    """Tables of the study for one collection.

    typed(query_id, a, b, type); sets(query_id, doc_id, lead); results(query_id, doc_id);
    titles(doc_id, title). A set counts under every type that one of its pairs has.
    """
    lead = sets.select("query_id", F.col("doc_id").alias("a"), "lead")
    labelled = typed.join(lead, ["query_id", "a"])
    per_set = labelled.select("query_id", "lead", "type").distinct()
    members = labelled.select("query_id", "lead", "type", F.explode(F.array("a", "b")).alias("doc_id")).distinct()
    t = titles.select("doc_id", "title")
    exact = typed.filter("type = 'exact'").join(t.select(F.col("doc_id").alias("a"), F.col("title").alias("ta")), "a").join(t.select(F.col("doc_id").alias("b"), F.col("title").alias("tb")), "b")
    return {
        "types": per_set.groupBy("type").agg(F.count("*").alias("sets")).join(members.groupBy("type").agg(F.count("*").alias("docs")), "type"),
        "totals": results.agg(F.count("*").alias("returned"), F.countDistinct("query_id").alias("queries")).crossJoin(members.agg(F.countDistinct("query_id", "lead").alias("sets"), F.countDistinct("query_id", "doc_id").alias("docs"), F.countDistinct("query_id").alias("with_sets"))),
        "titles": exact.agg(F.count("*").alias("pairs"), F.count_if(F.col("ta") == F.col("tb")).alias("same_title")),
    }
