"""Duplicate sets from pairs, which are not transitive."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twinfold.operators.components import connected_components
from twinfold.runtime import Workspace


def components(pairs: DataFrame, ws: Workspace) -> DataFrame:
    """(doc_id, set_id): transitive closure, the over-merging baseline; set_id is the smallest member."""
    roots = connected_components(pairs.select(F.col("a").alias("u"), F.col("b").alias("v")), ws)
    return roots.select(F.col("node").alias("doc_id"), F.col("root").alias("set_id")).unionByName(roots.select(F.col("root").alias("doc_id"), F.col("root").alias("set_id")).distinct())


def star(pairs: DataFrame, ws: Workspace, walk_edges: int = 100_000) -> DataFrame:
    """(doc_id, set_id): leaders over the whole corpus, as a single walk in order of id gives them, and their followers;
    a document that ends without a set mate is in no set.

    Components are found first. One of at most ``walk_edges`` pairs is walked in one task, whatever the length of its
    chains; larger ones go by rounds, in which a document with no smaller open neighbour becomes a leader, takes its open
    neighbours, and both leave. Rounds are written, and there is no limit to them.
    """
    edges = ws.keep(pairs.select(F.col("a").alias("u"), F.col("b").alias("v")).filter("u <> v").distinct(), "star_edges")
    roots = connected_components(edges, ws, "star_components")
    part = roots.unionByName(roots.select(F.col("root").alias("node"), "root").distinct())
    named = edges.join(part, F.col("u") == F.col("node")).select("u", "v", "root")
    sizes = ws.keep(named.groupBy("root").agg(F.count("*").alias("n")), "star_sizes")

    def walk(pdf: pd.DataFrame) -> pd.DataFrame:
        linked = set(zip(pdf["u"], pdf["v"]))
        lead = _walk(sorted({x for e in linked for x in e}), linked)
        led = {x for d, x in lead.items() if d != x}
        return pd.DataFrame([(d, x) for d, x in lead.items() if x in led], columns=["doc_id", "set_id"])

    done = named.join(sizes.filter(F.col("n") <= walk_edges), "root", "left_semi").groupBy("root").applyInPandas(walk, "doc_id long, set_id long")
    open_edges, step = ws.keep(named.join(sizes.filter(F.col("n") > walk_edges), "root", "left_semi").select("u", "v"), "star_open_0"), 0
    while open_edges.limit(1).count():
        step += 1
        later = open_edges.select("v").distinct()
        lead = open_edges.select("u").distinct().join(later, F.col("u") == F.col("v"), "left_anti")
        taken = open_edges.join(lead, "u", "left_semi").groupBy("v").agg(F.min("u").alias("set_id")).select(F.col("v").alias("doc_id"), "set_id")
        own = lead.select(F.col("u").alias("doc_id"), F.col("u").alias("set_id"))
        settled = ws.keep(taken.unionByName(own), f"star_sets_{step}")
        done = done.unionByName(settled)
        gone = settled.select("doc_id")
        left = open_edges.join(gone, F.col("u") == F.col("doc_id"), "left_anti").join(gone, F.col("v") == F.col("doc_id"), "left_anti")
        open_edges = ws.keep(left, f"star_open_{step}")
        if not step % 20:  # one plan reads twenty rounds at most
            done = ws.keep(done, f"star_done_{step}")
    return done


def _walk(order: list[int], linked: set[tuple[int, int]]) -> dict[int, int]:
    """Leader walk of one list: a document joins the first earlier leader that it matches."""
    near: dict[int, list[int]] = {}
    for a, b in linked:
        near.setdefault(a, []).append(b)
        near.setdefault(b, []).append(a)
    place: dict[int, int] = {}  # of leaders, in the order in which they became such
    out: dict[int, int] = {}
    for d in order:
        lead = min((x for x in near.get(d, ()) if x in place), key=place.__getitem__, default=None)
        if lead is None:
            place[d] = len(place)
        out[d] = d if lead is None else lead
    return out


def leader_sets(results: DataFrame, pairs: DataFrame) -> DataFrame:
    """results(query_id, rank, doc_id), pairs(query_id, a, b) to (query_id, rank, doc_id, lead), one walk per list.

    Lists are bounded by their length (hundreds); every listed document comes back, its own leader where
    it matches none.
    """

    def fold(key, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        left = left.sort_values(["rank", "doc_id"])
        lead = _walk(left["doc_id"].tolist(), set(zip(right["a"], right["b"])))
        return left.assign(lead=left["doc_id"].map(lead))[["query_id", "rank", "doc_id", "lead"]]

    return results.select("query_id", F.col("rank").cast("int").alias("rank"), "doc_id").groupBy("query_id").cogroup(pairs.select("query_id", "a", "b").groupBy("query_id")).applyInPandas(fold, "query_id long, rank int, doc_id long, lead long")


def cliques(pairs: DataFrame, ws: Workspace) -> DataFrame:
    """(set_id, n, is_clique) of the components: whether every pair of members is linked."""
    sets = components(pairs, ws)
    n = sets.groupBy("set_id").agg(F.count("*").alias("n"))
    links = pairs.select("a").join(sets, F.col("a") == F.col("doc_id")).groupBy("set_id").agg(F.count("*").alias("links"))
    return n.join(links, "set_id").select("set_id", "n", (F.col("links") * 2 == F.col("n") * (F.col("n") - 1)).alias("is_clique"))
