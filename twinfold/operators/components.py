"""Connected components of an edge table, by alternating star contractions.

Each round rewires every node to the smallest node it has seen, on the side of larger neighbours and
then on the side of smaller ones; edges shrink to stars in logarithmically many rounds. Every round
is written to the shared folder, so lineage stays short and a lost executor costs one reread.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twinfold.runtime import Workspace


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    return both.join(least, "u").filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    least = down.groupBy("u").agg(F.min("v").alias("m"))
    moved = down.join(least, "u").filter("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.unionByName(least.select("u", F.col("m").alias("v"))).distinct()


def connected_components(edges: DataFrame, ws: Workspace, name: str = "components", max_rounds: int = 60) -> DataFrame:
    """(node, root) for every node of edges(u, v) that is not its own root; root is the smallest node reachable.

    Self-loops and rows with a null end are ignored; repeated edges count once; no edges give no rows.
    """
    current = ws.keep(edges.filter("u <> v").select("u", "v").distinct(), f"{name}_0")
    mark = None
    for step in range(1, max_rounds + 1):
        grown = ws.keep(_large_star(current), f"{name}_{step}a")
        current = ws.keep(_small_star(grown), f"{name}_{step}b")
        ws.drop(f"{name}_{step}a")
        now = current.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if step > 1:
            ws.drop(f"{name}_{step - 1}b")
        if now == mark:
            return current.select(F.col("u").alias("node"), F.col("v").alias("root"))
        mark = now
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")
