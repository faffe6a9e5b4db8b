"""Term listings, their merge over databases, normalized rarity, and dense ids in rarity order."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from twinfold.functions.text import TokenRules, tokens_of
from twinfold.runtime import Workspace, broadcast_if_small, spread
from twinfold.schemas import require


def normalized_idf(df: Column, n: Column | int) -> Column:
    """log((N + 1/2) / df) / log(N + 1): between 0 and 1."""
    n = F.lit(n) if isinstance(n, int) else n
    return F.log((n + 0.5) / df) / F.log(n + 1.0)


def raw_idf(df: Column, n: Column | int) -> Column:
    n = F.lit(n) if isinstance(n, int) else n
    return F.log((n + 0.5) / df)


def term_listing(docs: DataFrame, by: tuple[str, ...] = (), rules: TokenRules = TokenRules(), text: str = "text") -> DataFrame:
    """(by.., term, df, cf) in one scan and one shuffle, combined before it.

    A row's distinct tokens and then all its tokens are laid behind each other and exploded once; a position below
    the number of distinct ones counts for df, the others for cf.
    """
    toks = spread(docs.select(*by, text)).select(*by, tokens_of(text).alias("__all"))
    both = toks.select(*by, F.array_distinct("__all").alias("__once"), "__all")
    rows = both.select(*by, F.size("__once").alias("__n"), F.posexplode(F.concat("__once", "__all")).alias("__pos", "term")).filter(rules.keeps(F.col("term")))
    return rows.groupBy(*by, "term").agg(F.count_if(F.col("__pos") < F.col("__n")).alias("df"), F.count_if(F.col("__pos") >= F.col("__n")).alias("cf"))


def merge_listings(*listings: DataFrame, disjoint: bool = True, key: str = "doc_key") -> DataFrame:
    """(term, df, cf) over databases. Disjoint ones give term listings, whose counts add up.

    Databases that share documents give ``document_terms`` rows instead, in which a document of several databases has one
    key: its terms count once.
    """
    if not disjoint:
        rows = reduce(lambda a, b: a.unionByName(b), [x.select(key, "term", "n") for x in listings])
        once = rows.groupBy(key, "term").agg(F.max("n").alias("n"))
        return once.groupBy("term").agg(F.count("*").alias("df"), F.sum("n").alias("cf"))
    return reduce(lambda a, b: a.unionByName(b), [x.select("term", "df", "cf") for x in listings]).groupBy("term").agg(F.sum("df").alias("df"), F.sum("cf").alias("cf"))


def document_terms(docs: DataFrame, key: str, rules: TokenRules = TokenRules(), text: str = "text") -> DataFrame:
    """(key, term, n) of each document: the listing of a database that may share documents with others."""
    rows = spread(docs.select(key, text)).select(key, F.explode(tokens_of(text)).alias("term")).filter(rules.keeps(F.col("term")))
    return rows.groupBy(key, "term").agg(F.count("*").alias("n"))


def build_table(listing: DataFrame, n_docs: int, min_count: int = 5, basis: str = "df", max_idf: float | None = None) -> DataFrame:
    """(term, df, cf, idf) of the admitted terms."""
    out = listing.filter(F.col(basis) >= min_count).select("term", "df", "cf", normalized_idf(F.col("df"), n_docs).alias("idf"))
    return out.filter(F.col("idf") <= max_idf) if max_idf is not None else out


def assign_ids(table: DataFrame) -> DataFrame:
    """Add term_id, dense from 1 in order of (df, term): rarest first.

    Ranks inside one df value come from a window per df; the number of rarer terms comes from a
    running sum over the distinct df values, a table of a few hundred to thousand rows. No window runs over
    the whole vocabulary.
    """
    require(table, ("term", "df"), "rarity table")
    per = table.groupBy("df").count()
    before = per.select("df", (F.sum("count").over(Window.orderBy("df")) - F.col("count")).alias("before"))
    inside = table.withColumn("inside", F.row_number().over(Window.partitionBy("df").orderBy("term")))
    return inside.join(before, "df").withColumn("term_id", (F.col("before") + F.col("inside")).cast("int")).drop("before", "inside")


def rarity_table(docs: DataFrame, n_docs: int | None = None, rules: TokenRules = TokenRules(), min_count: int = 5, basis: str = "df", max_idf: float | None = None, ws: Workspace | None = None) -> DataFrame:
    """The table with ids. Texts are read once: the admitted part of the listing is written, and ranks and ids come from that."""
    ws = ws or Workspace(docs.sparkSession, "rarity")
    listing = ws.keep(term_listing(docs, rules=rules).filter(F.col(basis) >= min_count), "listing")
    n = docs.count() if n_docs is None else n_docs
    return assign_ids(build_table(listing, n, min_count, basis, max_idf))


def compare_ranks(a: DataFrame, b: DataFrame) -> DataFrame:
    """(term, rank_a, rank_b, shift): relative ranks of common terms, each in its own table."""
    rel = lambda t, name: t.withColumn("k", F.col("df")).transform(lambda x: relative_rank(x, name))
    joined = rel(a, "rank_a").join(rel(b, "rank_b"), "term")
    return joined.select("term", "rank_a", "rank_b", (F.col("rank_b") - F.col("rank_a")).alias("shift"))


def relative_rank(table: DataFrame, name: str) -> DataFrame:
    """Share of the table's terms that are rarer, from counts per df."""
    per = table.groupBy("df").count()
    w = Window.orderBy("df")
    spot = per.select("df", (F.sum("count").over(w) - F.col("count")).alias("rarer"), F.sum("count").over(Window.partitionBy()).alias("total"))
    return table.select("term", "df").join(spot, "df").select("term", F.coalesce(F.try_divide(F.col("rarer"), F.col("total") - 1), F.lit(0.0)).alias(name))


def looked_up(rows: DataFrame, table: DataFrame, size: int | None = None, how: str = "inner") -> DataFrame:
    """Join of rows(term, ..) with the table; broadcast only under a counted size."""
    return rows.join(broadcast_if_small(table, size) if size is not None else table, "term", how)


def policy(name: str, snapshots: list[tuple[str, DataFrame]], every: int = 2, domain: Column | None = None, **options) -> dict[str, DataFrame]:
    """The rarity table in force at each snapshot.

    ``frozen`` keeps the first, ``always`` and ``two_pass`` rebuild from each snapshot itself, ``every_k``
    rebuilds at every k-th. The scope is the whole meta-collection, or the documents of one ``domain``, a condition.
    """
    out, current = {}, None
    for i, (label, docs) in enumerate(snapshots):
        docs = docs.filter(domain) if domain is not None else docs
        if current is None or name in ("always", "two_pass") or (name == "every_k" and i % every == 0):
            current = rarity_table(docs, **options)
        elif name not in ("frozen", "every_k"):
            raise ValueError(name)
        out[label] = current
    return out
