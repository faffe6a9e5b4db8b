"""Growth of collections, correlation of their rarity tables, and survival of signatures built from them."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from twinfold.functions.text import TokenRules, explode_terms
from twinfold.operators import rankcorr, rarity
from twinfold.runtime import Workspace, spread

#: Membership of the three monthly snapshots: doc_id % 1000 below the limit.
SNAPSHOTS = {"aug": 848, "sep": 933, "oct": 1000}
PERIODS = (("aug", "sep"), ("sep", "oct"), ("aug", "oct"))


def member(name: str, doc_id: Column | None = None) -> Column:
    return (doc_id if doc_id is not None else F.col("doc_id")) % 1000 < SNAPSHOTS[name]


def snapshot_counts(docs: DataFrame, rules: TokenRules = TokenRules()) -> DataFrame:
    """(term, aug, sep, oct): document counts in all three snapshots from one scan."""
    rows = explode_terms(spread(docs.select("doc_id", "text")), rules)
    return rows.groupBy("term").agg(*[F.count_if(member(s)).alias(s) for s in SNAPSHOTS])


def snapshot_sizes(docs: DataFrame) -> dict[str, int]:
    return docs.agg(*[F.count_if(member(s)).alias(s) for s in SNAPSHOTS]).first().asDict()


def table_of(counts: DataFrame, name: str, n_docs: int, min_count: int = 5, max_idf: float | None = None) -> DataFrame:
    out = counts.filter(F.col(name) >= min_count).select("term", F.col(name).alias("df"), F.col(name).alias("cf"), rarity.normalized_idf(F.col(name), n_docs).alias("idf"))
    return out.filter(F.col("idf") <= max_idf) if max_idf is not None else out


def growth(docs: DataFrame, by: Column) -> DataFrame:
    """(db, aug, sep, oct, pct1, pct2) with a total row, whose db is 'total'."""
    counted = docs.rollup(by.alias("db")).agg(*[F.count_if(member(s)).alias(s) for s in SNAPSHOTS])
    pct = lambda a, b: F.try_divide(100.0 * (F.col(b) - F.col(a)), F.col(a))
    return counted.select(F.coalesce("db", F.lit("total")).alias("db"), *SNAPSHOTS, pct("aug", "sep").alias("pct1"), pct("sep", "oct").alias("pct2"))


def rank_table(docs: DataFrame, kinds: tuple[str, ...] = ("alpha", "alnum_plus"), form=rankcorr.spearman_ties, min_count: int = 5, ws: Workspace | None = None) -> DataFrame:
    """(period, kind, n, r) for every period and term set, on terms that both snapshots admit.

    Texts are read once: the widest set holds the others, and its counts are written.
    """
    ws = ws or Workspace(docs.sparkSession, "drift")
    widest = next(k for k in ("all", "alnum_plus", "alpha") if k in kinds)
    held = ws.keep(snapshot_counts(docs, TokenRules(widest)), "snapshot_counts")
    out = []
    for kind in kinds:
        counts = held if kind == widest else held.filter(TokenRules(kind).keeps(F.col("term")))
        for a, b in PERIODS:
            pairs = counts.filter((F.col(a) >= min_count) & (F.col(b) >= min_count)).select("term", F.col(a).alias("x"), F.col(b).alias("y"))
            out.append(form(pairs).select(F.lit(f"{a}-{b}").alias("period"), F.lit(kind).alias("kind"), "n", "r"))
    return reduce(lambda x, y: x.unionByName(y), out)


def sample_per_group(docs: DataFrame, key: str, n: int, seed: int | None = None) -> DataFrame:
    """n documents of each group: by a hash of id and seed, or the smallest ids without one."""
    order = F.xxhash64("doc_id", F.lit(seed)) if seed is not None else F.col("doc_id")
    return docs.withColumn("__n", F.row_number().over(Window.partitionBy(key).orderBy(order, "doc_id"))).filter(F.col("__n") <= n).drop("__n")


def survival(docs: DataFrame, counts: DataFrame, sizes: dict[str, int], sample: DataFrame, domain: str = "lang", kmax: int = 30, equality: str = "sequence", terms: str = "all", max_idf: float | None = 0.8, min_count: int = 5, rules: TokenRules = TokenRules()) -> DataFrame:
    """(domain, period, k, unchanged, total) for k = 1..kmax, with 'all' for all domains.

    The tables of the three snapshots come as three count columns, so terms are looked up once; all k
    come from one top-kmax list per table. ``common`` keeps, for each period, terms of the older table
    only. A document whose list is shorter than k has no signature of that length under that table; it counts in
    the total and is unchanged when both lists are equal.
    """
    words = explode_terms(sample, rules, keep=("doc_id", F.col(domain).alias("domain"))).join(counts, "term")

    def top(name: str, also: str | None = None) -> Column:
        ok = (F.col(name) >= min_count)
        if max_idf is not None:
            ok = ok & (rarity.normalized_idf(F.when(F.col(name) > 0, F.col(name)), sizes[name]) <= max_idf)
        if also:
            ok = ok & (F.col(also) >= min_count)
        chosen = F.array_compact(F.collect_list(F.when(ok, F.struct(F.col(name).alias("df"), "term"))))
        return F.transform(F.slice(F.sort_array(chosen), 1, kmax), lambda t: t["term"])

    lists = {}
    for a, b in PERIODS:
        lists[(a, b, "x")] = top(a)
        lists[(a, b, "y")] = top(b, a if terms == "common" else None)
    held = words.groupBy("doc_id", "domain").agg(*[v.alias("_".join(k)) for k, v in lists.items()])
    base = sample.select("doc_id", F.col(domain).alias("domain")).join(held.drop("domain"), "doc_id", "left")
    empty = F.array().cast("array<string>")
    rows = base.select("domain", F.explode(F.array(*[F.struct(F.lit(f"{a}-{b}").alias("period"), F.coalesce(f"{a}_{b}_x", empty).alias("x"), F.coalesce(f"{a}_{b}_y", empty).alias("y")) for a, b in PERIODS])).alias("p")).select("domain", "p.*")
    cut = rows.withColumn("k", F.explode(F.sequence(F.lit(1), F.lit(kmax))))
    x, y = F.slice("x", 1, F.col("k")), F.slice("y", 1, F.col("k"))
    if equality == "set":
        x, y = F.sort_array(x), F.sort_array(y)
    elif equality == "hash":
        x, y = F.sha1(F.array_join(x, "|")), F.sha1(F.array_join(y, "|"))
    return _per_domain(cut.withColumn("same", x == y))


def _per_domain(rows: DataFrame) -> DataFrame:
    counted = rows.groupBy("domain", "period", "k").agg(F.count_if("same").alias("unchanged"), F.count("*").alias("total"))
    whole = counted.groupBy("period", "k").agg(F.sum("unchanged").alias("unchanged"), F.sum("total").alias("total")).select(F.lit("all").alias("domain"), "period", "k", "unchanged", "total")
    return counted.unionByName(whole)
