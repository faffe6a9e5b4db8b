"""Identical duplicates: body length and a key over the rarest terms with their positions."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from twinfold.functions.text import TokenRules, body_length, tokens_of
from twinfold.operators.rarity import looked_up
from twinfold.runtime import broadcast_if_small, spread


def top_terms(docs: DataFrame, table: DataFrame, k: int = 6, max_idf: float | None = 0.8, occurrence: str = "first", rules: TokenRules = TokenRules(), table_rows: int | None = None, text: str = "text") -> DataFrame:
    """(doc_id, len, top) with top an array<struct(term_id, term, pos)> of the k rarest terms, rarest first.

    Texts are read once and never shuffled: a token that the table holds becomes one number of its id and position, these
    are gathered by doc_id, combined before the exchange, and the k chosen terms are named afterwards. Documents
    without an eligible term keep their row with an empty array; ``once`` takes only terms that occur once.
    """
    admitted = (table.filter(F.col("idf") <= max_idf) if max_idf is not None else table).filter(rules.keeps(F.col("term"))).select("term", "term_id")
    toks = spread(docs.select("doc_id", text)).select("doc_id", tokens_of(text).alias("t"))
    rows = toks.select("doc_id", F.size("t").cast("long").alias("len"), F.posexplode_outer("t").alias("pos", "term"))
    spot = F.shiftleft(F.col("term_id").cast("long"), 32) + F.col("pos")
    held = looked_up(rows, admitted, table_rows, "left").groupBy("doc_id").agg(F.max("len").alias("len"), F.sort_array(F.collect_list(spot)).alias("at"))
    id_at = lambda i: F.shiftright(F.get("at", i), 32)
    new = lambda x, i: (i == 0) | (id_at(i - 1) != F.shiftright(x, 32))
    alone = lambda x, i: new(x, i) & F.coalesce(id_at(i + 1) != F.shiftright(x, 32), F.lit(True))
    first = held.select("doc_id", "len", F.explode_outer(F.slice(F.filter("at", alone if occurrence == "once" else new), 1, k)).alias("x"))
    chosen = first.select("doc_id", "len", F.shiftright("x", 32).cast("int").alias("term_id"), F.col("x").bitwiseAND(0xFFFFFFFF).cast("int").alias("pos"))
    names = broadcast_if_small(admitted, table_rows) if table_rows is not None else admitted
    named = chosen.join(names, "term_id", "left")  # keeps the grouping by doc_id where it is a broadcast
    return named.groupBy("doc_id").agg(F.max("len").alias("len"), F.sort_array(F.collect_list(F.when(F.col("term_id").isNotNull(), F.struct("term_id", "term", "pos")))).alias("top"))


def items(top: Column, bin: int = 1, offset_mode: str = "relative") -> Column:
    """array<struct(term, off)>: positions, less the smallest chosen one where relative, rounded up to the bin's limit."""
    base = F.array_min(F.transform(top, lambda t: t["pos"])) if offset_mode == "relative" else F.lit(0)
    return F.transform(top, lambda t: F.struct(t["term"].alias("term"), (F.ceil((t["pos"] - base) / F.lit(float(bin))) * bin).cast("int").alias("off")))


def keyed(tops: DataFrame, k: int = 6, bin: int = 1, offset_mode: str = "relative", short: str = "null") -> DataFrame:
    """(doc_id, len, key): hex of the 160-bit key; null for fewer than k terms unless ``short`` allows them."""
    parts = items(F.slice("top", 1, k), bin, offset_mode)
    key = F.sha1(F.array_join(F.transform(parts, lambda i: F.concat_ws(":", i["term"], i["off"].cast("string"))), "|"))
    enough = F.size("top") >= (k if short == "null" else 1)
    return tops.select("doc_id", F.col("len"), F.when(enough, key).alias("key"))


def signature(docs: DataFrame, table: DataFrame, k: int = 6, bin: int = 1, offset_mode: str = "relative", max_idf: float | None = 0.8, short: str = "null", text: str = "text", **options) -> DataFrame:
    """``short``: 'null' gives documents of fewer than k terms no key, 'allow' a shorter one, 'fallback' the
    hash of their whole token stream."""
    out = keyed(top_terms(docs, table, k, max_idf, text=text, **options), k, bin, offset_mode, "null" if short == "fallback" else short)
    if short != "fallback":
        return out
    whole = docs.select("doc_id", F.sha1(F.array_join(tokens_of(text), " ")).alias("whole"))
    return out.join(whole, "doc_id").select("doc_id", "len", F.coalesce("key", "whole").alias("key"))


def key_bytes(key: Column) -> Column:
    return F.unhex(key)


def groups(sig: DataFrame, same_length: bool = True) -> DataFrame:
    """(key, [len,] n) of keys that more than one document has."""
    by = ["key", "len"] if same_length else ["key"]
    return sig.filter("key is not null").groupBy(*by).agg(F.count("*").alias("n")).filter("n > 1")


def members(sig: DataFrame, same_length: bool = True) -> DataFrame:
    by = ["key", "len"] if same_length else ["key"]
    return sig.join(groups(sig, same_length).drop("n"), by, "left_semi")


def gated_pairs(sig: DataFrame, len_tol_permille: int = 20) -> DataFrame:
    """(a, b) of one key whose lengths differ by at most the tolerance, base the longer."""
    s = sig.filter("key is not null")
    a, b = s.select("key", F.col("doc_id").alias("a"), F.col("len").alias("la")), s.select("key", F.col("doc_id").alias("b"), F.col("len").alias("lb"))
    return a.join(b, "key").filter(f"a < b and abs(la - lb) * 1000 <= {len_tol_permille} * greatest(la, lb)").select("a", "b", "key")


def verify(sig: DataFrame, docs: DataFrame, text: str = "text") -> DataFrame:
    """(key, n, n_distinct_bodies) of each group: more than one body is a false match."""
    held = members(sig)
    body = docs.select("doc_id", F.sha2(F.array_join(tokens_of(text), " "), 256).alias("body"))
    return held.join(body, "doc_id").groupBy("key", "len").agg(F.count("*").alias("n"), F.countDistinct("body").alias("n_distinct_bodies"))


#: Scripted edits: name to a function of the text column.
EDITS = {
    "ticker": lambda c: F.regexp_replace(c, r"^((?:\S+\s+){9}\S+)", "$1 (XYZ)"),
    "substitution": lambda c: F.regexp_replace(c, r"^((?:\S+\s+){4})\S+", "$1changed"),
    "appended": lambda c: F.concat(c, F.lit("\nAdditional paragraph follows here today.")),
}


def length_class(length: Column, limit: int = 200) -> Column:
    """Short documents against the others: offsets move less in a short text, and fewer rare terms are there to choose from."""
    return F.when(length < limit, f"below {limit}").otherwise(f"{limit} and more")


def robustness(docs: DataFrame, table: DataFrame, bins: tuple[int, ...] = (1, 10, 25), **options) -> DataFrame:
    """(edit, bin, band, docs, survived): keys that stay after each edit, by bin size and body length."""
    before = top_terms(docs, table, **options)
    out = []
    for name, edit in EDITS.items():
        after = top_terms(docs.withColumn("text", edit(F.col("text"))), table, **options)
        for b in bins:
            x, y = keyed(before, bin=b, offset_mode="absolute"), keyed(after, bin=b, offset_mode="absolute").select("doc_id", F.col("key").alias("key2"))
            out.append(x.filter("key is not null").join(y, "doc_id").groupBy(length_class(F.col("len")).alias("band")).agg(F.count("*").alias("docs"), F.count_if(F.col("key") == F.col("key2")).alias("survived")).select(F.lit(name).alias("edit"), F.lit(b).alias("bin"), "band", "docs", "survived"))
    return reduce(lambda a, b: a.unionByName(b), out)


def tradeoff(docs: DataFrame, table: DataFrame, bins: tuple[int, ...] = (1, 10, 25), **options) -> DataFrame:
    """(bin, band, groups, false_groups): what wider bins let together, length not compared; a group's band is that of its shortest body."""
    tops = top_terms(docs, table, **options)
    body = docs.select("doc_id", F.sha2(F.array_join(tokens_of("text"), " "), 256).alias("body"))
    out = []
    for b in bins:
        sig = keyed(tops, bin=b)
        g = members(sig, same_length=False).join(body, "doc_id").groupBy("key").agg(F.countDistinct("body").alias("bodies"), F.min("len").alias("len"))
        out.append(g.groupBy(length_class(F.col("len")).alias("band")).agg(F.count("*").alias("groups"), F.count_if(F.col("bodies") > 1).alias("false_groups")).select(F.lit(b).alias("bin"), "band", "groups", "false_groups"))
    return reduce(lambda a, b: a.unionByName(b), out)
