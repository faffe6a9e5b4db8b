"""Non-identical duplicates: date, length and the set of rarest terms, joined by a rare-term prefix."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from twinfold.functions.text import TokenRules, explode_terms, tokens_of
from twinfold.operators import setjoin, vecjoin
from twinfold.operators.rarity import looked_up
from twinfold.operators.setjoin import decide, need, prefix_length, shared_count  # noqa: F401
from twinfold.runtime import Workspace, spread


def stand_in_date(doc_id: Column) -> Column:
    """A publication day for tables without one, over three months."""
    return F.date_add(F.lit("2002-08-01").cast("date"), (doc_id % 92).cast("int"))


def signature(docs: DataFrame, table: DataFrame, n: int = 60, pub_date: Column | None = None, rules: TokenRules = TokenRules(), table_rows: int | None = None, max_idf: float | None = None, text: str = "text") -> DataFrame:
    """(doc_id, pub_day, len, vec): vec holds the ids of the n rarest terms, rarest first.

    Texts are read once. Distinct terms are looked up where they are read; one exchange of ids, combined before it,
    gathers them by document. Documents without an eligible term keep their row with an empty vector. Nothing but text
    and date of a document has a part in its signature.
    """
    admitted = (table.filter(F.col("idf") <= max_idf) if max_idf is not None else table).filter(rules.keeps(F.col("term"))).select("term", "term_id")
    day = pub_date if pub_date is not None else stand_in_date(F.col("doc_id"))
    dealt = spread(docs.select("doc_id", F.datediff(day, F.lit("1980-01-01").cast("date")).alias("pub_day"), F.col(text).alias("text")))
    toks = dealt.select("doc_id", "pub_day", tokens_of("text").alias("t"))
    rows = toks.select("doc_id", "pub_day", F.size("t").cast("long").alias("len"), F.explode_outer(F.array_distinct("t")).alias("term"))
    return looked_up(rows, admitted, table_rows, "left").groupBy("doc_id", "pub_day", "len").agg(F.slice(F.sort_array(F.collect_list("term_id")), 1, n).alias("vec"))


def pad(sig: DataFrame, docs: DataFrame, table: DataFrame, n: int = 60, how: str = "own", rules: TokenRules = TokenRules(), text: str = "text") -> DataFrame:
    """Fill short vectors with entries from outside the table, as negative ids.

    ``own``: the document's own unlisted terms, by term; ``sentinel``: numbered fillers equal for all
    documents, at least -n; they never enter the prefix, as it is taken from the positive ids first.
    """
    if how == "sentinel":
        return sig.withColumn("vec", F.concat("vec", F.expr(f"transform(sequence(1, greatest(1, {n} - size(vec))), i -> -i)"))).withColumn("vec", F.slice("vec", 1, n))
    unlisted = explode_terms(spread(docs.select("doc_id", text)), rules, text).join(table.select("term"), "term", "left_anti")
    fill = unlisted.groupBy("doc_id").agg(F.slice(F.transform(F.sort_array(F.collect_list("term")), lambda t: pad_id(t)), 1, n).alias("fill"))
    return sig.join(fill, "doc_id", "left").withColumn("vec", F.slice(F.array_distinct(F.concat("vec", F.coalesce("fill", F.array().cast("array<int>")))), 1, n)).drop("fill")


def pad_id(term: Column) -> Column:
    """A negative 31-bit id from a portable hash of the term."""
    return (-1 - F.conv(F.substr(F.md5(term), F.lit(1), F.lit(7)), 16, 10).cast("long")).cast("int")


def compare(a: Column, b: Column, n_need: Column | int = 48) -> Column:
    """struct(shared, compared, decision): entries of a inspected, rarest first, until the outcome is certain."""
    goal = F.lit(n_need) if isinstance(n_need, int) else n_need
    start = F.struct(F.lit(0).alias("hits"), F.lit(0).alias("seen"), F.lit(False).alias("over"))
    allowed = F.size(a) - goal  # misses that still leave the goal in reach

    def step(s: Column, x: Column) -> Column:
        hit = F.array_contains(b, x).cast("int")
        hits, seen = s["hits"] + hit, s["seen"] + 1
        over = (hits >= goal) | (seen - hits > allowed)
        return F.struct(F.when(s["over"], s["hits"]).otherwise(hits).alias("hits"), F.when(s["over"], s["seen"]).otherwise(seen).alias("seen"), (s["over"] | over).alias("over"))

    done = F.aggregate(a, start, step)
    return F.struct(shared_count(a, b).alias("shared"), done["seen"].alias("compared"), (done["hits"] >= goal).alias("decision"))


def windows(x: str, y: str, date_window: int | None, len_tol_permille: int | None) -> Column:
    """Both windows on the columns pub_day and len of two sides; the length tolerance is a share of the longer."""
    ok = F.lit(True)
    if date_window is not None:
        ok = ok & (F.abs(F.col(f"{x}_pub_day") - F.col(f"{y}_pub_day")) <= date_window)
    if len_tol_permille is not None:
        ok = ok & (F.abs(F.col(f"{x}_len") - F.col(f"{y}_len")) * 1000 <= F.greatest(f"{x}_len", f"{y}_len") * len_tol_permille)
    return ok


def class_pairs(sig: DataFrame, ratio_permille: int = 800, base: str = "longer", date_window: int | None = None, len_tol_permille: int | None = 200, min_terms: int = 0, n: int = 60) -> tuple[DataFrame, DataFrame]:
    """(links(a, b, shared) between classes, members(cid, doc_id, pub_day, len, vec)).

    A class holds the documents of one vector, date bin and length bin; bins are as wide as the windows, so documents
    inside the windows are in the same bin or a neighbouring one. ``setjoin.expanded`` turns links into pairs.
    """
    s = sig.filter(F.size("vec") >= max(1, min_terms)).select("doc_id", "pub_day", "len", "vec")
    bins = []
    if date_window is not None:
        s, bins = s.withColumn("day_bin", F.floor(F.col("pub_day") / (date_window + 1))), bins + ["day_bin"]
    if len_tol_permille is not None:
        s, bins = s.filter("len > 0").withColumn("length_bin", length_bin(F.col("len"), len_tol_permille)), bins + ["length_bin"]
    members = setjoin.classed(s, *bins)
    return setjoin.class_links(members, ratio_permille, base, n, "day_bin" if date_window is not None else None, "length_bin" if len_tol_permille is not None else None), members


def pairs(sig: DataFrame, ratio_permille: int = 800, base: str = "longer", date_window: int | None = None, len_tol_permille: int | None = 200, min_terms: int = 0, mode: str = "prefix", n: int = 60) -> DataFrame:
    """(a, b, shared) of documents whose vectors pass ``decide`` inside the windows.

    ``prefix`` joins classes of copies on (rare id, date bin, length bin), whatever the base, and expands the links by
    membership; base ``truncate`` cuts both vectors to the size of the shorter. ``cross`` compares all pairs, the
    baseline for small inputs and tests; ``bins`` compares within date and length bins.
    """
    if mode == "prefix":
        links, members = class_pairs(sig, ratio_permille, base, date_window, len_tol_permille, min_terms, n)
        return setjoin.expanded(links, members, "pub_day", "len", where=windows("x", "y", date_window, len_tol_permille))
    s = sig.filter(F.size("vec") >= max(1, min_terms))
    side = lambda p: s.select(F.col("doc_id").alias(p), *[F.col(c).alias(f"{p}_{c}") for c in ("pub_day", "len", "vec")])
    hold = (F.col("a") < F.col("b")) & windows("a", "b", date_window, len_tol_permille)
    if mode == "bins":
        width = date_window if date_window is not None else 42
        day = lambda p: F.floor(F.col(f"{p}_pub_day") / (width + 1))
        left = side("a").withColumn("d", day("a")).withColumn("l", F.explode(length_bins(F.col("a_len"), len_tol_permille or 200, False)))
        right = side("b").withColumn("d", F.explode(F.array(day("b") - 1, day("b"), day("b") + 1))).withColumn("l", F.explode(length_bins(F.col("b_len"), len_tol_permille or 200, True)))
        met = left.join(right, ["d", "l"]).filter(hold)
    elif mode == "cross":
        met = side("a").join(side("b"), hold)
    else:
        raise ValueError(mode)
    counted = met.withColumn("shared", shared_count(F.col("a_vec"), F.col("b_vec"), base))
    return counted.filter(decide(F.col("shared"), F.size("a_vec"), F.size("b_vec"), ratio_permille, base, n)).select("a", "b", F.col("shared").cast("int").alias("shared"))


def block_pairs(sig: DataFrame, ws: Workspace, ratio_permille: int = 800, base: str = "longer", len_tol_permille: int | None = 200, block: int = vecjoin.BLOCK, also: tuple[str, ...] = ()) -> DataFrame:
    """(a, b, shared) of ``pairs``, and ``longest``, the size of the longer vector, if ``also`` names it, base ``longer`` or ``truncate`` without a date window: classes of equal vectors, and lengths where these count,
    meet block by block and are decided where they meet, so candidates are neither written nor shuffled; links expand by membership."""
    s = sig.filter(F.size("vec") > 0)
    s = s.withColumn("len", F.lit(0).cast("long")) if len_tol_permille is None else s.filter("len > 0").withColumn("len", F.col("len").cast("long"))
    members = s.select("doc_id", F.xxhash64("vec", "len").alias("cid"), "len", "vec")
    classes = ws.keep(members.groupBy("cid").agg(F.first("vec").alias("vec"), F.first("len").alias("len"), F.count("*").alias("held")), "classes")
    alone = classes.filter("held > 1").select(F.col("cid").alias("a"), F.col("cid").alias("b"), F.size("vec").alias("shared"), F.size("vec").alias("longest"))
    links = vecjoin.block_links(classes, ratio_permille, base, len_tol_permille, ws, block)
    return setjoin.expanded(links.unionByName(alone), members.select("doc_id", "cid"), also=also)


def length_bin(length: Column, tol_permille: int) -> Column:
    """Logarithmic bins, one tolerance wide."""
    return F.floor(F.log(length.cast("double")) / -math.log(1 - tol_permille / 1000))


def length_bins(length: Column, tol_permille: int, spread: bool) -> Column:
    """The bin as an array; ``spread`` adds both neighbours. Length 0 has no bin."""
    b = length_bin(length, tol_permille)
    own = F.array(b - 1, b, b + 1) if spread else F.array(b)
    return F.when(length > 0, own).otherwise(F.array().cast("array<bigint>"))


def pairs_in_results(results: DataFrame, sig: DataFrame, **options) -> DataFrame:
    """(query_id, a, b, shared) inside each result list; only the listed signatures are read."""
    held = results.select("query_id", "doc_id").join(sig, "doc_id")
    side = lambda p: held.select("query_id", F.col("doc_id").alias(p), F.col("pub_day").alias(f"{p}_day"), F.col("len").alias(f"{p}_len"), F.col("vec").alias(f"{p}_vec"))
    met = side("a").join(side("b"), "query_id").filter("a < b")
    met = met.withColumn("shared", shared_count(F.col("a_vec"), F.col("b_vec")))
    met = met.filter(F.abs(F.col("a_day") - F.col("b_day")) <= options.get("date_window", 42)).filter(F.abs(F.col("a_len") - F.col("b_len")) * 1000 <= F.greatest("a_len", "b_len") * options.get("len_tol_permille", 200))
    met = met.filter((F.size("a_vec") >= options.get("min_terms", 20)) & (F.size("b_vec") >= options.get("min_terms", 20)))
    return met.filter(decide(F.col("shared"), F.size("a_vec"), F.size("b_vec"), options.get("ratio_permille", 800))).select("query_id", "a", "b", F.col("shared").cast("int").alias("shared"))


def indexed_rows(rows: pa.Table, ratio_permille: int = 800) -> dict:
    """The index of a block of rows(doc_id, at, len, table_version, vec), with what ``pairs_with_block`` compares besides vectors."""
    return vecjoin.indexed(*setjoin.flat_sets(rows), ratio_permille) | {c: rows.column(c).to_numpy() for c in ("doc_id", "at", "len", "table_version")}


def pairs_with_block(x: dict, batch: pa.RecordBatch, width: int, ratio_permille: int = 800, len_tol_permille: int = 200) -> Iterator[pa.RecordBatch]:
    """(a, b, shared) of a batch of rows, and ``own``, with those of the block: of one version, at most ``width`` apart in ``at``, inside
    the length window, and passing ``decide``. Rows of the block itself, ``own``, meet those of smaller doc_id alone, so a pair comes once."""
    flat, ends = setjoin.flat_sets(batch)
    code, sketch = vecjoin.coded(x, flat), vecjoin.sketches(flat, ends)
    doc, at, length, version, own = (batch.column(c).to_numpy() for c in ("doc_id", "at", "len", "table_version", "own"))
    for first, _, row, owner in vecjoin.met(x["head"], code, ends, vecjoin.prefix(np.diff(ends), ratio_permille)):
        row = row + first
        inside = (np.abs(at[row] - x["at"][owner]) <= width) & (np.abs(length[row] - x["len"][owner]) * 1000 <= np.maximum(length[row], x["len"][owner]) * len_tol_permille)
        inside &= (version[row] == x["table_version"][owner]) & np.where(own[row] == 1, x["doc_id"][owner] < doc[row], x["doc_id"][owner] != doc[row])
        row, owner = vecjoin.once(row[inside], owner[inside], len(x["m"]))
        row, owner, shared = vecjoin.verified(x, code, ends, sketch, row, owner, ratio_permille)
        one, other = doc[row], x["doc_id"][owner]
        yield pa.RecordBatch.from_arrays([pa.array(np.minimum(one, other)), pa.array(np.maximum(one, other)), pa.array(shared.astype(np.int32))], ["a", "b", "shared"])


def truncated_pairs(sig: DataFrame, ratio_permille: int = 800, len_tol_permille: int = 200, min_terms: int = 1) -> DataFrame:
    """Short-document option: both vectors cut to the size of the shorter, rarest first. Each vector's own prefix loses
    nothing, as a cut vector's prefix is no longer than that."""
    return pairs(sig, ratio_permille, "truncate", None, len_tol_permille, min_terms)


def overflow(pub_day: Column, length: Column, vec: Column) -> Column:
    """Whether ``pack`` has to clamp: a day or length outside 16 bits, an id outside 24."""
    wide = lambda c, most: F.coalesce((c < 0) | (c > most), F.lit(False))
    return wide(pub_day, 65535) | wide(length, 65535) | F.exists(vec, lambda i: (i < 0) | (i > 0xFFFFFF))


def pack(pub_day: Column, length: Column, vec: Column) -> Column:
    """Binary of 2 + 2 + 3 bytes a term; both 16-bit fields stop at 65,535, which ``overflow`` tells."""
    two = lambda c: F.lpad(F.hex(F.least(F.greatest(c, F.lit(0)), F.lit(65535)).cast("long")), 4, "0")
    return F.unhex(F.concat(two(pub_day), two(length), F.array_join(F.transform(vec, lambda i: F.lpad(F.hex(i.cast("long")), 6, "0")), "")))


def unpack(packed: Column) -> Column:
    h = F.hex(packed)
    number = lambda a, n: F.conv(F.substr(h, a, F.lit(n)), 16, 10).cast("int")
    terms = F.when(F.length(h) > 8, F.transform(F.sequence(F.lit(0), (F.length(h) / 6 - F.lit(8 / 6)).cast("int") - 1), lambda i: number(9 + 6 * i, 6))).otherwise(F.array().cast("array<int>"))
    return F.struct(number(F.lit(1), 4).alias("pub_day"), number(F.lit(5), 4).alias("len"), terms.alias("vec"))
