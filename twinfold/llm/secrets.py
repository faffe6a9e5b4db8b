"""Operator 8: secret scan by fixed patterns and a randomness test battery. DataFrame functions only.

Besides the three base patterns, long tokens are tested for randomness under the encoding their
characters suggest: chi-squared uniformity over the character classes of the alphabet, runs above and below its
middle, and lag-1 serial correlation. Fisher's method joins the three into one measure, small where a token looks
random. What is reported is controlled, not what is rejected: a token's p-value is the share of ordinary tokens that
look as random as it does. Ordinary are tokens of letters alone or of digits alone, separators aside, as words and
numbers are; the null of an encoding and length band holds the ordinary tokens that the alphabet can spell, in either
case, of that length or shorter and measured as if it went on alike to it. Benjamini and Hochberg's rule then bounds the share of false
reports in each. Texts are scanned whole; only counts per (encoding, band, bin of the measure), a table of fixed size, are
gathered.
"""

from __future__ import annotations

import itertools
import math
from collections import Counter, defaultdict
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from twinfold.runtime import Workspace

#: The base patterns and the least length of what they find.
ASSIGN = r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"(?<![0-9a-f])[0-9a-f]{16,}"  # a maximal run, as the class has no other way to match
LEAST_ASSIGN, LEAST_ACCESS = 12, 18
#: Characters of a token, and of the parts in which one that fits no alphabet is tested. An equals sign is only padding at the end.
TOKEN, PARTS = "A-Za-z0-9+/_-", ("A-Za-z0-9+/", "A-Za-z0-9_-")

#: Alphabets by encoding, most restrictive first.
ALPHABETS = {
    "hex": "0123456789abcdef",
    "HEX": "0123456789ABCDEF",
    "base32": "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567",
    "base36": "0123456789abcdefghijklmnopqrstuvwxyz",
    "BASE36": "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZ",
    "base64": "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/",
    "base64url": "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789-_",
}
TOP_BAND = 12  # 64 symbols and more
BIN_STEPS, BINS = 8, 700  # bins of the measure are eighths; three p-values of 1e-12 make 663


BITS = {k: math.log2(len(v)) for k, v in ALPHABETS.items()}


def found_spans(text: Column, pattern: str, least: int = 0, group: int = 0) -> Column:
    """array<struct(start, end)> of the leftmost non-overlapping matches, in code points, end exclusive;
    those whose ``group`` is shorter than ``least`` are dropped after matching."""
    hits = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    named = F.regexp_extract_all(text, F.lit(pattern), F.lit(group)) if group else hits
    rows = F.arrays_zip(F.split(text, pattern, -1).alias("gap"), hits.alias("hit"), named.alias("part"))
    zero = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,end:int,n:int,value:string>>").alias("out"))

    def step(acc, row):
        start = acc["at"] + F.length(row["gap"])
        end = start + F.coalesce(F.length(row["hit"]), F.lit(0))
        one = F.struct(start.alias("start"), end.alias("end"), F.length(row["part"]).alias("n"), row["hit"].alias("value"))
        return F.struct(end.alias("at"), F.when(row["hit"].isNotNull(), F.array_append(acc["out"], one)).otherwise(acc["out"]).alias("out"))

    walked = F.filter(F.aggregate(rows, zero, step)["out"], lambda s: s["n"] >= least)
    return F.when(text.rlike(pattern), walked).otherwise(zero["out"])


def least_length(bits: float) -> int:
    """The fewest characters that hold ``bits`` under the largest alphabet."""
    return math.ceil(bits / math.log2(max(map(len, ALPHABETS.values()))))


def token_pattern(chars: str, least: int) -> str:
    return rf"(?<![{chars}])[{chars}]{{{least},}}(?:=+(?![={TOKEN}]))?"


def token_spans(text: Column, least: int) -> Column:
    """array<struct(start, end, n, value)> of the tokens of ``least`` characters; one that mixes +/ with -_ is
    replaced by its parts under either alphabet, each once."""

    def parts(t: Column) -> Column:
        found = F.array_distinct(F.concat(*[found_spans(t["value"], token_pattern(c, least)) for c in PARTS]))
        return F.transform(found, lambda s: F.struct((t["start"] + s["start"]).alias("start"), (t["start"] + s["end"]).alias("end"), s["n"].alias("n"), s["value"].alias("value")))

    mixed = lambda t: t["value"].rlike("[+/]") & t["value"].rlike("[_-]")
    tokens = found_spans(text, token_pattern(TOKEN, least))
    return F.flatten(F.transform(tokens, lambda t: F.when(mixed(t), parts(t)).otherwise(F.array(t))))


def fits(value: Column, chars: str) -> Column:
    safe = "".join("\\" + c if c in "+/-_" else c for c in chars)
    return value.rlike(f"^[{safe}]+$")


def encoding_of(value: Column) -> Column:
    choice = reduce(lambda c, item: c.when(fits(value, item[1]), item[0]), ALPHABETS.items(), F)
    return choice.otherwise(F.lit(None))


def normal_tail(z: Column) -> Column:
    """Upper tail of the normal distribution, by its logistic approximation (error below 2e-4)."""
    z = F.greatest(F.least(z, F.lit(9.0)), F.lit(-9.0))
    return 1 / (1 + F.exp(1.5976 * z + 0.070566 * z * z * z))


def class_sizes(alphabet: str) -> list[int]:
    """Sizes of the runs of one character class (upper, lower, digit, other) in an alphabet, in its order."""
    kind = lambda c: "u" if c.isupper() else "l" if c.islower() else "d" if c.isdigit() else "o"
    return [len(list(g)) for _, g in itertools.groupby(alphabet, kind)]


def lookup(values: dict, key: Column) -> Column:
    return F.element_at(F.create_map(*[x for k, v in values.items() for x in (F.lit(k), v if isinstance(v, Column) else F.lit(v))]), key)


def statistics(tokens: DataFrame) -> DataFrame:
    """tokens(.., value) plus encoding, where it is not given, n and the statistics of the three tests; rows without an encoding go.

    Uniformity counts symbols by the classes of the alphabet (its two halves where it has one class), as words and
    numbers miss whole classes.
    """
    sizes = {k: (c if len(c := class_sizes(v)) > 1 else [len(v) // 2, len(v) - len(v) // 2]) for k, v in ALPHABETS.items()}
    edges = {k: F.array(*[F.lit(x) for x in itertools.accumulate([0, *c])]) for k, c in sizes.items()}
    named = tokens.withColumn("body", F.rtrim(F.col("value"), F.lit("="))).withColumn("encoding", F.col("encoding") if "encoding" in tokens.columns else encoding_of(F.col("body"))).filter("encoding is not null and length(body) >= 2")
    named = named.withColumn("alphabet", lookup(ALPHABETS, F.col("encoding"))).withColumn("edges", lookup(edges, F.col("encoding")))
    sliced = named.withColumn("x", F.expr("transform(sequence(1, length(body)), i -> instr(alphabet, substr(body, i, 1)) - 1)")).withColumn("n", F.size("x")).withColumn("m", F.length("alphabet"))
    uniform = F.expr("""aggregate(sequence(0, size(edges) - 2), 0.0D, (s, j) -> s +
        pow(size(filter(x, v -> v >= edges[j] AND v < edges[j + 1])) - n * double(edges[j + 1] - edges[j]) / m, 2) / (n * double(edges[j + 1] - edges[j]) / m))""")
    return (sliced.withColumn("chi2", uniform).withColumn("high", F.expr("size(filter(x, v -> 2 * v >= m))")).withColumn("low", F.expr("n - high")).withColumn("df", F.size("edges") - 2)
        .withColumn("runs", F.expr("1 + size(filter(sequence(0, n - 2), i -> (2 * x[i] >= m) <> (2 * x[i + 1] >= m)))"))
        .withColumn("mean", F.expr("aggregate(x, 0.0D, (s, v) -> s + v) / n"))
        .withColumn("spread", F.expr("aggregate(x, 0.0D, (s, v) -> s + pow(v - mean, 2))"))
        .withColumn("lag", F.expr("aggregate(sequence(0, n - 2), 0.0D, (s, i) -> s + (x[i] - mean) * (x[i + 1] - mean))"))
        .drop("alphabet", "x", "edges", "m", "mean"))


def measured(found: DataFrame, stretch: Column) -> DataFrame:
    """Statistics to p_uniform, p_runs, p_serial, half and p. ``half`` is Fisher's sum of the negative logarithms, and the
    first p-value is the Wilson-Hilferty approximation.

    ``stretch`` measures a token as if it went on alike to so many times its length: evidence grows in proportion.
    """
    df, n, long = F.col("df"), F.col("n"), F.col("n") * stretch
    z_uniform = (F.cbrt(F.col("chi2") * stretch / df) - (1 - 2 / (9 * df))) / F.sqrt(2 / (9 * df))
    both = 2.0 * F.col("high") * F.col("low")
    z_runs = (F.col("runs") - (both / n + 1)) / F.sqrt(both * (both - n) / (n * n * (n - 1))) * F.sqrt(stretch)
    p_runs = F.when((F.col("high") == 0) | (F.col("low") == 0), F.pow(F.lit(2.0), 1 - long)).when(both <= n, F.lit(1.0)).otherwise(2 * normal_tail(F.abs(z_runs)))
    p_serial = F.when(F.col("spread") == 0, F.pow(F.lit(2.0), 1 - long)).otherwise(2 * normal_tail(F.abs(F.try_divide("lag", "spread") * F.sqrt(long))))
    tested = found.withColumn("p_uniform", normal_tail(z_uniform)).withColumn("p_runs", p_runs).withColumn("p_serial", p_serial)
    half = -(F.log(F.greatest("p_uniform", F.lit(1e-12))) + F.log(F.greatest("p_runs", F.lit(1e-12))) + F.log(F.greatest("p_serial", F.lit(1e-12))))
    return tested.withColumn("half", F.greatest(half, F.lit(0.0))).withColumn("p", F.exp(-F.col("half")) * (1 + F.col("half") + F.col("half") * F.col("half") / 2)).drop("high", "low", "runs", "spread", "lag", "chi2", "df")


def battery(tokens: DataFrame) -> DataFrame:
    """tokens(.., value) plus encoding, n, p_uniform, p_runs, p_serial, half and p; rows without an encoding go."""
    return measured(statistics(tokens), F.lit(1.0))


def length_band(n: Column) -> Column:
    """Half powers of two; tokens of 64 symbols and more are one band."""
    return F.least(F.floor(F.log2(n) * 2), F.lit(TOP_BAND)).cast("int")


def ordinary(body: Column) -> Column:
    """Whether a token has letters alone or digits alone, separators aside."""
    return ~(body.rlike("[0-9]") & body.rlike("[A-Za-z]"))


def null_measures(tokens: DataFrame) -> DataFrame:
    """tokens(value) to (copies, encoding, band, half): each distinct token under every alphabet that spells it, in either
    case, in its own length band and as if it went on alike to the least length of each longer one."""
    spelled = {k: F.upper("body") if not any(map(str.islower, a)) else F.lower("body") if not any(map(str.isupper, a)) else F.col("body") for k, a in ALPHABETS.items()}
    each = F.array(*[F.when(fits(spelled[k], a), F.struct(F.lit(k).alias("encoding"), spelled[k].alias("value"))) for k, a in ALPHABETS.items()])
    rows = tokens.groupBy(F.rtrim(F.col("value"), F.lit("=")).alias("body")).agg(F.count("*").alias("copies"))
    tasks = int(tokens.sparkSession.conf.get("spark.sql.shuffle.partitions"))  # few bytes but much work: not to be coalesced
    found = statistics(rows.repartition(tasks).select("copies", F.explode(F.array_compact(each)).alias("e")).select("copies", "e.*"))
    bands = found.withColumn("own", length_band(F.col("n"))).withColumn("band", F.explode(F.sequence("own", F.lit(TOP_BAND))))
    stretch = F.when(F.col("band") == F.col("own"), F.lit(1.0)).otherwise(F.ceil(F.pow(F.lit(2.0), F.col("band") / 2)) / F.col("n"))
    return measured(bands, stretch).select("copies", "encoding", "band", "half")


def cutoffs(counts: list[tuple], rate: float) -> dict[str, int]:
    """Per "encoding|band" the last bin of the measure whose tokens are reported, from (encoding, band, bin, ordinary, tokens) counts.

    p-value of a bin: the ordinary tokens in no higher a bin, one added, over all of them, one added. They are those
    of the encoding and band, or, where these are too few for any p-value of ``rate``, those of the band under all encodings.
    Benjamini and Hochberg: the highest bin with p * tested <= rate * tested up to it.
    """
    own, pooled, tested, out = defaultdict(Counter), defaultdict(Counter), defaultdict(Counter), {}
    for encoding, band, spot, plain, n in counts:
        if plain:
            own[encoding, band][spot] += n
            pooled[band][spot] += n
        else:
            tested[encoding, band][spot] += n
    for (encoding, band), found in tested.items():
        null = own[encoding, band] if (1 + own[encoding, band].total()) * rate >= 1 else pooled[band]
        below = seen = 0
        for spot in sorted(null.keys() | found.keys()):
            below, seen = below + null[spot], seen + found[spot]
            if seen and (1 + below) / (1 + null.total()) * found.total() <= rate * seen:
                out[f"{encoding}|{band}"] = spot
    return out


def scan(docs: DataFrame, ws: Workspace, rate: float = 0.05, least_bits: float = 80.0) -> DataFrame:
    """Per row of docs: doc_id and spans, array<struct(start, kind_no, kind, end)> in order.

    Tokens under ``least_bits`` of capacity (symbols times log2 of the alphabet) are too short to tell
    and add no span, nor do tokens inside a base span, ordinary tokens, or tokens that the false-discovery rule at
    ``rate`` does not let through; where too few ordinary tokens are there to compare with, nothing is let
    through. A name and its value on both sides of an equals sign are two tokens; of spans of parts, one inside another
    goes. Null text is empty and gives no spans; repeated rows give a row each; an empty table gives none; other
    columns are ignored.
    """
    body = F.coalesce(F.col("text"), F.lit(""))
    kinds = [("assign", found_spans(body, ASSIGN, LEAST_ASSIGN, 2)), ("access", found_spans(body, ACCESS, LEAST_ACCESS)), ("hex", found_spans(body, HEX))]
    as_spans = lambda c, no, kind: F.transform(c, lambda s: F.struct(s["start"].alias("start"), F.lit(no).alias("kind_no"), F.lit(kind).alias("kind"), s["end"].alias("end")))
    base = F.array_sort(F.concat(*[as_spans(c, no, kind) for no, (kind, c) in enumerate(kinds)]))
    tokens = token_spans(body, least_length(least_bits))
    rows = docs.select(F.monotonically_increasing_id().alias("row_id"), F.col("doc_id").cast("long"), base.alias("base"), tokens.alias("tokens"))
    outside = F.filter("tokens", lambda t: ~F.exists("base", lambda s: (s["start"] <= t["start"]) & (t["end"] <= s["end"])))
    rows = ws.keep(rows.withColumn("tokens", outside), "scanned")
    exploded = rows.filter(F.size("tokens") > 0).select("row_id", F.explode("tokens").alias("t")).select("row_id", "t.start", "t.end", "t.value")
    plain = ordinary(F.rtrim(F.col("value"), F.lit("=")))
    compared = ws.keep(exploded.withColumn("plain", plain), "tokens")
    named = compared.filter("not plain").withColumn("encoding", encoding_of(F.rtrim(F.col("value"), F.lit("="))))
    tested = battery(named).filter(F.col("n") * lookup(BITS, F.col("encoding")) >= least_bits)
    bin_of = F.least(F.floor(F.col("half") * BIN_STEPS), F.lit(BINS)).cast("int")
    tested = ws.keep(tested.select("row_id", "start", "end", "encoding", length_band(F.col("n")).alias("band"), bin_of.alias("bin")), "tested")
    null = null_measures(compared.filter("plain")).groupBy("encoding", "band", bin_of.alias("bin"), F.lit(True).alias("plain")).agg(F.sum("copies").alias("n"))
    seen = tested.groupBy("encoding", "band", "bin", F.lit(False).alias("plain")).agg(F.count("*").alias("n"))
    counts = null.unionByName(seen).collect()  # at most encodings x 13 bands x 701 bins x 2
    cuts = cutoffs([tuple(r) for r in counts], rate)
    limit = F.coalesce(lookup(cuts, F.concat_ws("|", "encoding", F.col("band").cast("string"))), F.lit(-1)) if cuts else F.lit(-1)
    random = tested.filter(F.col("bin") <= limit).groupBy("row_id").agg(F.collect_list(F.struct("start", F.lit(len(kinds)).alias("kind_no"), F.lit("random").alias("kind"), "end")).alias("random"))
    none = F.array().cast("array<struct<start:int,kind_no:int,kind:string,end:int>>")
    random = random.withColumn("random", outermost(F.col("random"), none))
    return rows.join(random, "row_id", "left").select("doc_id", "base", F.array_sort(F.concat("base", F.coalesce("random", none))).alias("spans"))


def outermost(spans: Column, none: Column) -> Column:
    """The spans that lie in no other, in one pass: in order of start, and longest first, such a span ends beyond all before it."""
    ordered = F.array_sort(F.transform(spans, lambda s: F.struct(s["start"].alias("start"), (-s["end"]).alias("back"), s.alias("span"))))

    def step(acc, s):
        end = s["span"]["end"]
        return F.struct(F.greatest(acc["top"], end).alias("top"), F.when(end > acc["top"], F.array_append(acc["out"], s["span"])).otherwise(acc["out"]).alias("out"))

    return F.aggregate(ordered, F.struct(F.lit(-1).alias("top"), none.alias("out")), step)["out"]


def span_text(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
