"""Operator 10: format-preserving pseudonyms for personal data. DataFrame functions only.

Payment card numbers (Luhn-valid), phone numbers, IPv4 addresses, social security numbers and dates
go through a keyed Feistel permutation of their own format: a card stays a valid card of its length, a
date a date, an address four octets, a valid social security number a valid one, a phone number one whose area
and exchange codes are as possible as before, and separators stay where they are. A value always becomes the
same pseudonym under one key, so equal values stay linked across documents; different values of one
format never meet. The key is the value of a subquery over a local row, so no plan, event log or explain shows it. Mail addresses, which are not numbers, get keyed hashes as names. Numbers that fail
their validation are left alone.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: The patterns, each anchored so that it starts only at the edge of a number or word.
PATTERNS = {
    "email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)*\.[A-Za-z]{2,}",
    "phone": r"(?<![0-9A-Za-z+.])(?:\+1[ .-]?)?\(?[0-9]{3}\)?[ .-][0-9]{3}[ .-][0-9]{4}(?![0-9A-Za-z]|[.-][0-9])",
    "ip": r"(?<![0-9A-Za-z.])[0-9]{1,3}\.[0-9]{1,3}\.[0-9]{1,3}\.[0-9]{1,3}(?![0-9A-Za-z]|\.[0-9])",
    "card": r"(?<![0-9A-Za-z])(?:[0-9]{13,19}|[0-9]{4}([ -])[0-9]{4}\1[0-9]{4}\1[0-9]{4})(?![0-9A-Za-z])",
    "ssn": r"(?<![0-9A-Za-z-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9A-Za-z-])",
    "date": r"(?<![0-9A-Za-z/-])(?:[0-9]{4}-[0-9]{2}-[0-9]{2}|[0-9]{2}/[0-9]{2}/[0-9]{4})(?![0-9A-Za-z/]|-[0-9])",
}
ANY = "|".join(f"(?:{p})" for p in PATTERNS.values()).replace(r"\1", r"\k<sep>").replace("([ -])", "(?<sep>[ -])")
NO_SSN = "^(000|666|9)|-00-|-0000$"  # areas, groups and serials that are never given
ROUNDS = 8
FIRST_DAY, DAY_SPLIT = "1900-01-01", (17, 4297)  # 1900 to 2099 has 17 * 4297 days


def secret(spark: SparkSession, value: str) -> Column:
    """The value as a column that no plan prints: a scalar subquery over one local row."""
    row = spark._jvm.java.util.ArrayList()
    row.add(value)
    return DataFrame(spark._jsparkSession.createDataset(row, spark._jvm.org.apache.spark.sql.Encoders.STRING()).toDF(), spark).scalar()


def fresh(docs: DataFrame, name: str) -> str:
    """The name, longer by underscores until no column has it."""
    taken = {c.lower() for c in docs.columns}
    while name.lower() in taken:
        name += "_"
    return name


def feistel(left: Column, right: Column, left_size: Column, right_size: Column, key: Column | str, label: str) -> Column:
    """A keyed permutation of pairs (left < left_size, right < right_size), as struct(l, r)."""
    key = F.lit(key) if isinstance(key, str) else key

    def draw(n: Column, half: Column) -> Column:
        return F.conv(F.substr(F.sha2(F.concat_ws("|", key, F.lit(label), n.cast("string"), half.cast("string")), 256), F.lit(1), F.lit(15)), 16, 10).cast("long")

    def step(s: Column, n: Column) -> Column:
        even = n % 2 == 0
        return F.struct(
            F.when(even, (s["l"] + draw(n, s["r"])) % left_size).otherwise(s["l"]).alias("l"),
            F.when(even, s["r"]).otherwise((s["r"] + draw(n, s["l"])) % right_size).alias("r"))

    return F.aggregate(F.sequence(F.lit(0), F.lit(ROUNDS - 1)), F.struct(left.cast("long").alias("l"), right.cast("long").alias("r")), step)


def permuted_digits(digits: Column, key: Column | str, label: str) -> Column:
    """A digit string of at least two digits to another of its length."""
    n = F.length(digits)
    half = (n / 2).cast("int")
    pair = feistel(F.substr(digits, F.lit(1), half).cast("long"), F.substr(digits, half + 1).cast("long"), F.pow(F.lit(10.0), half).cast("long"), F.pow(F.lit(10.0), n - half).cast("long"), key, label)
    return F.transform(F.array(pair), lambda p: F.concat(F.lpad(p["l"].cast("string"), half, "0"), F.lpad(p["r"].cast("string"), n - half, "0")))[0]


def luhn_sum(digits: Column) -> Column:
    """Luhn total of a digit string whose last digit is the check digit."""
    n = F.length(digits)

    def one(i: Column) -> Column:
        d = F.substr(digits, i, F.lit(1)).cast("int") * F.when((n - i) % 2 == 1, 2).otherwise(1)
        return F.when(d > 9, d - 9).otherwise(d)

    return F.aggregate(F.transform(F.sequence(F.lit(1), n), one), F.lit(0), lambda s, d: s + d)


def filled(shape: Column, digits: Column) -> Column:
    """``shape`` with its digits replaced, in order, by those of ``digits``."""
    gaps = F.split(shape, "[0-9]", -1)
    each = F.transform(F.sequence(F.lit(1), F.size(gaps)), lambda i: F.substr(digits, i, F.lit(1)))
    return F.array_join(F.zip_with(gaps, each, lambda g, d: F.concat(g, d)), "")


def only_digits(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def card(value: Column, key: Column) -> Column:
    new = lambda d: F.transform(F.array(permuted_digits(F.substr(d, F.lit(1), F.length(d) - 1), key, "card")), lambda p: F.concat(p, ((10 - luhn_sum(F.concat(p, F.lit("0"))) % 10) % 10).cast("string")))[0]
    return filled(value, new(only_digits(value)))


def bound_once(value: Column, then) -> Column:
    """``then`` of a value that is computed once."""
    return F.transform(F.array(value), then)[0]


def phone(value: Column, key: Column) -> Column:
    """Codes from 200 on stay such codes, and lower ones, which no number has, stay lower: each kind is permuted in itself."""
    digits = only_digits(value)
    kept, ten = F.substr(digits, F.lit(1), F.length(digits) - 10), F.substr(digits, F.length(digits) - 9)
    area, code, line = F.substr(ten, F.lit(1), F.lit(3)).cast("long"), F.substr(ten, F.lit(4), F.lit(3)).cast("long"), F.substr(ten, F.lit(7), F.lit(4)).cast("long")
    low = lambda c: F.when(c < 200, F.lit(0)).otherwise(F.lit(200))
    size = lambda c: F.when(c < 200, F.lit(200)).otherwise(F.lit(800))
    pair = feistel(area - low(area), (code - low(code)) * 10_000 + line, size(area), size(code) * 10_000, key, "phone")
    padded = lambda c, n: F.lpad(c.cast("long").cast("string"), n, "0")
    return filled(value, F.concat(kept, bound_once(pair, lambda p: F.concat(padded(p["l"] + low(area), 3), padded(F.floor(p["r"] / 10_000) + low(code), 3), padded(p["r"] % 10_000, 4)))))


def social(value: Column, key: Column) -> Column:
    """A valid number to a valid one: areas 001 to 899 without 666, groups from 01, serials from 0001."""
    digits = only_digits(value)
    area, group, serial = F.substr(digits, F.lit(1), F.lit(3)).cast("long"), F.substr(digits, F.lit(4), F.lit(2)).cast("long"), F.substr(digits, F.lit(6), F.lit(4)).cast("long")
    spot = area - 1 - (area > 666).cast("long")
    pair = feistel(spot * 99 + group - 1, serial - 1, F.lit(898 * 99), F.lit(9999), key, "ssn")
    padded = lambda c, n: F.lpad(c.cast("long").cast("string"), n, "0")
    whole = lambda i: i + 1 + (i >= 665).cast("long")
    return filled(value, bound_once(pair, lambda p: F.concat(padded(whole(F.floor(p["l"] / 99)), 3), padded(p["l"] % 99 + 1, 2), padded(p["r"] + 1, 4))))


def address(value: Column, key: Column) -> Column:
    octets = F.transform(F.split(value, r"\."), lambda o: o.cast("long"))
    pair = lambda o: feistel(o[0] * 256 + o[1], o[2] * 256 + o[3], F.lit(65536), F.lit(65536), key, "ip")
    return F.transform(F.array(pair(octets)), lambda p: F.concat_ws(".", *[x.cast("long").cast("string") for h in ("l", "r") for x in (F.floor(p[h] / 256), p[h] % 256)]))[0]


def day_of(value: Column) -> Column:
    """The date, null unless it exists between 1900 and 2099. Slashes read month first, or day first where only that exists."""
    made = lambda y, m, d: F.try_to_timestamp(F.concat_ws("-", y, m, d), F.lit("yyyy-MM-dd")).cast("date")
    part = lambda a, n: F.substr(value, F.lit(a), F.lit(n))
    slashed = F.coalesce(made(part(7, 4), part(1, 2), part(4, 2)), made(part(7, 4), part(4, 2), part(1, 2)))
    day = F.when(F.substr(value, F.lit(5), F.lit(1)) == "-", made(part(1, 4), part(6, 2), part(9, 2))).otherwise(slashed)
    return F.when((day >= F.lit(FIRST_DAY).cast("date")) & (day <= F.lit("2099-12-31").cast("date")), day)


def date(value: Column, key: Column) -> Column:
    big, small = DAY_SPLIT
    n = F.datediff(day_of(value), F.lit(FIRST_DAY).cast("date"))
    new = F.transform(F.array(feistel(F.floor(n / small), n % small, F.lit(big), F.lit(small), key, "date")), lambda p: F.date_add(F.lit(FIRST_DAY).cast("date"), (p["l"] * small + p["r"]).cast("int")))[0]
    month_first = F.try_to_timestamp(value, F.lit("MM/dd/yyyy")).isNotNull()
    return F.when(F.substr(value, F.lit(5), F.lit(1)) == "-", F.date_format(new, "yyyy-MM-dd")).when(month_first, F.date_format(new, "MM/dd/yyyy")).otherwise(F.date_format(new, "dd/MM/yyyy"))


def mail(value: Column, key: Column) -> Column:
    h = F.sha2(F.concat_ws("|", key, F.lit("mail"), F.lower(value)), 256)
    return F.concat(F.lit("u"), F.substr(h, F.lit(1), F.lit(16)), F.lit("@"), F.lit("masked.invalid"))


def valid_ip(value: Column) -> Column:
    return F.forall(F.split(value, r"\."), lambda o: o.cast("int") <= 255)


def kind_of(hit: Column) -> Column:
    """The kind of a match of ANY, null where validation fails."""
    digits = only_digits(hit)
    return (F.when(F.contains(hit, F.lit("@")), "email").when(hit.rlike(f"^(?:{PATTERNS['date']})$") & day_of(hit).isNotNull(), "date")
        .when(hit.rlike(r"^[0-9]+(\.[0-9]+){3}$"), F.when(valid_ip(hit), "ip"))
        .when(hit.rlike(r"^[0-9]{3}-[0-9]{2}-[0-9]{4}$"), F.when(~hit.rlike(NO_SSN), "ssn"))
        .when((F.length(digits) >= 13) & ~F.contains(hit, F.lit("(")) & ~F.startswith(hit, F.lit("+")), F.when(luhn_sum(digits) % 10 == 0, "card"))
        .when(F.length(digits).isin(10, 11), "phone"))


KINDS = ("email", "phone", "ip", "card", "ssn", "date")


def pseudonym(kind: Column, hit: Column, key: Column) -> Column:
    return (F.when(kind == "email", mail(hit, key)).when(kind == "phone", phone(hit, key)).when(kind == "ip", address(hit, key)).when(kind == "card", card(hit, key))
        .when(kind == "ssn", social(hit, key)).when(kind == "date", date(hit, key)).otherwise(hit))


def pseudonymized(docs: DataFrame, key: str, text: str = "text") -> DataFrame:
    """docs with ``text`` rewritten and ``pii``, array<struct(kind, was_at)>, added; was_at is the match's number in the text.

    A null text stays null with an empty ``pii``; empty and clean texts stay as they are; repeated rows
    are rewritten alike; an empty table stays empty; a column ``pii`` of the input gives way, and all others pass through.
    """
    k, h = fresh(docs, "__key"), fresh(docs, "__hits")
    docs = docs.drop(*[c for c in docs.columns if c.lower() == "pii"]).withColumn(k, secret(docs.sparkSession, key))
    hits = F.regexp_extract_all(F.col(text), F.lit(ANY), F.lit(0))
    named = F.transform(hits, lambda h: F.struct(kind_of(h).alias("kind"), h.alias("hit")))
    found = docs.withColumn(h, F.when(F.col(text).rlike(ANY), named).otherwise(F.array().cast("array<struct<kind:string,hit:string>>")))
    changed = F.exists(h, lambda x: x["kind"].isNotNull())
    new = F.transform(h, lambda x: pseudonym(x["kind"], x["hit"], F.col(k)))
    glued = F.array_join(F.zip_with(F.split(F.col(text), ANY, -1), F.concat(new, F.array(F.lit(""))), lambda g, n: F.concat(g, n)), "")
    pii = F.filter(F.transform(h, lambda x, i: F.struct(x["kind"].alias("kind"), i.alias("was_at"))), lambda x: x["kind"].isNotNull())
    return found.withColumn(text, F.when(changed, glued).otherwise(F.col(text))).withColumn("pii", pii).drop(h, k)
