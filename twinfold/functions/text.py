"""Tokens, term sets, body length, titles and markup. Column expressions only."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

TOKEN = r"[\p{L}\p{N}]+(?:[.'’&+/-][\p{L}\p{N}]+)*"


@dataclass(frozen=True)
class TokenRules:
    """``alpha`` keeps letter-only terms, ``alnum_plus`` joined and numeric ones too, ``all`` every token."""

    kind: str = "alpha"
    min_len: int = 3

    def keeps(self, term: Column) -> Column:
        long_enough = F.length(term) >= self.min_len
        if self.kind == "alpha":
            return long_enough & term.rlike(r"^\p{L}+$")
        if self.kind == "alnum_plus":
            return long_enough
        if self.kind == "all":
            return F.lit(True)
        raise ValueError(self.kind)


def tokens_of(text: Column | str) -> Column:
    """Lower-cased tokens in order; null gives an empty array, so lengths are 0 and not null."""
    return F.regexp_extract_all(F.lower(F.coalesce(F.col(text) if isinstance(text, str) else text, F.lit(""))), F.lit(TOKEN), F.lit(0))


def body_length(text: Column | str) -> Column:
    return F.size(tokens_of(text)).cast("long")


def explode_tokens(docs: DataFrame, rules: TokenRules = TokenRules("all"), text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """(keep.., pos, term) of the kept tokens; positions count every token of the body from 0."""
    return docs.select(*keep, F.posexplode(tokens_of(text)).alias("pos", "term")).filter(rules.keeps(F.col("term")))


def explode_terms(docs: DataFrame, rules: TokenRules = TokenRules(), text: str = "text", keep: tuple[str | Column, ...] = ("doc_id",)) -> DataFrame:
    """(keep.., term) of each row's distinct kept terms; the rules are tested on rows, in generated code."""
    return docs.select(*keep, F.explode(F.array_distinct(tokens_of(text))).alias("term")).filter(rules.keeps(F.col("term")))


def distinct_terms(text: Column | str, rules: TokenRules) -> Column:
    return F.filter(F.array_distinct(tokens_of(text)), rules.keeps)


def split_title(text: Column) -> tuple[Column, Column]:
    """First line and the rest; a text of one line is all body."""
    has = F.contains(text, F.lit("\n"))
    return F.when(has, F.substring_index(text, "\n", 1)).otherwise(F.lit("")), F.when(has, F.expr("substr(text, instr(text, '\n') + 1)")).otherwise(text)


def split_page(pages: DataFrame, html: str = "html") -> DataFrame:
    """pages plus title and body, the body being the article without tags."""
    text = F.coalesce(F.col(html), F.lit(""))
    article = F.regexp_extract(text, r"(?is)<article[^>]*>(.*?)</article>", 1)
    bare = lambda c: F.regexp_replace(c, r"(?s)<[^>]*>", " ")
    return pages.withColumn("title", F.regexp_extract(text, r"(?is)<title>(.*?)</title>", 1)).withColumn("body", bare(F.regexp_replace(article, r"(?is)<h1[^>]*>.*?</h1>", " ")))


def paragraphs(text: Column) -> Column:
    return F.filter(F.split(F.coalesce(text, F.lit("")), "\n"), lambda p: F.trim(p) != "")


def numeric_share(tokens: Column) -> Column:
    n = F.size(tokens)
    return F.coalesce(F.try_divide(F.size(F.filter(tokens, lambda t: t.rlike(r"\p{N}"))), n), F.lit(0.0))


def number_masked_key(text: Column) -> Column:
    """Key of a text whose digit runs are all alike: equal for templates in which only numbers change."""
    return F.sha1(F.regexp_replace(F.coalesce(text, F.lit("")), "[0-9]+", "0"))
