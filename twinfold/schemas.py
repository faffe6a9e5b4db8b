"""Column sets that operators expect, and the check at their entry."""

from __future__ import annotations

from pyspark.sql import DataFrame

DOCUMENTS = ("doc_id", "text")
PAGES = ("page_id", "html")
TABLE = ("term", "df", "cf", "idf", "term_id")
SIGNATURE = ("doc_id", "pub_day", "len", "vec")
PAIRS = ("a", "b")
RESULTS = ("query_id", "rank", "doc_id")


def require(df: DataFrame, columns: tuple[str, ...], what: str) -> DataFrame:
    missing = [c for c in columns if c not in df.columns]
    if missing:
        raise ValueError(f"{what} lacks {', '.join(missing)}")
    return df
