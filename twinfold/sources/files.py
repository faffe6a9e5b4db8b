"""Tables as files: readers that never infer a schema, and the layouts a signature store is written in."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType

#: What text formats need to give back every string as it was: quotes doubled, empty apart from null, no trimming.
OPTIONS = {
    "csv": {"header": "true", "quote": '"', "escape": '"', "multiLine": "true", "quoteAll": "true", "emptyValue": "", "nullValue": "\\N", "ignoreLeadingWhiteSpace": "false", "ignoreTrailingWhiteSpace": "false", "lineSep": "\n", "mode": "FAILFAST"},
    "json": {"mode": "FAILFAST", "ignoreNullFields": "false"},
    "text": {"lineSep": "\n"},
}


def read(spark: SparkSession, kind: str, path: str, schema: StructType | str) -> DataFrame:
    """Files of parquet, orc, csv, json or text. The schema is given, so nothing is scanned twice to guess it."""
    return spark.read.format(kind).options(**OPTIONS.get(kind, {})).schema(schema).load(path)


def write(df: DataFrame, kind: str, path: str, by: tuple[str, ...] = ()) -> None:
    """Write as ``kind``, in folders by the columns ``by`` if there are any."""
    out = df.write.mode("overwrite").format(kind).options(**OPTIONS.get(kind, {}))
    (out.partitionBy(*by) if by else out).save(path)


def write_by_bin(df: DataFrame, path: str, key: str, spread: int = 1) -> None:
    """A store in folders of one date bin each, which a date window prunes.

    Rows meet by (bin, hash part) first, so a bin is written in ``spread`` files, not in one per task, and a bin that holds
    most rows still has ``spread`` writers.
    """
    from pyspark.sql import functions as F

    rest = [c for c in df.columns if c != key]
    part = F.pmod(F.xxhash64(*rest), F.lit(spread))
    df.withColumn("_part", part).repartition(key, "_part").drop("_part").write.mode("overwrite").partitionBy(key).parquet(path)


def write_bucketed(df: DataFrame, name: str, path: str, key: str, buckets: int) -> DataFrame:
    """A store bucketed and sorted by its key: grouping and joining by the key read it without a shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).option("path", path).format("parquet").saveAsTable(name)
    return df.sparkSession.table(name)
