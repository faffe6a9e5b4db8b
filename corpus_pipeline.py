"""A training-data pipeline over ``documents``: five stages, each written as Parquet and read by the next.

Every stage takes (spark, docs, sf_dir) and returns a DataFrame. All but the last return the columns of
``documents``; the last returns the packed pieces.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twinfold.llm import decontamination, packing, pseudonyms, quality
from twinfold.llm.jaccard_join import JaccardJoin
from twinfold.llm.queries import KEY
from twinfold.llm.tokens import vocabulary_path
from twinfold.runtime import Workspace, table

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def quality_filter(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the co-trained classifier does not reject; labels are read from ``sf_dir``.

    Rows are judged one by one: null and empty texts by their shape, repeated rows alike; columns beyond those of
    ``documents`` go, an empty table stays empty, and without labels every document stays.
    """
    settings = quality.Settings()
    model, _ = quality.train(docs, table(spark, sf_dir, "labels"), settings)
    return quality.score(docs.select(*COLUMNS), model, settings).filter(F.col("quality_score") >= settings.threshold).select(*COLUMNS)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document of the smallest id of each group; of rows that repeat id and text, one. Rows without an id stay."""
    ws = Workspace(spark, "near")
    found = JaccardJoin(docs, ws).components()
    gone = ws.keep(found.filter("doc_id <> component_id").select("doc_id").distinct(), "gone")
    return docs.select(*COLUMNS).join(gone, "doc_id", "left_anti").dropDuplicates(["doc_id", "text"])


def benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a passage of the benchmark, which is read from ``sf_dir``.

    Null and empty texts hold no passage and stay; repeated rows go or stay alike; of rows that share an id only those
    whose own text leaks go; columns beyond those of ``documents`` go; an empty table stays empty.
    """
    return decontamination.decontaminated(docs.select(*COLUMNS), table(spark, sf_dir, "benchmark"), Workspace(spark, "leaks"))


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, personal data in ``text`` replaced by pseudonyms and ``n_chars`` counted anew where that changed.

    Null, empty and clean texts stay as they are; columns beyond those of ``documents`` go; an empty table stays empty.
    """
    masked = pseudonyms.pseudonymized(docs.select(*COLUMNS), KEY)
    return masked.withColumn("n_chars", F.when(F.size("pii") > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))).select(*COLUMNS)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The token pieces of all documents with their places in sequences.

    Null and empty texts give one piece, just the end id; repeated rows and ids have pieces of their own; an empty
    table gives none.
    """
    pieces = packing.token_pieces(docs, vocabulary_path())
    return packing.pack(pieces, Workspace(spark, "pack")).select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


STAGES = [("quality", quality_filter), ("near_duplicates", near_duplicates), ("decontamination", benchmark_leaks), ("pseudonyms", personal_data), ("packing", packed)]

ORACLE_SQL = None  # a trained model and a tokenizer are beyond SQL; tests/llm/test_pipeline.py compares every stage with a plain version


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    ws = Workspace(spark, "pipeline")
    docs = table(spark, sf_dir, "documents")
    for n, (name, stage) in enumerate(STAGES):
        docs = ws.keep(stage(spark, docs, sf_dir), f"{n}_{name}")
    return docs
