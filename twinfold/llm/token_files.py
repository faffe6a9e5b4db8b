"""Operator 9: token ids in ORC files, ordered by document id.

Each row of a file is one document: its id and all its token ids. ORC stores the ids with integer
run-length encoding, keeps a row index every ``row_index_stride`` rows and a Bloom filter on the
document id, so a reader prunes stripes and row groups by id and reads stripes in parallel.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from twinfold.llm.arrow import byte_rows, list_array
from twinfold.llm.tokens import tokenizer
from twinfold.runtime import Workspace

END_ID = 1
FILE_SCHEMA = "doc_id long, segment int, place long, ids array<int>"


def file_count(docs: DataFrame, file_bytes: int) -> int:
    """Files of about ``file_bytes`` of input each where the planner knows the input's size, as of a scan, and at least as many as shuffle partitions."""
    plan = docs._jdf.queryExecution().optimizedPlan()
    size = int(str(plan.stats().sizeInBytes())) if plan.collectLeaves().size() == 1 else 0
    least = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return max(least, -(-size // file_bytes)) if size < 1 << 60 else least


def write_token_files(
    docs: DataFrame, path: str, vocabulary: str, partitions: int | None = None, end_id: int = END_ID, ws: Workspace | None = None,
    stripe_bytes: int = 64 << 20, row_index_stride: int = 1000, bloom_fpp: float = 0.01, file_bytes: int = 256 << 20,
) -> None:
    """Tokenize ``docs(doc_id, text)`` and write ORC files whose rows ascend by doc_id.

    Rows are range-partitioned by id and a hash of the text before tokenizing, so file k holds smaller ids than
    file k+1 and an id that many rows repeat fills several files; ``segment`` is k and ``place`` grows with a row's
    place in its file. Null text counts as empty and gives just the end id; null ids come first; rows that repeat an
    id stay, in order of the hash of their text; an empty table gives no rows; other columns are ignored.
    """
    n = partitions or file_count(docs, file_bytes)

    def encode(batches):
        tok, end = tokenizer(vocabulary), np.array([end_id], dtype="<u4").tobytes()
        for batch in batches:
            blobs = [tok(t or b"") + end for t in byte_rows(batch.column("text"))]
            lengths = np.array([len(b) // 4 for b in blobs], dtype=np.int64)
            flat = np.frombuffer(b"".join(blobs), dtype="<i4")
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), list_array(flat, lengths, pa.int32())], ["doc_id", "ids"])

    body = F.coalesce(F.col("text"), F.lit(""))
    ordered = docs.select(F.col("doc_id").cast("long"), body.alias("text"), F.xxhash64(body).alias("tie")).repartitionByRange(n, "doc_id", "tie").sortWithinPartitions("doc_id", "tie")
    rows = ordered.select("doc_id", "text").mapInArrow(encode, "doc_id long, ids array<int>").select("doc_id", F.spark_partition_id().alias("segment"), F.monotonically_increasing_id().alias("place"), "ids")
    (rows.write.mode("overwrite").option("orc.stripe.size", stripe_bytes).option("orc.row.index.stride", row_index_stride)
        .option("orc.bloom.filter.columns", "doc_id").option("orc.bloom.filter.fpp", bloom_fpp).option("orc.create.index", "true").orc(path))


def read_token_files(spark: SparkSession, path: str, where: Column | None = None) -> DataFrame:
    """The documents of the files, with ``where`` on doc_id pushed into stripes and row groups."""
    rows = spark.read.schema(FILE_SCHEMA).orc(path)
    return rows.filter(where) if where is not None else rows


def token_digests(spark: SparkSession, path: str, ws: Workspace) -> DataFrame:
    """Per document of the files: doc_id, start (ids before it), n_tokens and ids_crc32.

    The ids are read once; starts come from running sums inside a file's segment, in the order of its rows, plus
    the totals of the segments before it, one row per file. Rows that repeat an id have a row each; files without rows
    give none.
    """

    def digest(batches):
        for batch in batches:
            ids = batch.column("ids")
            offsets, flat = ids.offsets.to_numpy(), ids.values.to_numpy(zero_copy_only=False).astype("<u4", copy=False)
            crc = [zlib.crc32(flat[a:b].tobytes()) for a, b in zip(offsets[:-1], offsets[1:])]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("segment"), batch.column("place"), pa.array(np.diff(offsets).astype(np.int64)), pa.array(crc, type=pa.int64())], ["doc_id", "segment", "place", "n_tokens", "ids_crc32"])

    rows = ws.keep(read_token_files(spark, path).mapInArrow(digest, "doc_id long, segment int, place long, n_tokens long, ids_crc32 long"), "digests")
    totals = rows.groupBy("segment").agg(F.sum("n_tokens").alias("total"))
    before = totals.select("segment", (F.sum("total").over(Window.orderBy("segment")) - F.col("total")).alias("before"))
    inside = Window.partitionBy("segment").orderBy("place").rowsBetween(Window.unboundedPreceding, -1)
    return (rows.withColumn("inside", F.coalesce(F.sum("n_tokens").over(inside), F.lit(0)))
        .join(F.broadcast(before), "segment")  # one row per file
        .select("doc_id", (F.col("before") + F.col("inside")).alias("start"), "n_tokens", "ids_crc32"))
