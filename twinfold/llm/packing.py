"""Operator 6: sum-of-squares packing of token pieces into sequences of a fixed length.

Open sequences are counted by residual gap. A piece goes to the gap where the squared counts become
smallest after the move, opening a sequence counting as a move into gap ``capacity - length``.
Partitions pack their pieces on their own; the sequences that stay too empty are dissolved and their
pieces packed again with those of other partitions, until one small group of leftovers is packed.
"""

from __future__ import annotations

import zlib

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twinfold.llm.arrow import byte_rows, list_array
from twinfold.llm.tokens import tokenizer
from twinfold.runtime import Workspace

CAPACITY = 4096
PIECES = "doc_id long, row_key long, piece int, start long, length long, ids_crc32 long"


def token_pieces(docs: DataFrame, vocabulary: str, capacity: int = CAPACITY, end_id: int = 1, with_ids: bool = False) -> DataFrame:
    """Pieces of each document: whole documents, or cuts of ``capacity`` tokens of longer ones.

    Null text is empty and gives one piece with just the end id; repeated rows and ids each give
    their own pieces; an empty table gives none; other columns are ignored.
    """
    schema = PIECES + (", ids array<int>" if with_ids else "")

    def cut(batches):
        tok, end = tokenizer(vocabulary), np.array([end_id], dtype="<u4").tobytes()
        for batch in batches:
            doc, key, piece, start, length, crc, blobs = [], [], [], [], [], [], []
            for d, k, t in zip(batch.column("doc_id").to_pylist(), batch.column("row_key").to_pylist(), byte_rows(batch.column("text"))):
                ids = tok(t or b"") + end
                for n, a in enumerate(range(0, len(ids), 4 * capacity)):
                    part = ids[a : a + 4 * capacity]
                    doc.append(d), key.append(k), piece.append(n), start.append(a // 4), length.append(len(part) // 4), crc.append(zlib.crc32(part))
                    if with_ids:
                        blobs.append(part)
            cols = [pa.array(doc, pa.int64()), pa.array(key, pa.int64()), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64())]
            if with_ids:
                cols.append(list_array(np.frombuffer(b"".join(blobs), dtype="<i4"), np.array(length, dtype=np.int64), pa.int32()))
            yield pa.RecordBatch.from_arrays(cols, ["doc_id", "row_key", "piece", "start", "length", "ids_crc32", "ids"][: len(cols)])

    keyed = docs.select(F.col("doc_id").cast("long"), F.monotonically_increasing_id().alias("row_key"), "text")
    return keyed.mapInArrow(cut, schema)


def sum_of_squares(lengths: np.ndarray, capacity: int = CAPACITY) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bin of each length in the given order, its offset there, and the gap left in each bin.

    Ties go to the smallest gap that fits. Runs in O(len * capacity) numpy steps and memory for the
    bins alone.
    """
    counts = np.zeros(capacity + 1, dtype=np.int64)  # open bins by gap; gap 0 is full, a fresh bin has the whole capacity
    stacks: list[list[int]] = [[] for _ in range(capacity + 1)]
    where, offset, gaps = np.empty(len(lengths), np.int64), np.empty(len(lengths), np.int64), []
    for i, s in enumerate(lengths.tolist()):
        if s >= capacity:
            where[i], offset[i] = len(gaps), 0
            gaps.append(0)
            continue
        source = counts[s:]  # gaps s..capacity
        change = 2 * (counts[: capacity + 1 - s] - source + 1)  # of the sum of squares
        change[0] = 1 - 2 * source[0]  # the bin becomes full and is not counted any more
        change[-1] = 2 * counts[capacity - s] + 1  # a fresh bin
        change[:-1][source[:-1] == 0] = 1 << 60
        g = int(np.argmin(change)) + s
        if g == capacity:
            b = len(gaps)
            gaps.append(capacity)
        else:
            b = stacks[g].pop()
            counts[g] -= 1
        where[i], offset[i] = b, capacity - gaps[b]
        gaps[b] -= s
        if gaps[b]:
            counts[gaps[b]] += 1
            stacks[gaps[b]].append(b)
    return where, offset, np.array(gaps, dtype=np.int64)


def _packer(capacity: int, level: int, last: bool, fill: float):
    """Packs the pieces of one task, longest first; sequence ids carry the round and the task."""

    def place(pdf: pd.DataFrame) -> pd.DataFrame:
        task = int(pdf["task"].iloc[0])
        pdf = pdf.iloc[np.lexsort((pdf["piece"], pdf["row_key"], -pdf["length"]))]
        where, offset, gaps = sum_of_squares(pdf["length"].to_numpy(), capacity)
        full = gaps[where] <= (1 - fill) * capacity
        return pd.DataFrame({"row_key": pdf["row_key"], "piece": pdf["piece"], "length": pdf["length"], "sequence_id": (((level << 24) + task) << 32) + where, "offset": offset, "final": full | last})

    return place


def pack(pieces: DataFrame, ws: Workspace, capacity: int = CAPACITY, pieces_per_task: int = 20_000, fill: float = 0.995) -> DataFrame:
    """Add ``sequence_id`` and ``offset`` to pieces(doc_id, row_key, piece, length, ...).

    Pieces are dealt by a hash of their key to tasks of about ``pieces_per_task``; each task packs in
    descending length. Sequences filled below ``fill`` go to the next round, where fewer tasks pack
    their pieces together. The last round is the one that a single task can hold, or the one after a round
    that left over nine tenths of its pieces in such sequences: more rounds would fill no more, as when all pieces are
    longer than half a sequence. Rounds so shrink by a tenth at least, and none is cut short. Null lengths do not
    occur in ``token_pieces``; an empty table gives no rows; other columns stay.
    """
    pieces = ws.keep(pieces, "pieces")
    todo, done, level, before = pieces.select("row_key", "piece", "length"), [], 0, None
    left = todo.count()
    while True:
        tasks = max(1, -(-left // pieces_per_task))
        last = tasks == 1 or (before is not None and 10 * left > 9 * before)
        before = left
        dealt = todo.withColumn("task", F.pmod(F.xxhash64("row_key", "piece", F.lit(level)), F.lit(tasks)).cast("int"))
        placed = dealt.groupBy("task").applyInPandas(_packer(capacity, level, last, fill), "row_key long, piece int, length long, sequence_id long, offset long, final boolean")
        placed = ws.keep(placed, f"placed_{level}")
        done.append(placed.filter("final").select("row_key", "piece", "sequence_id", "offset"))
        if last:
            break
        todo, level = placed.filter("not final").select("row_key", "piece", "length"), level + 1
        left = todo.count()
        if not left:
            break
    spots = done[0]
    for more in done[1:]:
        spots = spots.unionByName(more)
    return pieces.join(spots, ["row_key", "piece"])


def sequences(packed: DataFrame) -> DataFrame:
    """The packed token arrays: sequence_id, n_tokens, ids. Needs pieces made ``with_ids``."""
    parts = packed.groupBy("sequence_id").agg(F.sort_array(F.collect_list(F.struct("offset", "ids"))).alias("parts"))
    return parts.select("sequence_id", F.flatten("parts.ids").alias("ids")).withColumn("n_tokens", F.size("ids"))
