"""Operator 5: reply trees to chat text with a loss mask.

Ancestors are found by iterative self-joins that double the distance each round, so a chain of n
turns takes log2(n) joins of narrow rows. Leaves are ranked by the summed score of their path, and
the nodes of each chosen path are read off the same jump tables. Every turn becomes a chunk of the
formatted conversation; chunks are written and read back, and digests are taken from what was read.
"""

from __future__ import annotations

import hashlib
import re

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from twinfold.runtime import Workspace

OPEN, CLOSE, BREAK = "<|im_start|>", "<|im_end|>", "\n"


def escaped(text: Column) -> Column:
    """Reversible: a backslash doubles, and one more goes inside every ``<|``."""
    return F.replace(F.replace(F.coalesce(text, F.lit("")), F.lit("\\"), F.lit("\\\\")), F.lit("<|"), F.lit("<\\|"))


def escaped_role(role: Column) -> Column:
    return F.replace(escaped(role), F.lit("\n"), F.lit("\\n"))


_ESCAPE = re.compile(r"\\(.)", re.S)


def unescaped(text: str) -> str:
    return _ESCAPE.sub(lambda m: m[1], text) if "\\" in text else text


def unescaped_role(text: str) -> str:
    return _ESCAPE.sub(lambda m: "\n" if m[1] == "n" else m[1], text) if "\\" in text else text


def best_paths(nodes: DataFrame, ws: Workspace, keep: int = 1) -> DataFrame:
    """nodes(conv_id, node, parent, score) to (conv_id, path, leaf, node, depth, path_score).

    Each conversation keeps its ``keep`` root-to-leaf paths of the largest summed score, ties to the
    smaller leaf; ``path`` counts them from 1 and ``depth`` counts nodes from the root at 0. A null
    score counts 0. A parent that does not exist makes its child a root. Node ids are unique in the
    whole table. A cycle has no root, so neither it nor what replies to it gives a path. An empty table gives no
    rows; other columns are ignored.
    """
    known = nodes.select(F.col("node").alias("parent"), F.lit(True).alias("there"))
    base = nodes.join(known, "parent", "left").select("conv_id", "node", F.when(F.col("there"), F.col("parent")).alias("up"), F.coalesce("score", F.lit(0.0)).cast("double").alias("score"))
    jumps = [ws.keep(base.select("node", "up", F.when(F.col("up").isNull(), 0).otherwise(1).cast("long").alias("steps"), "score"), "jump_0")]
    longest = jumps[0].count()  # no path has more nodes; what has not met its root by then is in a cycle or above it
    while 1 << (len(jumps) - 1) < longest and jumps[-1].filter("up is not null").limit(1).count():
        cur = jumps[-1]
        far = cur.select(F.col("node").alias("up"), F.col("up").alias("up2"), F.col("steps").alias("steps2"), F.col("score").alias("score2"))
        going = cur.filter("up is not null")  # nodes that reached their root take no further part
        nxt = going.join(far, "up").select("node", F.col("up2").alias("up"), (F.col("steps") + F.coalesce("steps2", F.lit(0))).alias("steps"), (F.col("score") + F.coalesce("score2", F.lit(0.0))).alias("score"))
        jumps.append(ws.keep(nxt.unionByName(cur.filter("up is null")), f"jump_{len(jumps)}"))
    whole = jumps[-1].filter("up is null")  # steps: depth of the node; score: of its whole path
    parents = base.filter("up is not null").select(F.col("up").alias("node")).distinct()
    leaves = base.select("conv_id", "node").join(parents, "node", "left_anti").join(whole, "node")
    rank = F.row_number().over(Window.partitionBy("conv_id").orderBy(F.desc("score"), "node"))
    chosen = leaves.withColumn("path", rank).filter(F.col("path") <= keep)
    found = ws.keep(chosen.select("conv_id", "path", F.col("node").alias("leaf"), "node", F.col("score").alias("path_score")), "path_0")
    for level, jump in enumerate(reversed(jumps[:-1])):
        up = found.join(jump.select("node", "up"), "node").filter("up is not null").select("conv_id", "path", "leaf", F.col("up").alias("node"), "path_score")
        found = ws.keep(found.unionByName(up), f"path_{level + 1}")
    return found.join(whole.select("node", F.col("steps").alias("depth")), "node")


def chunks(turns: DataFrame, mark: tuple[str, ...] = ("assistant",)) -> DataFrame:
    """turns(conv_id, path, seq, role, text) to one chunk of formatted text a turn, with its loss span.

    ``loss_from`` and ``loss_to`` are code-point offsets in the chunk, equal where nothing is learned.
    A null role or text counts as empty.
    """
    head = F.concat(F.lit(OPEN), escaped_role(F.col("role")), F.lit(BREAK))
    body = escaped(F.col("text"))
    learned = F.coalesce(F.col("role").isin(*mark), F.lit(False))
    start = F.length(head)
    return turns.select("conv_id", "path", "seq", F.concat(head, body, F.lit(CLOSE + BREAK)).alias("chunk"), start.alias("loss_from"), F.when(learned, start + F.length(body)).otherwise(start).alias("loss_to"))


def chunk_digests(written: DataFrame) -> DataFrame:
    """Digests per conversation and chosen path of it, from the chunks alone.

    Rows are sorted by conversation, path and turn and hashed as they pass: a conversation of any length
    holds one hash state, not its turns. A path stays in one task, as its hash is sequential.
    """

    def run(batches):
        def row():
            return [*conv, n, turns.hexdigest(), loss_n, loss.hexdigest(), size]

        started, conv, done = False, None, []
        for batch in batches:
            for *c, chunk, a, b in zip(*(batch.column(x).to_pylist() for x in ("conv_id", "path", "chunk", "loss_from", "loss_to"))):
                if not started or c != conv:
                    if started:
                        done.append(row())
                    started, conv, n, loss_n, size, turns, loss = True, c, 0, 0, 0, hashlib.sha256(), hashlib.sha256()
                head, _, rest = chunk.partition(BREAK)
                role, text = unescaped_role(head[len(OPEN) :]), unescaped(rest[: -len(CLOSE + BREAK)])
                turns.update(f"{role}\n{text}\n".encode())
                masked = unescaped(chunk[a:b])
                loss.update(masked.encode())
                n, loss_n, size = n + 1, loss_n + len(masked), size + len(chunk)
            if len(done) > 5000:
                yield _digest_batch(done)
                done = []
        if started:
            done.append(row())
        if done:
            yield _digest_batch(done)

    ordered = written.repartition("conv_id", "path").sortWithinPartitions("conv_id", "path", "seq")
    return ordered.mapInArrow(run, "conv_id long, path int, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")


def _digest_batch(rows: list[list]) -> pa.RecordBatch:
    kinds = [pa.int64(), pa.int32(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()]
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], ["conv_id", "path", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"])


def chain_nodes(turns: DataFrame) -> DataFrame:
    """Linear conversations as reply trees: every row answers the row before it in order of turn.

    Rows that share a turn are ordered by role and text, nulls first. A node is (conv_id, seq).
    """
    spot = Window.partitionBy("conv_id").orderBy(F.col("turn").asc_nulls_first(), F.col("role").asc_nulls_first(), F.col("text").asc_nulls_first())
    rows = turns.select(F.col("conv_id").cast("long"), "turn", "role", "text").withColumn("seq", F.row_number().over(spot))
    node = lambda back: F.struct("conv_id", (F.col("seq") - back).cast("long").alias("seq"))
    return rows.select("conv_id", node(0).alias("node"), F.when(F.col("seq") > 1, node(1)).alias("parent"), F.lit(0.0).alias("score"), "role", "text")


def format_conversations(nodes: DataFrame, ws: Workspace, keep: int = 1) -> DataFrame:
    """nodes(conv_id, node, parent, score, role, text) to written and reread chunks of the chosen paths, each path a
    conversation of its own. Edge cases are those of ``best_paths`` and ``chunks``."""
    paths = best_paths(nodes.select("conv_id", "node", "parent", "score"), ws, keep)
    turns = paths.select("node", F.col("path").cast("int").alias("path"), F.col("depth").alias("seq")).join(nodes.select("conv_id", "node", "role", "text"), "node")
    return ws.keep(chunks(turns), "formatted")
