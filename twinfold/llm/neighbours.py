"""Operator 2: approximate nearest neighbours by a forest of random-projection trees.

Trees split a bounded sample at perpendicular bisectors of random pairs. Every row is indexed: it
goes down each tree to a leaf. A query walks all trees through one priority queue ordered by how
far its path left the query's side, until the leaves it took hold as many rows as asked for. Queries and rows meet by
leaf, in blocks of bounded size, where candidates are ranked by the exact measure. A task goes through
its blocks one after another and keeps each query's best over all of them, so what it hands on does not grow
with the number of leaves.

Equal vectors are one class: a class is indexed once, whatever its number of rows, and keeps the few
smallest ids a query can ask for.
"""

from __future__ import annotations

import heapq
import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from twinfold.llm.arrow import list_array
from twinfold.runtime import Workspace


@dataclass
class Forest:
    """Trees laid end to end: node i splits by normals[i] . x - offsets[i], children left[i], right[i]; leaves have left -1."""

    roots: np.ndarray
    normals: np.ndarray
    offsets: np.ndarray
    left: np.ndarray
    right: np.ndarray
    tree: np.ndarray

    def leaves(self, x: np.ndarray) -> np.ndarray:
        """(rows, trees) leaf node of every row."""
        out = np.empty((len(x), len(self.roots)), dtype=np.int32)
        for t, root in enumerate(self.roots):
            at = np.full(len(x), root, dtype=np.int32)
            going = np.flatnonzero(self.left[at] >= 0)
            while len(going):
                node = at[going]
                side = np.einsum("ij,ij->i", self.normals[node], x[going]) > self.offsets[node]
                at[going] = np.where(side, self.right[node], self.left[node])
                going = going[self.left[at[going]] >= 0]
            out[:, t] = at
        return out

    def search(self, q: np.ndarray, rows_in: np.ndarray, wanted: int) -> list[int]:
        """Leaves for one query in the order of the shared queue, until they hold ``wanted`` rows.

        A node's priority is the squared length of the margins by which its path left the query's side.
        """
        queue = [(0.0, int(r)) for r in self.roots]
        taken, held = [], 0
        while queue and held < wanted:
            bound, node = heapq.heappop(queue)
            if self.left[node] < 0:
                if rows_in[node]:
                    taken.append(node)
                    held += int(rows_in[node])
                continue
            margin = float(self.normals[node] @ q - self.offsets[node])
            far = bound + margin * margin
            heapq.heappush(queue, (bound if margin > 0 else far, int(self.right[node])))
            heapq.heappush(queue, (far if margin > 0 else bound, int(self.left[node])))
        return taken


def unit(x: np.ndarray) -> np.ndarray:
    return x / np.sqrt((x * x).sum(axis=1, keepdims=True))


def grow(sample: np.ndarray, trees: int, leaf_rows: int, seed: int) -> Forest:
    """Fit the forest on unit vectors."""
    rng = np.random.default_rng(seed)
    normals, offsets, left, right, tree, roots = [], [], [], [], [], []

    def node(t):
        normals.append(np.zeros(sample.shape[1]))
        offsets.append(0.0), left.append(-1), right.append(-1), tree.append(t)
        return len(left) - 1

    for t in range(trees):
        roots.append(node(t))
        todo = [(roots[-1], np.arange(len(sample)))]
        while todo:
            at, rows = todo.pop()
            if len(rows) <= leaf_rows:
                continue
            for _ in range(4):
                a, b = sample[rng.choice(rows, 2, replace=False)]
                normal = a - b
                length = np.sqrt(normal @ normal)
                if length < 1e-9:
                    continue
                normal = normal / length
                reach = sample[rows] @ normal
                offset = float(normal @ (a + b) / 2)
                side = reach > offset
                if 0.05 < side.mean() < 0.95:
                    break
            else:
                normal = rng.normal(size=sample.shape[1])
                normal /= np.sqrt(normal @ normal)
                reach = sample[rows] @ normal
                offset = float(np.median(reach))
                side = reach > offset
                if side.all() or not side.any():
                    continue
            normals[at], offsets[at] = normal, offset
            left[at], right[at] = node(t), node(t)
            todo += [(left[at], rows[~side]), (right[at], rows[side])]
    return Forest(np.array(roots), np.array(normals, dtype=np.float32), np.array(offsets, dtype=np.float32), np.array(left, dtype=np.int32), np.array(right, dtype=np.int32), np.array(tree, dtype=np.int32))


def vectors(column: pa.Array, dim: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(-1, dim)


def cosine(q: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Cosine of paired rows in double precision; a pair's value does not depend on the others."""
    return (x * q).sum(axis=1) / (np.sqrt((x * x).sum(axis=1)) * np.sqrt((q * q).sum(axis=1)))


class Best:
    """The ``keep`` best classes of each query class so far, merged over the leaves of a task.

    Found rows wait in parts until ``limit`` of them are there, then each query's best stay. What still
    fills half the limit is handed on, so memory is bounded whatever the number of queries.
    """

    def __init__(self, keep: int, limit: int = 1_000_000):
        self.keep, self.limit, self.parts, self.held = keep, limit, [], 0

    def add(self, query: np.ndarray, found: np.ndarray, score: np.ndarray) -> pa.RecordBatch | None:
        self.parts.append(self._trim(query, found, score))
        self.held += len(self.parts[-1][0])
        if self.held < self.limit:
            return None
        self._merge()
        return self.drain() if self.held > self.limit // 2 else None

    def drain(self) -> pa.RecordBatch | None:
        self._merge()
        parts, self.parts, self.held = self.parts, [], 0
        return pa.RecordBatch.from_arrays([pa.array(x) for x in parts[0]], ["query_class", "class_id", "score"]) if parts else None

    def _merge(self) -> None:
        if self.parts:
            self.parts = [self._trim(*(np.concatenate(x) for x in zip(*self.parts)))]
            self.held = len(self.parts[0][0])

    def _trim(self, query: np.ndarray, found: np.ndarray, score: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        order = np.lexsort((found, query))
        query, found, score = query[order], found[order], score[order]
        new = np.ones(len(query), dtype=bool)
        new[1:] = (query[1:] != query[:-1]) | (found[1:] != found[:-1])
        query, found, score = query[new], found[new], score[new]
        order = np.lexsort((found, -score, query))
        query, found, score = query[order], found[order], score[order]
        first = np.flatnonzero(np.r_[True, query[1:] != query[:-1]]) if len(query) else np.empty(0, dtype=np.int64)
        spot = np.arange(len(query)) - np.repeat(first, np.diff(np.r_[first, len(query)]))
        return query[spot < self.keep], found[spot < self.keep], score[spot < self.keep]


def compare(q_ids: np.ndarray, q: np.ndarray, ids: np.ndarray, x: np.ndarray, units: np.ndarray, keep: int):
    """(query, found, score) parts that hold each query's ``keep`` best of the rows and all that tie with the last."""
    at_once = max(1, 2_000_000 // len(ids))
    for a in range(0, len(q), at_once):
        near = unit(q[a : a + at_once]) @ units.T
        top = min(keep, len(ids))
        last = np.partition(near, len(ids) - top, axis=1)[:, len(ids) - top]
        i, j = np.nonzero(near >= last[:, None] - 1e-12)  # the product rounds otherwise than the measure
        for b in range(0, len(i), 50_000):
            m, n = a + i[b : b + 50_000], j[b : b + 50_000]
            yield q_ids[m], ids[n], cosine(q[m], x[n])


def nearest(
    rows: DataFrame, ws: Workspace, every: int = 50, k: int = 5, trees: int = 4, leaf_share: float = 1 / 128,
    search_share: float = 0.9, sample_rows: int = 20_000, block_rows: int = 16_000, seed: int = 11,
) -> DataFrame:
    """rows(vec_id, embedding) to (query_id, rank, vec_id, score): the k nearest found of every row
    whose id is divisible by ``every``, by cosine, ties to the smaller id.

    Null ids and vectors that are null, empty, zero or hold null or non-finite components take no part;
    of several lengths the commonest counts (ties to the longer). Rows that repeat an id and vector
    count once. Fewer candidates give fewer rows, an empty table none; other columns are ignored.
    ``sample_rows`` bounds the sample the trees are fitted on. A leaf holds up to ``leaf_share`` of the rows
    at every size, so the leaves a query takes do not multiply with the table; leaves beyond ``block_rows`` are met
    in blocks, which changes no result. A query's leaves hold ``search_share`` of the rows, and the k + 1 it needs at
    least, a row counting once for each tree it is found in: a share under 1 compares less than brute force does.
    High-dimensional vectors without clusters need a large share for a recall of 0.9, clustered ones a small one.
    """
    spark = rows.sparkSession
    e = F.col("embedding")
    good = rows.select(F.col("vec_id").cast("long"), e).filter(e.isNotNull() & F.col("vec_id").isNotNull()).filter(
        (F.size(e) > 0) & F.forall(e, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(e, lambda x: x != 0))
    sizes = good.groupBy(F.size(e).alias("d")).count().orderBy(F.desc("count"), F.desc("d")).first()
    schema = "query_id long, rank int, vec_id long, score double"
    if sizes is None:
        return spark.createDataFrame([], schema)
    dim = sizes["d"]
    good = good.filter(F.size(e) == dim).select("vec_id", e.cast("array<double>").alias("embedding"))
    # members: the k + 1 smallest ids of a class; queries: its ids that are queries, which may be many and stay rows
    spot = F.row_number().over(Window.partitionBy("embedding").orderBy("vec_id"))
    few = good.dropDuplicates(["vec_id", "embedding"]).withColumn("n", spot).filter(F.col("n") <= k + 1)
    classes = ws.keep(few.groupBy("embedding").agg(F.sort_array(F.collect_list("vec_id")).alias("members")).select(F.col("members")[0].alias("class_id"), "members", "embedding"), "classes")
    asked = good.filter(F.col("vec_id") % every == 0).select(F.col("vec_id").alias("query_id"), "embedding").distinct()
    asked = ws.keep(asked.join(classes, "embedding").select("query_id", "class_id"), "asked")

    total = classes.count()
    drawn = classes.select("class_id", "embedding").orderBy(F.xxhash64("class_id", F.lit(seed)), "class_id").limit(sample_rows).toArrow()
    sample = unit(np.array(drawn.column("embedding").to_pylist(), dtype=np.float64))
    wanted_rows = max(trees * (k + 1), math.ceil(search_share * total))
    per_leaf = max(2, round(len(sample) * leaf_share))
    forest = grow(sample, trees, per_leaf, seed)
    box = spark.sparkContext.broadcast(forest)  # about a thousand nodes, 2 * trees * sample_rows / 2 at most

    def down(batches):
        for batch in batches:
            x = vectors(batch.column("embedding"), dim)
            leaf = box.value.leaves(unit(x).astype(np.float32))
            yield pa.RecordBatch.from_arrays([batch.column("class_id"), list_array(leaf.ravel(), np.full(len(x), leaf.shape[1]), pa.int32())], ["class_id", "leaves"])

    placed = ws.keep(classes.select("class_id", "embedding").mapInArrow(down, "class_id long, leaves array<int>"), "placed")
    counted = placed.select(F.explode("leaves").alias("leaf")).groupBy("leaf").count().collect()  # one row per leaf of the fixed-size forest
    rows_in = np.zeros(len(forest.left), dtype=np.int64)
    for r in counted:
        rows_in[r["leaf"]] = r["count"]
    blocks = np.maximum(1, -(-rows_in // block_rows)).astype(np.int32)
    held = spark.sparkContext.broadcast((rows_in, blocks))

    def probe(batches):
        rows_in, blocks = held.value
        for batch in batches:
            x = unit(vectors(batch.column("embedding"), dim))
            leaf, block, source = [], [], []
            for i, q in enumerate(x):
                for node in box.value.search(q.astype(np.float32), rows_in, wanted_rows):
                    for b in range(blocks[node]):
                        leaf.append(node), block.append(b), source.append(i)
            if leaf:
                take = pa.array(source)
                yield pa.RecordBatch.from_arrays([pa.array(leaf, pa.int32()), pa.array(block, pa.int32()), batch.column("class_id").take(take), batch.column("embedding").take(take)], ["leaf", "block", "class_id", "embedding"])

    wanted = classes.select("class_id", "embedding").join(asked.select("class_id").distinct(), "class_id", "left_semi")
    probes = wanted.mapInArrow(probe, "leaf int, block int, class_id long, embedding array<double>").withColumn("asks", F.lit(True))
    in_blocks = F.create_map(*[x for n in np.flatnonzero(blocks > 1).tolist() for x in (F.lit(n), F.lit(int(blocks[n])))]) if (blocks > 1).any() else None
    spread = F.coalesce(F.element_at(in_blocks, F.col("leaf")), F.lit(1)) if in_blocks is not None else F.lit(1)
    stored = (classes.select("class_id", "embedding").join(placed, "class_id").select("class_id", "embedding", F.explode("leaves").alias("leaf"))
        .select("leaf", F.pmod(F.xxhash64("class_id"), spread).cast("int").alias("block"), "class_id", "embedding", F.lit(False).alias("asks")))

    def rank(batches):
        """Rows arrive by leaf and block, the stored ones first; a block of them is in memory at a time."""
        best, here, ids, x, units = Best(k + 1), None, [], [], None
        for batch in batches:
            leaf, block, asks, of = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("leaf", "block", "asks", "class_id"))
            data = vectors(batch.column("embedding"), dim)
            turns = np.flatnonzero((leaf[1:] != leaf[:-1]) | (block[1:] != block[:-1]) | (asks[1:] != asks[:-1])) + 1
            for a, b in zip(np.r_[0, turns], np.r_[turns, len(leaf)]):
                if here != (leaf[a], block[a]):
                    here, ids, x, units = (leaf[a], block[a]), [], [], None
                if not asks[a]:
                    ids.append(of[a:b]), x.append(data[a:b])
                elif ids:
                    if units is None:
                        ids, x = [np.concatenate(ids)], [np.concatenate(x)]
                        units = unit(x[0])
                    for part in compare(of[a:b], data[a:b], ids[0], x[0], units, k + 1):
                        full = best.add(*part)
                        if full is not None:
                            yield full
        rest = best.drain()
        if rest is not None:
            yield rest

    met = probes.unionByName(stored.select(probes.columns)).repartition("leaf", "block").sortWithinPartitions("leaf", "block", "asks")
    pairs = met.mapInArrow(rank, "query_class long, class_id long, score double")
    order = Window.partitionBy("query_class").orderBy(F.desc("score"), "class_id")
    best = ws.keep(pairs.groupBy("query_class", "class_id").agg(F.max("score").alias("score")).withColumn("n", F.row_number().over(order)).filter(F.col("n") <= k + 1).select("query_class", "class_id", "score"), "best")
    found = best.join(classes.select("class_id", "members"), "class_id").groupBy(F.col("query_class")).agg(F.collect_list(F.struct((-F.col("score")).alias("s"), F.col("members"))).alias("near"))  # k + 1 classes
    flat = F.array_sort(F.flatten(F.transform("near", lambda n: F.transform(n["members"], lambda m: F.struct(n["s"].alias("s"), m.alias("id"))))))
    ranked = asked.join(found.select(F.col("query_class").alias("class_id"), flat.alias("near")), "class_id").select("query_id", F.slice(F.filter("near", lambda n: n["id"] != F.col("query_id")), 1, k).alias("near"))
    return ranked.select("query_id", F.posexplode("near").alias("p", "n")).select("query_id", (F.col("p") + 1).cast("int").alias("rank"), F.col("n.id").alias("vec_id"), (-F.col("n.s")).alias("score"))
