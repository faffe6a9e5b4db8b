"""Operator 1: exact Jaccard join of word n-gram sets by universe-partition pigeonhole.

Sets are put into bands by size. For two sets of a band, Jaccard >= threshold bounds how many
shingles they can differ in. A hash deals the shingle universe to segments; a segment is worth one
unit when it is indexed as it is, and two when it is indexed with all its one-deletion neighbours.
When the units exceed the bound, two linked sets must share a key in some segment. The numbers of
plain, deletion and spare segments of a band are chosen by a cost model;
for each spare unit a set leaves out its smallest plain subsets, which are the crowded ones: of the
keys two linked sets share, the largest subset is never left out by either.

Equal keys meet in one sorted pass. Each bucket first links its members to its leader; only members
that are still in different components are then compared with each other, so a bucket of near copies
costs its size and not its square, and no link between different components is missed. Every
candidate is verified on the full sets.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twinfold.llm.arrow import MIX, S32, byte_rows, chained, list_array, mix, word_hashes
from twinfold.operators.components import connected_components
from twinfold.runtime import Workspace

SKETCH_BITS = 1024
CROWD = 20_000


def shingle_set(text: bytes | None, width: int) -> np.ndarray:
    """Sorted distinct 64-bit shingle hashes of one text: A-Z lower-cased, words split at ASCII blanks."""
    words = (text or b"").lower().split()
    if not words:
        return np.empty(0, dtype=np.uint64)
    h = word_hashes(words)
    n = len(h)
    if n < width:
        return chained([h[i : i + 1] for i in range(n)] + [np.array([n], dtype=np.uint64)])
    return np.unique(chained([h[i : n - width + 1 + i] for i in range(width)]))


def set_hashes(u: np.ndarray) -> tuple[int, int]:
    """The two hashes that name a set; 0 for the empty one."""
    return (int(mix(u).sum(dtype=np.uint64)), int(mix(u ^ MIX).sum(dtype=np.uint64))) if len(u) else (0, 0)


def as_longs(hashes: list[int]) -> pa.Array:
    return pa.array(np.array(hashes, dtype=np.uint64).view(np.int64))


@dataclass(frozen=True)
class Band:
    low: int  # smallest size
    high: int  # largest size
    bound: int  # most shingles in which linked sets can differ
    plain: int
    deletion: int
    spare: int


def difference_bound(total: int, num: int, den: int) -> int:
    """Most elements in which two sets of ``total`` elements together differ at Jaccard >= num/den."""
    return total - 2 * -(-num * total // (num + den))


def band_edges(largest: int, ratio: float = 1.25) -> list[int]:
    edges = [1]
    while edges[-1] <= largest:
        edges.append(max(edges[-1] + 1, int(edges[-1] * ratio)))
    return edges


def allocate(bound: int, low: int, crowd: int = CROWD, pair_cost: float = 0.2, common: float = 0.05) -> tuple[int, int, int]:
    """The cheapest (plain, deletion, spare) whose units exceed ``bound + spare``.

    Cost: keys a set emits, plus ``pair_cost`` for each of ``crowd`` other sets that is expected to share
    a key by chance: the two share the z shingles of the key (``common ** z``) and the other set has
    no more in that segment. A small crowd favours plain subsets, which emit least; a large one favours
    the larger subsets of deletion segments. The crowd is a parameter and not the row count, so keys a
    set emits do not grow with the table.
    """
    best = None
    z = np.arange(60)
    for spare in sorted({0, 1, 2, 4, math.ceil(bound * 0.06), math.ceil(bound * 0.12), math.ceil(bound * 0.25)}):
        units = bound + 1 + spare
        for deletion in sorted({0, units // 8, units // 4, units // 2}):
            plain = units - 2 * deletion
            if plain < spare:
                continue
            mean = low / (plain + deletion)
            pmf = np.exp(-mean + z * math.log(mean) - np.array([math.lgamma(k + 1) for k in z]))
            kept = np.diff(np.maximum(np.cumsum(pmf) - (spare / plain if plain else 0), 0), prepend=0)
            plain_hits = plain * math.exp(-mean) * (kept * common**z).sum()
            deletion_hits = deletion * (1 + mean) * math.exp(-mean) * (pmf * common ** np.maximum(z - 1, 0)).sum()
            cost = plain - spare + deletion * (1 + mean) + pair_cost * crowd * (plain_hits + deletion_hits)
            if best is None or cost < best[0]:
                best = (cost, plain, deletion, spare)
    return best[1:]


def plan_bands(edges: list[int], num: int, den: int) -> list[Band]:
    bands = []
    for a, b in zip(edges[:-1], edges[1:]):
        top = (b - 1) + (b - 1) * den // num
        bound = max(difference_bound(s, num, den) for s in range(max(2 * a, top - 12), top + 1))
        bands.append(Band(a, b - 1, bound, *allocate(bound, a)))
    return bands


def signature_keys(u: np.ndarray, number: int, band: Band) -> np.ndarray:
    """Keys of one set in one band."""
    turn = (number + 1) * 0x9E3779B97F4A7C15
    seed, other = np.uint64(turn & 0xFFFFFFFFFFFFFFFF), np.uint64(3 * turn & 0xFFFFFFFFFFFFFFFF)
    spread = mix(u ^ seed)
    segments = band.plain + band.deletion
    segment = ((spread >> S32) % np.uint64(segments)).astype(np.int64)
    order = np.argsort(segment, kind="stable")
    value, segment = mix(u + MIX)[order], segment[order]
    size = np.bincount(segment, minlength=segments)
    total = np.zeros(segments, dtype=np.uint64)
    filled = np.flatnonzero(size)
    total[filled] = np.add.reduceat(value, (np.cumsum(size) - size)[filled])
    label = mix(np.arange(segments, dtype=np.uint64) + other)
    keys = mix(total + label)
    plain = keys[: band.plain]
    if band.spare:
        plain = plain[np.lexsort((plain, size[: band.plain]))[band.spare :]]
    if not band.deletion:
        return plain
    inside = segment >= band.plain
    less = mix(total[segment[inside]] - value[inside] + label[segment[inside]])
    return np.concatenate([plain, keys[band.plain :], less])


def summaries(docs: DataFrame, width: int) -> DataFrame:
    """Per row of docs: doc_id, n_shingles, two set hashes and a parity sketch of the set, and a key of the row once it is written."""

    def run(batches):
        for batch in batches:
            n, h1, h2, sketch = [], [], [], []
            for text in byte_rows(batch.column("text")):
                u = shingle_set(text, width)
                first, second = set_hashes(u)
                n.append(len(u)), h1.append(first), h2.append(second)
                sketch.append(np.packbits(np.bincount((u >> np.uint64(7)) .astype(np.int64) & (SKETCH_BITS - 1), minlength=SKETCH_BITS).astype(np.uint8) & 1).view(np.int64))
            words = SKETCH_BITS // 64
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(n, pa.int64()), as_longs(h1), as_longs(h2), list_array(np.concatenate(sketch), np.full(len(n), words), pa.int64())], ["doc_id", "n_shingles", "h1", "h2", "sketch"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, n_shingles long, h1 long, h2 long, sketch array<long>").withColumn("row_key", F.monotonically_increasing_id())


def entries(docs: DataFrame, width: int, bands: list[Band], num: int, den: int) -> DataFrame:
    """(key, set hash) of every band in which a set can meet a linked one."""

    def run(batches):
        for batch in batches:
            keys, owner, held, seen = [], [], 0, set()
            for text in byte_rows(batch.column("text")):
                u = shingle_set(text, width)
                if not len(u):
                    continue
                own = mix(u).sum(dtype=np.uint64)
                if own in seen:  # a copy in the same batch
                    continue
                seen.add(own)
                for k, band in enumerate(bands):
                    if band.low <= len(u) and den * band.high >= num * len(u):
                        keys.append(signature_keys(u, k, band))
                        owner.append(np.full(len(keys[-1]), own, dtype=np.uint64))
                        held += len(keys[-1])
                if held > 500_000:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(keys).view(np.int64)), pa.array(np.concatenate(owner).view(np.int64))], ["key", "h1"])
                    keys, owner, held = [], [], 0
            if keys:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(keys).view(np.int64)), pa.array(np.concatenate(owner).view(np.int64))], ["key", "h1"])

    return docs.select("text").mapInArrow(run, "key long, h1 long")


def shared_buckets(rows: DataFrame) -> DataFrame:
    """(key, leader, member) for every further set of a key, its first set being the leader; linear in the rows."""

    def run(batches):
        last_key = last_set = leader = None
        for batch in batches:
            if not batch.num_rows:
                continue
            key, own = batch.column("key").to_numpy(), batch.column("h1").to_numpy()
            first = np.empty(len(key), dtype=bool)
            first[0] = key[0] != last_key
            first[1:] = key[1:] != key[:-1]
            again = np.zeros(len(key), dtype=bool)
            again[0] = not first[0] and own[0] == last_set
            again[1:] = ~first[1:] & (own[1:] == own[:-1])
            at = np.maximum.accumulate(np.where(first, np.arange(len(key)), -1))
            lead = np.where(at >= 0, own[np.maximum(at, 0)], leader if leader is not None else 0)
            out = ~first & ~again
            last_key, last_set, leader = key[-1], own[-1], lead[-1]
            if out.any():
                yield pa.RecordBatch.from_arrays([pa.array(key[out]), pa.array(lead[out]), pa.array(own[out])], ["key", "leader", "member"])

    return rows.repartition("key").sortWithinPartitions("key", "h1").mapInArrow(run, "key long, leader long, member long")


def shingle_arrays(docs: DataFrame, width: int) -> DataFrame:
    """(h1, h2, shingles) of each row's set."""

    def run(batches):
        for batch in batches:
            sets = [shingle_set(t, width) for t in byte_rows(batch.column("text"))]
            h1, h2 = zip(*map(set_hashes, sets)) if sets else ((), ())
            yield pa.RecordBatch.from_arrays([as_longs(list(h1)), as_longs(list(h2)), list_array(np.concatenate(sets).view(np.int64) if sets else np.empty(0, np.int64), np.array([len(s) for s in sets]), pa.int64())], ["h1", "h2", "shingles"])

    return docs.select("text").mapInArrow(run, "h1 long, h2 long, shingles array<long>")


def _bound_sql(num: int, den: int) -> str:
    return f"(a_n + b_n - 2 * ceil({num} * (a_n + b_n) / {num + den}.0D))"


class JaccardJoin:
    """The join with threshold ``num / den`` on sets of ``width``-word shingles.

    A document with fewer words has its whole word sequence as its one shingle; without words, and
    for null text, the set is empty and links with nothing, not even another empty one. Repeated rows
    and ids keep a row each, and rows that share an id but not their words are sets of their own; a null doc_id never becomes another document's component. An empty table gives no
    rows. Other columns of the input are ignored.
    """

    def __init__(self, docs: DataFrame, ws: Workspace, width: int = 5, num: int = 80, den: int = 100):
        g = math.gcd(num, den)
        self.docs, self.ws, self.width, self.num, self.den = docs.select(F.col("doc_id").cast("long"), "text"), ws, width, num // g, den // g

    def _candidates(self, pairs: DataFrame, sets: DataFrame) -> DataFrame:
        """Pairs of set hashes to pairs of representatives that size and parity sketch allow."""
        side = lambda p: sets.select(F.col("h1").alias(f"{p}_h1"), F.col("h2").alias(f"{p}_h2"), F.col("rep").alias(p), F.col("n_shingles").alias(f"{p}_n"), F.col("sketch").alias(f"{p}_sketch"))
        return self._allowed(pairs.join(side("a"), "a_h1").join(side("b"), "b_h1").filter("a <> b"))

    def _allowed(self, pairs: DataFrame) -> DataFrame:
        differ = sum((F.bit_count(F.col("a_sketch")[i].bitwiseXOR(F.col("b_sketch")[i])) for i in range(SKETCH_BITS // 64)), F.lit(0))  # unrolled: stays in generated code
        return (pairs.filter(f"{self.den} * least(a_n, b_n) >= {self.num} * greatest(a_n, b_n)").filter(differ <= F.expr(_bound_sql(self.num, self.den)))
            .select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct())

    def _verified(self, pairs: DataFrame, name: str) -> DataFrame:
        """Links (u, v) among candidate pairs of representatives, by intersecting the whole sets."""
        pairs = self.ws.keep(pairs, f"{name}_pairs")
        wanted = pairs.select(F.col("a").alias("rep")).unionByName(pairs.select(F.col("b").alias("rep"))).distinct()
        wanted = self.ws.keep(self.sets.join(wanted, "rep", "left_semi").select("rep", "doc", "h1", "h2"), f"{name}_wanted")
        texts = self.docs.join(wanted.select(F.col("doc").alias("doc_id")).distinct(), "doc_id", "left_semi")
        sets = shingle_arrays(texts, self.width).dropDuplicates(["h1", "h2"]).join(wanted.select("rep", "h1", "h2"), ["h1", "h2"])  # one exchange of the arrays
        sets = self.ws.keep(sets.select("rep", "shingles"), f"{name}_sets")
        both = pairs.join(sets.select(F.col("rep").alias("a"), F.col("shingles").alias("x")), "a").join(sets.select(F.col("rep").alias("b"), F.col("shingles").alias("y")), "b")
        common = F.size(F.array_intersect("x", "y"))
        links = both.filter(common * (self.num + self.den) >= self.num * (F.size("x") + F.size("y"))).select(F.col("a").alias("u"), F.col("b").alias("v"))
        links = self.ws.keep(links, f"{name}_links")
        self.ws.drop(f"{name}_sets")
        return links

    def components(self) -> DataFrame:
        ws = self.ws
        summary = ws.keep(summaries(self.docs, self.width), "summary")
        full = summary.filter("n_shingles > 0 and doc_id is not null")
        largest = full.agg(F.max("n_shingles")).first()[0]
        if largest is None:
            return summary.select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"))
        self.sets = sets = ws.keep(full.groupBy("h1", "h2").agg(F.min("row_key").alias("rep"), F.min("doc_id").alias("doc"), F.first("n_shingles").alias("n_shingles"), F.first("sketch").alias("sketch")), "sets")
        bands = plan_bands(band_edges(largest), self.num, self.den)

        buckets = ws.keep(shared_buckets(entries(self.docs, self.width, bands, self.num, self.den)), "buckets")
        stars = buckets.select(F.col("leader").alias("a_h1"), F.col("member").alias("b_h1")).distinct()
        twins = sets.groupBy("h1").count().filter("count > 1").select(F.col("h1").alias("a_h1"), F.col("h1").alias("b_h1"))  # one 64-bit hash, two sets
        links = self._verified(self._candidates(stars.unionByName(twins), sets), "star")
        roots = connected_components(links, ws, "stars")

        named = sets.join(roots, F.col("rep") == F.col("node"), "left").select("h1", F.coalesce("root", "rep").alias("label"), "rep", "n_shingles", "sketch")
        named = ws.keep(named, "named")
        members = buckets.select("key", F.col("member").alias("h1"), F.lit(False).alias("lead")).unionByName(buckets.select("key", F.col("leader").alias("h1"), F.lit(True).alias("lead")).distinct())
        labelled = members.join(named.select("h1", "label"), "h1")
        mixed = labelled.groupBy("key").agg(F.min("label").alias("low"), F.max("label").alias("high")).filter("low <> high").select("key")
        open_rows = ws.keep(members.join(mixed, "key", "left_semi").join(named, "h1").select("key", "rep", "label", "lead", "n_shingles", "sketch"), "open")
        side = lambda p: open_rows.select("key", F.col("rep").alias(p), F.col("label").alias(f"{p}_label"), F.col("lead").alias(f"{p}_lead"), F.col("n_shingles").alias(f"{p}_n"), F.col("sketch").alias(f"{p}_sketch"))
        across = side("a").join(side("b"), "key").filter("a < b and a_label <> b_label and not a_lead and not b_lead")
        more = self._verified(self._allowed(across), "across")
        roots = connected_components(roots.select(F.col("node").alias("u"), F.col("root").alias("v")).unionByName(more), ws, "all")

        linked = roots.unionByName(roots.select(F.col("root").alias("node"), "root").distinct())
        least = linked.join(sets.select(F.col("rep").alias("node"), "doc"), "node").groupBy("root").agg(F.min("doc").alias("least"))
        ids = sets.join(linked.join(least, "root").select(F.col("node").alias("rep"), "least"), "rep", "left").select("h1", "h2", F.coalesce("least", "doc").alias("component"))
        found = summary.select("doc_id", "n_shingles", "h1", "h2").join(ids, ["h1", "h2"], "left")
        component = F.when((F.col("n_shingles") > 0) & F.col("doc_id").isNotNull(), F.col("component")).otherwise(F.col("doc_id"))
        return ws.finish(found.select("doc_id", "n_shingles", component.alias("component_id")), "joined")
