"""Operator 7: benchmark decontamination by spaced seeds.

A seed is a window of words under a fixed mask that ignores some positions, so a window with
substituted words still gives the same hash under a mask that skips them. An item that counts as a
whole is cut into one piece more than it may have substitutions, so one piece is always equal. The hashes of the
benchmark become a Bloom filter of fixed size that thins the documents' windows in one scan; what
passes is joined with the benchmark's hashes exactly, and every document and item that share a seed
are aligned at the seed's diagonal and compared word by word around it.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from twinfold.llm.arrow import byte_rows, chained, list_array, mix, word_hashes
from twinfold.runtime import Workspace

#: Kept positions of each mask; each mask spans 11 words and ignores 4.
MASKS = ("11101001011", "11010010111", "10110111001", "11001110101")
FILTER_BITS = 1 << 24
WORD = re.compile(rb"[0-9a-z\x80-\xff]+")
HASH_SCHEMA = "pos array<int>, hash array<long>"


def text_words(text: bytes | None) -> np.ndarray:
    """Hashes of the words of a text: runs of ASCII letters and digits and all other characters beyond ASCII."""
    return word_hashes(WORD.findall((text or b"").lower()))


def least_equal_words(n: int, least: int, permille: int) -> int:
    """Equal words that an item of n words needs: ``least``, or the share of a whole item of up to ``least`` words."""
    return least if n > least else -(-n * permille // 1000)


def sure_mask(least: int, permille: int) -> str:
    """The longest window of equal words that every run of ``least`` equal words and that share has: 4 for 13 and 800."""
    lengths = range(least, 100 * least + 1000)
    wrong = [min(n * (1000 - permille) // 1000, n - least) for n in lengths]
    return "1" * min(-(-(n - w) // (w + 1)) for n, w in zip(lengths, wrong))


def windows(h: np.ndarray, mask: str) -> np.ndarray:
    """Hashes of all windows under a mask. The mask takes part, so equal hashes are windows of one mask."""
    n = len(h) - len(mask) + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    return chained([h[i : i + n] for i, on in enumerate(mask) if on == "1"] + [np.full(n, int("1" + mask, 2), np.uint64)])


def seeds(h: np.ndarray, masks: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Positions and hashes of all windows under all masks."""
    found = [windows(h, m) for m in masks]
    return np.concatenate([np.arange(len(w), dtype=np.int32) for w in found] or [np.empty(0, np.int32)]), np.concatenate(found or [np.empty(0, np.uint64)])


def pieces(n: int, substitutions: int) -> list[tuple[int, int]]:
    """(start, length) of n words cut into ``substitutions`` + 1 pieces of nearly equal length."""
    cuts = [n * i // (substitutions + 1) for i in range(substitutions + 2)]
    return [(i, j - i) for i, j in zip(cuts, cuts[1:])]


def item_seeds(h: np.ndarray, least: int, permille: int) -> tuple[np.ndarray, np.ndarray, list[str]]:
    """Positions, hashes and masks of an item's seeds: its pieces where it counts as a whole, else all windows."""
    if len(h) > least:
        masks = [*MASKS, sure_mask(least, permille)]
        return (*seeds(h, masks), masks)
    cut = pieces(len(h), len(h) - least_equal_words(len(h), least, permille)) if len(h) else []
    masks = ["1" * n for _, n in cut]
    found = [windows(h[i : i + n], m) for (i, n), m in zip(cut, masks)]
    return np.array([i for i, _ in cut], np.int32), np.concatenate(found or [np.empty(0, np.uint64)]), masks


def filter_slots(h: np.ndarray) -> list[np.ndarray]:
    """Three bit numbers of the filter for each hash."""
    g = mix(h)
    return [((g >> np.uint64(k)) & np.uint64(FILTER_BITS - 1)).astype(np.int64) for k in (0, 20, 40)]


def benchmark_seeds(items: DataFrame, least: int, permille: int) -> DataFrame:
    def run(batches):
        for batch in batches:
            found = [text_words(t) for t in byte_rows(batch.column("text"))]
            both = [item_seeds(h, least, permille) for h in found]
            n = np.array([len(p) for p, _, _ in both])
            none = [np.empty(0, np.uint64)]
            yield pa.RecordBatch.from_arrays([
                batch.column("item_id"), list_array(np.concatenate(found or none).view(np.int64), np.array([len(h) for h in found]), pa.int64()),
                list_array(np.concatenate([p for p, _, _ in both] or [np.empty(0, np.int32)]), n, pa.int32()), list_array(np.concatenate([h for _, h, _ in both] or none).view(np.int64), n, pa.int64()), pa.array([m for _, _, m in both], pa.list_(pa.string()))], ["item_id", "words", "pos", "hash", "masks"])

    return items.select(F.col("item_id").cast("long"), "text").filter("item_id is not null").mapInArrow(run, f"item_id long, words array<long>, {HASH_SCHEMA}, masks array<string>")


def seed_filter(hashes: DataFrame) -> bytes:
    """The Bloom filter of hashes(hash); at most FILTER_BITS / 64 words reach the driver, whatever the input."""

    def slots(batches):
        for batch in batches:
            s = np.unique(np.concatenate(filter_slots(batch.column("hash").to_numpy().view(np.uint64))))
            yield pa.RecordBatch.from_arrays([pa.array(s >> 6), pa.array(s & 63)], ["word", "bit"])

    words = hashes.mapInArrow(slots, "word long, bit long").groupBy("word").agg(F.expr("bit_or(shiftleft(1L, int(bit)))").alias("bits")).collect()
    out = np.zeros(FILTER_BITS // 64, dtype=np.int64)
    if words:
        out[[r["word"] for r in words]] = [r["bits"] for r in words]
    return out.tobytes()


def row_key() -> Column:
    """Tells rows apart that share a doc_id. Joins on it also compare the id, or verify the words."""
    return F.xxhash64("doc_id", "text")


def document_hits(docs: DataFrame, bits, masks: list[str]) -> DataFrame:
    """Documents with windows that pass the filter: (row_id, doc_id, words, pos, hash)."""

    def run(batches):
        table = np.unpackbits(np.frombuffer(bits.value, dtype=np.uint8), bitorder="little")
        for batch in batches:
            row, doc, words, pos, hit = [], [], [], [], []
            for r, d, text in zip(batch.column("row_id").to_pylist(), batch.column("doc_id").to_pylist(), byte_rows(batch.column("text"))):
                h = text_words(text)
                p, s = seeds(h, masks)
                for slot in range(3):
                    if len(s):
                        on = table[filter_slots(s)[slot]] != 0
                        p, s = p[on], s[on]
                if len(s):
                    row.append(r), doc.append(d), words.append(h), pos.append(p), hit.append(s)
            if row:
                n = np.array([len(p) for p in pos])
                yield pa.RecordBatch.from_arrays([
                    pa.array(row, pa.int64()), pa.array(doc, pa.int64()), list_array(np.concatenate(words).view(np.int64), np.array([len(w) for w in words]), pa.int64()),
                    list_array(np.concatenate(pos), n, pa.int32()), list_array(np.concatenate(hit).view(np.int64), n, pa.int64())], ["row_id", "doc_id", "words", "pos", "hash"])

    keyed = docs.select(row_key().alias("row_id"), F.col("doc_id").cast("long"), "text")
    return keyed.mapInArrow(run, f"row_id long, doc_id long, words array<long>, {HASH_SCHEMA}")


def best_run(doc: np.ndarray, item: np.ndarray, diagonal: int, least: int, permille: int) -> tuple[int, int, int] | None:
    """(start in the document, length, equal words) of the run on a diagonal that has the most equal
    words, the shortest and first of these, among all with ``least`` equal words and ``permille`` of
    their words equal; None where no run has them.

    An equal word adds 1000 - permille to a sum and a substituted one takes permille off, so a run
    qualifies where the sum does not fall between its ends. The furthest such end is looked up for
    every start; runs end in an equal word.
    """
    a = max(0, diagonal)
    b = min(len(doc), len(item) + diagonal)
    if b - a < least:
        return None
    same = doc[a:b] == item[a - diagonal : b - diagonal]
    equal = np.concatenate([[0], np.cumsum(same)])
    if equal[-1] < least:
        return None
    total = 1000 * equal - permille * np.arange(len(equal))
    ahead = np.maximum.accumulate(total[::-1])[::-1]  # the highest sum from here on, never rising
    end = np.searchsorted(-ahead, -total, side="right") - 1
    last = np.concatenate([[0], np.maximum.accumulate(np.where(same, np.arange(1, len(equal)), 0))])[end]
    start = np.flatnonzero(same)
    n = equal[last[start]] - equal[start]
    if n.max() < least:
        return None
    best = min(start[n == n.max()].tolist(), key=lambda i: (last[i] - i, i))
    return a + best, int(last[best]) - best, int(n.max())


def overlaps(docs: DataFrame, items: DataFrame, ws: Workspace, least_words: int = 13, least_equal: float = 0.8) -> DataFrame:
    """(row_id, doc_id, item_id, start, length, equal, item_words): the best run of each document and item that share a seed, among the runs that qualify as ``contaminations`` states.

    Null and empty texts have no windows and never match; rows that repeat an id are matched each; a
    null item_id is no item; empty tables give no rows; other columns are ignored. Punctuation, ASCII
    case and blanks do not count.
    """
    spark = docs.sparkSession
    permille = round(1000 * least_equal)
    bench = ws.keep(benchmark_seeds(items, least_words, permille), "bench")
    masks = sorted(r["mask"] for r in bench.select(F.explode("masks").alias("mask")).distinct().collect())  # the fixed ones and at most one per length of a piece
    known = bench.select("item_id", F.explode(F.arrays_zip("pos", "hash")).alias("s")).select("item_id", F.col("s.pos").alias("item_pos"), F.col("s.hash").alias("hash"))
    bits = spark.sparkContext.broadcast(seed_filter(known.select("hash")))  # FILTER_BITS / 8 bytes, whatever the benchmark
    hits = ws.keep(document_hits(docs, bits, masks), "hits")
    spots = hits.select("row_id", F.explode(F.arrays_zip("pos", "hash")).alias("s")).select("row_id", F.col("s.pos").alias("pos"), F.col("s.hash").alias("hash"))
    lines = spots.join(known, "hash").select("row_id", "item_id", (F.col("pos") - F.col("item_pos")).alias("diagonal")).distinct()
    pairs = lines.groupBy("row_id", "item_id").agg(F.sort_array(F.collect_set("diagonal")).alias("diagonals"))  # at most the document's words plus the item's

    def verify(batches):
        for batch in batches:
            out = []
            cols = [batch.column(c).to_pylist() for c in ("row_id", "doc_id", "item_id", "diagonals")]
            docs_, items_ = batch.column("words"), batch.column("item_words")
            for i, (r, d, k, diagonals) in enumerate(zip(*cols)):
                x, y = docs_[i].values.to_numpy(), items_[i].values.to_numpy()
                runs = [run for g in diagonals if (run := best_run(x, y, g, least_equal_words(len(y), least_words, permille), permille))]
                if runs:
                    out.append((r, d, k, *max(runs, key=lambda t: (t[2], -t[1], -t[0])), len(y)))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*out)], ["row_id", "doc_id", "item_id", "start", "length", "equal", "item_words"])

    both = pairs.join(hits.select("row_id", "doc_id", "words"), "row_id").join(bench.select("item_id", F.col("words").alias("item_words")), "item_id")
    return both.mapInArrow(verify, "row_id long, doc_id long, item_id long, start long, length long, equal long, item_words long")


def contaminations(docs: DataFrame, items: DataFrame, ws: Workspace, least_words: int = 13, least_equal: float = 0.8) -> DataFrame:
    """The overlaps that count as leaks: at least ``least_words`` equal words (of an item of up to that
    many words: ``least_equal`` of the whole item), and ``least_equal`` of the run's words equal.
    Every such run has a seed: a long one equal words in a row under ``sure_mask``, a short item a piece."""
    return overlaps(docs, items, ws, least_words, least_equal)


def decontaminated(docs: DataFrame, items: DataFrame, ws: Workspace) -> DataFrame:
    """The documents without a leak, all columns kept. Rows with a leaked text go, repeated ones alike."""
    leaks = ws.keep(contaminations(docs, items, ws).select(F.col("doc_id").alias("leak_id"), F.col("row_id").alias("leak_key")).distinct(), "leaks")
    return docs.join(leaks, docs["doc_id"].cast("long").eqNullSafe(leaks["leak_id"]) & (row_key() == leaks["leak_key"]), "left_anti")
