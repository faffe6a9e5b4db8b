"""Operator 3: co-training of a text classifier and a metadata classifier.

Both views start from the same labelled rows. Each round, each view judges every unlabelled row of the
table and hands rows it is sure of to the other view: of all it is sure of, those with the smallest hash of their text,
so that neither a prefix of the table nor one large group of copies decides. Each view is then calibrated on labelled
rows that neither trained on, and the calibrated views are combined with weights fitted on the same rows.

Features are made once, in one scan, and written as sparse rows; the rounds read those. Training keeps a bounded sample
of labelled rows (``labelled_rows``) and what the rounds hand over (``per_round`` rows a view and round); scoring covers
every document, with weights of fixed size.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twinfold.llm import tokens
from twinfold.llm.arrow import byte_rows, list_array, slices
from twinfold.runtime import Workspace

BUCKETS = 1 << 15
SHAPES = 10
META_BUCKETS = 1 << 10


@dataclass
class Settings:
    labelled_rows: int = 6000
    rounds: int = 3
    per_round: int = 400
    confident: float = 0.95
    text: str = "text"
    meta: tuple[str, ...] = ("lang", "source", "n_chars")
    threshold: float = 0.25
    seed: int = 7


@dataclass
class Model:
    text: np.ndarray
    meta: np.ndarray
    text_scale: tuple[float, float] = (1.0, 0.0)
    meta_scale: tuple[float, float] = (1.0, 0.0)
    mix: np.ndarray = field(default_factory=lambda: np.array([1.0, 1.0, 0.0]))
    prior: float = 0.5


class TextView:
    """Hashed words (share of the words, square-rooted) and ten shape features of a whole text."""

    def __init__(self, limit: int = 50_000):
        self.known: dict[bytes, int] = {}
        self.limit = limit

    def __call__(self, text: bytes | None) -> tuple[np.ndarray, np.ndarray]:
        text = text or b""
        words = text.lower().split()
        found = list(map(self.known.get, words))
        if None in found:
            if len(self.known) > self.limit:
                self.known.clear()
            for w in set(words):
                if w not in self.known:
                    self.known[w] = xxhash.xxh3_64_intdigest(w) % BUCKETS
            found = list(map(self.known.__getitem__, words))
        n = len(words)
        index, count = np.unique(np.array(found, dtype=np.int64), return_counts=True)
        distinct = len(set(words))
        again = sum(a == b for a, b in zip(words, words[1:]))
        octets = np.bincount(np.frombuffer(text, dtype=np.uint8), minlength=256)
        letters = octets[65:91].sum() + octets[97:123].sum() + octets[128:].sum()
        marks = octets[33:48].sum() + octets[58:65].sum() + octets[91:97].sum() + octets[123:127].sum()
        stops = octets[46] + octets[44]
        size = max(1, len(text))
        lines = text.count(b"\n") + 1
        shape = [
            marks / size, (marks - stops) / size, letters / size, octets[48:58].sum() / size, octets[65:91].sum() / size,
            again / max(1, n), distinct / max(1, n) if n > 50 else 0.6, min(1.0, math.log1p(n) / 10), min(1.0, lines / max(1, n)), stops / max(1, n),
        ]
        return np.append(index, BUCKETS + np.arange(SHAPES + 1)), np.concatenate([np.sqrt(count / max(1, n)), 4 * np.array(shape), [1.0]])


def meta_features(row: dict) -> tuple[np.ndarray, np.ndarray]:
    """Hashed indicators of each metadata value; numbers go by their order of magnitude, null is a value."""
    index = []
    for name, value in row.items():
        if isinstance(value, (int, float)) and not isinstance(value, bool):
            value = "nan" if value != value else f"{math.copysign(1, value):.0f}~{math.log2(1 + min(abs(value), 1e300)) * 2:.0f}"
        index.append(xxhash.xxh3_64_intdigest(f"{name}={value}") % META_BUCKETS)
    return np.append(np.array(index, dtype=np.int64), META_BUCKETS), np.ones(len(index) + 1)


class Sparse:
    """Rows of (index, value) laid end to end."""

    def __init__(self, rows: list[tuple[np.ndarray, np.ndarray]], width: int):
        self.index = np.concatenate([r[0] for r in rows]) if rows else np.empty(0, np.int64)
        self.value = np.concatenate([r[1] for r in rows]).astype(np.float64) if rows else np.empty(0)
        self.row = np.repeat(np.arange(len(rows)), [len(r[0]) for r in rows])
        self.n, self.width = len(rows), width

    def dot(self, w: np.ndarray) -> np.ndarray:
        return np.bincount(self.row, self.value * w[self.index], self.n)

    def back(self, e: np.ndarray) -> np.ndarray:
        return np.bincount(self.index, self.value * e[self.row], self.width)


def row_dots(index: pa.ListArray, value: pa.ListArray | None, w: np.ndarray) -> np.ndarray:
    """Products of a batch's sparse rows, none of them empty, with the weights."""
    flat = w[index.flatten().to_numpy()]
    if value is not None:
        flat = flat * value.flatten().to_numpy()
    ends = np.cumsum(index.value_lengths().to_numpy())
    return np.add.reduceat(flat, np.r_[0, ends[:-1]]) if len(ends) else np.empty(0)


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -35, 35)))


def fit(x: Sparse, y: np.ndarray, weight: np.ndarray, ridge: float = 1e-4, steps: int = 100) -> np.ndarray:
    """Weighted logistic regression by Adagrad over full passes."""
    w, past = np.zeros(x.width), np.full(x.width, 1e-8)
    weight = weight / max(weight.sum(), 1e-12)
    for _ in range(steps):
        g = x.back(weight * (sigmoid(x.dot(w)) - y)) + ridge * w
        past += g * g
        w -= 0.5 * g / np.sqrt(past)
    return w


def platt(z: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Slope and intercept that calibrate scores, by damped Newton steps; the slope is not negative."""
    a, b = 1.0, 0.0
    for _ in range(50):
        p = sigmoid(a * z + b)
        s = np.maximum(p * (1 - p), 1e-9)
        g = np.array([((p - y) * z).sum() + 1e-3 * (a - 1), (p - y).sum() + 1e-3 * b])
        h = np.array([[(s * z * z).sum() + 1e-3, (s * z).sum()], [(s * z).sum(), s.sum() + 1e-3]])
        a, b = np.array([a, b]) - 0.5 * np.linalg.solve(h, g)
    return max(0.0, float(a)), float(b)


def balanced(y: np.ndarray) -> np.ndarray:
    ones = max(1, int(y.sum()))
    return np.where(y == 1, len(y) / (2 * ones), len(y) / (2 * max(1, len(y) - ones)))


VIEWS = {"text": ("ti", "tv", BUCKETS + SHAPES + 1), "meta": ("mi", None, META_BUCKETS + 1)}
FEATURES = "doc_id long, tie long, ti array<int>, tv array<float>, mi array<int>"
PICKED = "view string, up int, tie long, ti array<int>, tv array<float>, mi array<int>"
OUTPUTS = ("text_score", "meta_score", "quality_score")


def features(docs: DataFrame, s: Settings) -> DataFrame:
    """FEATURES of every row. Executors make them from whole texts; ``tie`` is a hash of the text."""
    meta = [c for c in s.meta if c in docs.columns]

    def run(batches):
        tokens.forget()
        view = TextView()
        for batch in slices(batches):
            metas = [batch.column(c).to_pylist() for c in meta]
            seen: dict[tuple, np.ndarray] = {}
            texts, mi = [view(t) for t in byte_rows(batch.column(s.text))], []
            for key in zip(*metas) if meta else [()] * batch.num_rows:
                if key not in seen:
                    seen[key] = meta_features(dict(zip(meta, key)))[0]
                mi.append(seen[key])
            cat = lambda parts, kind: list_array(np.concatenate(parts) if parts else np.empty(0), np.array([len(x) for x in parts], dtype=np.int64), kind)
            yield pa.RecordBatch.from_arrays([
                batch.column("doc_id"), batch.column("tie"), cat([i.astype(np.int32) for i, _ in texts], pa.int32()), cat([v.astype(np.float32) for _, v in texts], pa.float32()),
                cat([i.astype(np.int32) for i in mi], pa.int32())], ["doc_id", "tie", "ti", "tv", "mi"])

    return docs.select(F.col("doc_id").cast("long"), F.xxhash64(s.text, F.lit(s.seed)).alias("tie"), s.text, *meta).mapInArrow(run, FEATURES)


def labelled_sample(featured: DataFrame, labels: DataFrame, s: Settings) -> pa.Table:
    """At most ``labelled_rows`` labelled rows: doc_id, y and features, by a hash of the id.

    An id that is labelled more than once has the larger label; null labels and ids do not count. Of rows that
    repeat an id one counts, that with the smallest hash of its text.
    """
    order = F.xxhash64("doc_id", F.lit(s.seed))
    named = labels.select(F.col("doc_id").cast("long").alias("doc_id"), "quality").filter("doc_id is not null and quality is not null").groupBy("doc_id").agg(F.max("quality").cast("int").alias("y"))
    chosen = named.join(featured.select("doc_id"), "doc_id", "left_semi").withColumn("k", order).orderBy("k", "doc_id").limit(s.labelled_rows).select("doc_id", "y")
    rows = featured.join(F.broadcast(chosen), "doc_id")  # labelled_rows at most
    one = rows.groupBy("doc_id", "y").agg(F.min_by(F.struct("ti", "tv", "mi"), "tie").alias("r")).select("doc_id", "y", "r.*")
    return one.toArrow().sort_by("doc_id")


def confident_rows(featured: DataFrame, weights: dict[str, np.ndarray], scales: dict[str, tuple[float, float]], labelled: np.ndarray, given: dict[str, np.ndarray], s: Settings, ws: Workspace, number: int) -> dict[str, pa.Table]:
    """For each view, ``per_round`` rows that the other view is sure of, among all unlabelled rows not handed to it before.

    A task keeps the ``per_round`` smallest hashes a view; equal texts are one row.
    """
    box = featured.sparkSession.sparkContext.broadcast((weights, scales, labelled, given))  # weights of fixed size, bounded ids

    def run(batches):
        weights, scales, labelled, given = box.value
        best: dict[str, pa.Table | None] = {"text": None, "meta": None}
        for batch in batches:
            known = np.isin(batch.column("doc_id").fill_null(-1).to_numpy(), labelled) & batch.column("doc_id").is_valid().to_numpy(zero_copy_only=False)
            tie = batch.column("tie").to_numpy()
            for name, other in (("text", "meta"), ("meta", "text")):
                index, value, _ = VIEWS[name]
                p = sigmoid(scales[name][0] * row_dots(batch.column(index), batch.column(value) if value else None, weights[name]) + scales[name][1])
                sure = np.flatnonzero((np.maximum(p, 1 - p) >= s.confident) & ~known & ~np.isin(tie, given[other]))
                sure = sure[np.unique(tie[sure], return_index=True)[1]][: s.per_round]
                if not len(sure):
                    continue
                rows = pa.Table.from_batches([batch]).take(pa.array(sure)).append_column("up", pa.array((p[sure] > 0.5).astype(np.int32)))
                both = rows if best[other] is None else pa.concat_tables([best[other], rows])
                kept = np.unique(both.column("tie").to_numpy(), return_index=True)[1][: s.per_round]
                best[other] = both.take(pa.array(kept)).combine_chunks()
        for name, rows in best.items():
            if rows is not None:
                for part in rows.append_column("view", pa.array([name] * len(rows))).select([x.split()[0] for x in PICKED.split(", ")]).to_batches():
                    yield part

    found = ws.keep(featured.mapInArrow(run, PICKED), f"sure_{number}")
    few = lambda name: found.filter(F.col("view") == name).dropDuplicates(["tie"]).orderBy("tie").limit(s.per_round).toArrow()
    return {name: few(name) for name in VIEWS}


def sparse_rows(table: pa.Table, view: str) -> list[tuple[np.ndarray, np.ndarray]]:
    index, value, _ = VIEWS[view]
    at = [np.asarray(x.values) for x in table.column(index)]
    return list(zip(at, [np.asarray(x.values) for x in table.column(value)] if value else [np.ones(len(i)) for i in at]))


def co_train(sample: pa.Table, s: Settings, hand_over) -> tuple[Model, list[dict]]:
    """``sample``: labelled rows with y. Every fifth is held out for calibration.

    ``hand_over(weights, scales, round)`` gives each view the rows that the other is sure of, with their pseudo-labels ``up``.
    """
    y = sample.column("y").to_numpy()
    held = np.zeros(len(y), dtype=bool)
    held[::5] = len(y) > 1
    rows = {v: sparse_rows(sample, v) for v in VIEWS}
    train = {v: [r for r, h in zip(rows[v], held) if not h] for v in VIEWS}
    goal = {v: y[~held] for v in VIEWS}
    check = {v: Sparse([r for r, h in zip(rows[v], held) if h], VIEWS[v][2]) for v in VIEWS}
    learn = lambda: {v: fit(Sparse(train[v], VIEWS[v][2]), goal[v], balanced(goal[v])) for v in VIEWS}
    calibrated = lambda w: {v: platt(check[v].dot(w[v]), y[held]) if held.any() else (1.0, 0.0) for v in VIEWS}
    history, weights = [], learn()
    for number in range(s.rounds):
        more = hand_over(weights, calibrated(weights), number)
        for v, table in more.items():
            train[v] += sparse_rows(table, v)
            goal[v] = np.concatenate([goal[v], table.column("up").to_numpy()])
        history.append({v: len(t) for v, t in more.items()})
        if not any(history[-1].values()):
            break
        weights = learn()
    scales = calibrated(weights)
    model = Model(weights["text"], weights["meta"], scales["text"], scales["meta"])
    if held.any():
        logits = np.stack([*(scales[v][0] * check[v].dot(weights[v]) + scales[v][1] for v in VIEWS), np.ones(held.sum())], axis=1)
        w, t = np.array([1.0, 0.2, 0.0]), y[held]
        for _ in range(50):
            p = sigmoid(logits @ w)
            h = (logits * np.maximum(p * (1 - p), 1e-9)[:, None]).T @ logits + 1e-2 * np.eye(3)
            w = w - 0.5 * np.linalg.solve(h, logits.T @ (p - t) + 1e-2 * (w - np.array([1.0, 0.2, 0.0])))
        model.mix = np.array([max(0.0, w[0]), max(0.0, w[1]), w[2]])
    model.prior = float(y.mean())
    return model, history


def train(docs: DataFrame, labels: DataFrame, s: Settings = Settings(), ws: Workspace | None = None, featured: DataFrame | None = None) -> tuple[Model, list[dict]]:
    """Fit both views. Only the bounded sample and what is handed over reach the driver, as sparse rows.

    Null texts and missing or null metadata have features of their own; without a single label the model
    gives every row an even score; other columns are ignored; an empty table trains nothing.
    """
    own, ws = ws is None, ws or Workspace(docs.sparkSession, "quality")
    featured = featured if featured is not None else ws.keep(features(docs, s), "features")
    sample = labelled_sample(featured, labels, s)
    if not len(sample):
        return Model(np.zeros(VIEWS["text"][2]), np.zeros(VIEWS["meta"][2])), []
    labelled, given = sample.column("doc_id").to_numpy(), {v: np.empty(0, np.int64) for v in VIEWS}

    def hand_over(weights, scales, number):
        more = confident_rows(featured, weights, scales, labelled, given, s, ws, number)
        for v, table in more.items():
            given[v] = np.concatenate([given[v], table.column("tie").to_numpy()])
        return more

    found = co_train(sample, s, hand_over)
    if own:
        ws.drop()
    return found


def final_scores(zt: np.ndarray, zm: np.ndarray, m: Model) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    lt, lm = m.text_scale[0] * zt + m.text_scale[1], m.meta_scale[0] * zm + m.meta_scale[1]
    return sigmoid(lt), sigmoid(lm), sigmoid(m.mix[0] * lt + m.mix[1] * lm + m.mix[2])


def score_features(featured: DataFrame, model: Model) -> DataFrame:
    """doc_id and the three scores of written features, one row each."""
    box = featured.sparkSession.sparkContext.broadcast(model)  # fixed size

    def run(batches):
        m = box.value
        for batch in batches:
            scores = final_scores(row_dots(batch.column("ti"), batch.column("tv"), m.text), row_dots(batch.column("mi"), None, m.meta), m)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *map(pa.array, scores)], ["doc_id", *OUTPUTS])

    return featured.mapInArrow(run, "doc_id long, text_score double, meta_score double, quality_score double")


def score(docs: DataFrame, model: Model, s: Settings = Settings()) -> DataFrame:
    """All columns of docs plus text_score, meta_score and quality_score, each a probability of good quality.

    Null and empty texts are scored by their shape; a metadata column that is missing or null counts as
    a value of its own; columns of docs that bear the names of the scores give way; repeated rows score alike; an
    empty table gives no rows.
    """
    docs = docs.drop(*[c for c in docs.columns if c.lower() in OUTPUTS])
    meta = [c for c in s.meta if c in docs.columns]
    own = [c for c in docs.columns]
    box = docs.sparkSession.sparkContext.broadcast(model)  # fixed size

    def run(batches):
        tokens.forget()
        view, m = TextView(), box.value
        for batch in slices(batches):
            zt, zm = np.zeros(batch.num_rows), np.zeros(batch.num_rows)
            metas = [batch.column(c).to_pylist() for c in meta]
            seen: dict[tuple, float] = {}
            for i, text in enumerate(byte_rows(batch.column(s.text))):
                index, value = view(text)
                zt[i] = value @ m.text[index]
                key = tuple(c[i] for c in metas)
                if key not in seen:
                    seen[key] = float(m.meta[meta_features(dict(zip(meta, key)))[0]].sum())
                zm[i] = seen[key]
            yield pa.RecordBatch.from_arrays([*batch.columns, *map(pa.array, final_scores(zt, zm, m))], [*own, *OUTPUTS])

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields)
    return docs.mapInArrow(run, f"{fields}, text_score double, meta_score double, quality_score double")
