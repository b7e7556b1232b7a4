"""Quality classifier: logistic regression over hashed word n-grams, trained by follow-the-regularised-leader."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .textbatch import Words, cut, mix, slices

BITS = 18
#: Labelled rows that the model is fitted on at most, and over how many learners they are dealt.
SAMPLE, LEARNERS = 8_000, 4
#: A byte's class for word shapes: capital, small, digit, other ASCII sign; bytes above 127 count as small.
_SHAPE = np.full(256, ord("a"), np.uint8)
_SHAPE[:128] = np.arange(128)
_SHAPE[65:91], _SHAPE[97:123], _SHAPE[48:58] = ord("A"), ord("a"), ord("0")


def _shapes(w: Words) -> np.ndarray:
    """A hash of each word's shape: byte classes with runs cut to one sign, for words that were never seen."""
    signs = _SHAPE[w.data]
    new = np.ones(len(signs), bool)
    new[1:] = signs[1:] != signs[:-1]
    new[w.start] = True
    total = np.concatenate([[0], np.cumsum(new)])
    rank = total[:-1] - np.repeat(total[w.start], np.diff(np.append(w.start, len(signs)))) if len(w.start) and w.start[0] == 0 else None
    if rank is None:  # leading separators belong to no word
        lead = w.start[0] if len(w.start) else len(signs)
        rank = np.concatenate([np.zeros(lead, np.int64), total[lead:-1] - np.repeat(total[w.start], np.diff(np.append(w.start, len(signs))))]) if len(w.start) else np.zeros(len(signs), np.int64)
    value = np.where(new, mix((signs.astype(np.uint64) + np.uint64(1)) << np.uint64(20) ^ rank.astype(np.uint64)), np.uint64(0))
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(value)])
    return mix(sums[w.end] - sums[w.start])


def _since(w: Words, most: int = 12) -> np.ndarray:
    """How many words back each word stood last in its row, 0 if not among the last `most`: n-grams that repeat, whatever their words."""
    back, at = np.zeros(len(w.hash), np.uint64), np.arange(len(w.hash)) - np.repeat(w.offsets[:-1], w.counts)
    for k in range(min(most, len(w.hash) - 1), 0, -1):
        same = np.zeros(len(w.hash), bool)
        same[k:] = w.hash[k:] == w.hash[:-k]
        back[same & (at >= k)] = k
    return back


def features(w: Words, bits: int = BITS) -> tuple[np.ndarray, np.ndarray]:
    """Hashed words, word pairs, shapes, shape pairs and distances to the last same word of each row, and the row offsets."""
    shape = _shapes(w)
    last = np.zeros(len(w.hash), bool)
    last[w.offsets[1:][w.counts > 0] - 1] = True
    follows = lambda h, salt: mix(h + np.append(h[1:], np.uint64(0)) * np.uint64(3) + np.uint64(salt))
    columns = [mix(w.hash + np.uint64(1)), follows(w.hash, 2), mix(shape + np.uint64(3)), follows(shape, 4), mix(_since(w) + np.uint64(5))]
    columns[1] = np.where(last, columns[0], columns[1])
    columns[3] = np.where(last, columns[2], columns[3])
    at = np.stack(columns, 1) >> np.uint64(64 - bits)
    return at.reshape(-1).astype(np.int32), w.offsets * len(columns)


def train_ftrl(rows: list[np.ndarray], labels: np.ndarray, bits: int = BITS, epochs: int = 4, alpha: float = 0.3, beta: float = 1.0, l1: float = 0.3, l2: float = 1.0) -> np.ndarray:
    """Weights (the last one is the bias) by FTRL-proximal steps, one row at a time."""
    z, n = np.zeros((1 << bits) + 1), np.zeros((1 << bits) + 1)
    order = np.random.default_rng(7)
    bags = [np.unique(r, return_counts=True) for r in rows]
    bags = [(np.append(at, 1 << bits), np.append(count / np.sqrt(max(1, count.sum())), 1.0)) for at, count in bags]
    solve = lambda z, n, free=False: np.where(np.abs(z) <= (cut := np.where(free, 0.0, l1)), 0.0, (np.sign(z) * cut - z) / ((beta + np.sqrt(n)) / alpha + np.where(free, 0.0, l2)))

    def step(at: np.ndarray, x: np.ndarray, label: float) -> None:
        w = solve(z[at], n[at], at == 1 << bits)  # the bias is not shrunk
        p = 1 / (1 + np.exp(-np.clip(w @ x, -35, 35)))
        g = (p - label) * x
        sigma = (np.sqrt(n[at] + g * g) - np.sqrt(n[at])) / alpha
        z[at] += g - sigma * w
        n[at] += g * g

    for _ in range(epochs):
        for i in order.permutation(len(bags)):
            at, x = bags[i]
            step(at[-1:], x[-1:], labels[i])  # a row without words has its label too: this holds the bias at the labels' odds
            step(at, x, labels[i])
    return solve(z, n, np.arange(len(z)) == 1 << bits).astype(np.float32)


@dataclass
class Model:
    weights: np.ndarray

    def score(self, texts: pa.Array) -> np.ndarray:
        out = [np.zeros(0)]
        bias = float(self.weights[-1])
        for first, offsets, data in slices(texts):
            at, ends = features(cut(first, offsets, data))
            sums = np.concatenate([[0.0], np.cumsum(self.weights[at], dtype=np.float64)])
            out.append((sums[ends[1:]] - sums[ends[:-1]]) / np.sqrt(np.maximum(1, np.diff(ends))) + bias)
        return 1 / (1 + np.exp(-np.clip(np.concatenate(out), -35, 35)))


def fit(labelled: DataFrame, sample: int = SAMPLE, learners: int = LEARNERS) -> Model:
    """A model of (doc_id, text, label 0/1).

    At most `sample` rows with a label are used, those with the smallest hash of doc_id; `learners` tasks fit one
    part each, and their weights are averaged. Each part's order follows doc_id, so reruns agree. Null labels are
    left out; a null text is empty. Without rows every score is 0.5.
    """
    few = labelled.where("label is not null").orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)

    def learn(part: pa.Table) -> pa.Table:
        part = part.sort_by("doc_id")
        rows = []
        for first, offsets, data in slices(part.column("text").combine_chunks()):
            at, ends = features(cut(first, offsets, data))
            rows += [at[a:b] for a, b in zip(ends[:-1], ends[1:], strict=True)]
        weights = train_ftrl(rows, part.column("label").to_numpy().astype(float))
        return pa.table({"weights": pa.array([weights.tobytes()], pa.binary())})

    parts = few.select("doc_id", "text", F.col("label").cast("int").alias("label")).groupBy(F.pmod(F.xxhash64("doc_id"), F.lit(learners)).alias("part"))
    made = [np.frombuffer(r.weights, np.float32) for r in parts.applyInArrow(learn, "weights binary").collect()]
    return Model(np.mean(made, 0).astype(np.float32) if made else np.zeros((1 << BITS) + 1, np.float32))


def held_out(doc_id: Column) -> Column:
    """Rows that no label may be learned from: crc32(doc_id as text) mod 4 is 2."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def score(docs: DataFrame, model: Model, into: str = "score") -> DataFrame:
    """All columns of docs and the score, 0 to 1, of each whole text; null and empty texts get the bias alone."""
    fields = [f for f in docs.schema.fields if f.name != into]
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in fields) + f", `{into}` double"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([*(batch.column(f.name) for f in fields), pa.array(model.score(batch.column("text")))], [*(f.name for f in fields), into])

    return docs.mapInArrow(run, schema)


def train(docs: DataFrame, labels: DataFrame) -> Model:
    """The model from labels.quality of the rows outside the held-out quarter; of several labels of one doc_id the smallest counts."""
    rows = labels.where(~held_out(F.col("doc_id"))).select("doc_id", F.col("quality").alias("label"))
    few = rows.where("label is not null").groupBy("doc_id").agg(F.min("label").alias("label")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(SAMPLE)
    return fit(docs.select("doc_id", "text").join(F.broadcast(few), "doc_id"))  # few has at most SAMPLE rows


def classify(docs: DataFrame, labels: DataFrame, threshold: float = 0.7) -> DataFrame:
    """doc_id, held_out, score, predicted (1 from the threshold on), one row per row of docs.

    Null and empty texts are scored by the bias alone, texts of any length whole. Rows that repeat keep their rows, a null
    doc_id is not held out and never labelled, other columns of docs and labels don't matter; an empty docs gives no rows, empty
    labels give 0.5 for every text.
    """
    model = train(docs, labels)
    scored = score(docs.select("doc_id", "text"), model)
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def accept(docs: DataFrame, labels: DataFrame, threshold: float = 0.7) -> DataFrame:
    """The rows of docs whose score reaches the threshold, with the columns of docs, whatever their names."""
    into = "_quality"
    while into in docs.columns:
        into += "_"
    return score(docs, train(docs, labels), into).where(F.col(into) >= threshold).drop(into)
