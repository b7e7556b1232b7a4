"""Incremental relevance classifier on hashed title words: online SGD, folds, golden section, feedback."""

from __future__ import annotations

import math
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.lexicon import STOP_WORDS
from ..functions.tokens import tokens

#: Regularisation of the reference and a rate of our own.
L1, L2, RATE, EPOCHS, BITS = 5e-08, 1e-05, 0.5, 5, 18


def first_line(text):
    """The first line that holds something."""
    return F.trim(F.regexp_extract(F.coalesce(text, F.lit("")), r"([^\n]+)", 1))


def title_features(df: DataFrame, title: str = "title", bits: int = BITS, extra: tuple[str, ...] = ()) -> DataFrame:
    """Adds idx array<int>, the hash slots of the title's lower-case words without stop words; `extra` columns add words of theirs."""
    words = lambda c, tag: F.transform(F.filter(tokens(F.lower(F.col(c))), lambda w: ~w.isin(*STOP_WORDS)), lambda w: F.concat(F.lit(tag), w))
    every = F.concat(words(title, ""), *[words(c, f"{c}:") for c in extra])
    return df.withColumn("idx", F.transform(every, lambda w: F.pmod(F.xxhash64(w), F.lit(1 << bits)).cast("int")))


def stratified_folds(df: DataFrame, label: str = "label", key: str = "doc_id", k: int = 10, seed: str = "fold") -> DataFrame:
    """Fold 0..k-1 by the row's place among its class in MD5 order; reruns and other engines agree."""
    order = Window.partitionBy(label).orderBy(F.md5(F.concat(F.col(key).cast("string"), F.lit(seed))), key)
    return df.withColumn("fold", ((F.row_number().over(order) - 1) % k).cast("int"))


class SgdClassifier:
    """Logistic loss, elastic net; weights in a dict, so one label costs its words only."""

    def __init__(self, l1: float = L1, l2: float = L2, rate: float = RATE, epochs: int = EPOCHS):
        self.l1, self.l2, self.rate, self.epochs = l1, l2, rate, epochs
        self.weights: dict[int, float] = {}
        self.bias, self.steps = 0.0, 0

    def margin(self, idx) -> float:
        return self.bias + sum(self.weights.get(i, 0.0) for i in idx)

    def partial_fit(self, rows) -> SgdClassifier:
        """One step for each (idx, label); older steps stay."""
        for idx, label in rows:
            self.steps += 1
            rate = self.rate / math.sqrt(1 + self.steps / 100)
            gradient = 1 / (1 + math.exp(-max(-30.0, min(30.0, self.margin(idx))))) - label
            self.bias -= rate * gradient
            for i in set(idx):
                w = self.weights.get(i, 0.0) - rate * (gradient + self.l2 * self.weights.get(i, 0.0))
                w = math.copysign(max(0.0, abs(w) - rate * self.l1), w)
                if w:
                    self.weights[i] = w
                else:
                    self.weights.pop(i, None)
        return self

    def fit(self, rows: list) -> SgdClassifier:
        order = np.random.default_rng(3)
        for _ in range(self.epochs):
            self.partial_fit([rows[i] for i in order.permutation(len(rows))])
        return self

    def predict(self, idx) -> int:
        return int(self.margin(idx) >= 0)


def predict(df: DataFrame, model: SgdClassifier, key: str = "doc_id") -> DataFrame:
    """Adds `margin` and `predicted` to rows with `idx`, one row a key: a join of hash slots with the model's weights and a sum.

    The weights are a table of at most 2^BITS rows, so it may be broadcast.
    """
    spark = df.sparkSession
    weights = spark.createDataFrame([(int(i), float(w)) for i, w in model.weights.items()], "slot int, w double")
    words = df.select(key, F.explode("idx").alias("slot")).join(F.broadcast(weights), "slot").groupBy(key).agg(F.sum("w").alias("_sum"))
    margin = F.coalesce("_sum", F.lit(0.0)) + F.lit(float(model.bias))
    return df.join(words, key, "left").withColumn("margin", margin).withColumn("predicted", (F.col("margin") >= 0).cast("int")).drop("_sum")


def cross_validate(df: DataFrame, k: int = 10, grid: list[tuple[float, float, float]] | None = None) -> DataFrame:
    """(l1, l2, rate, fold, tp, fp, fn, tn) of every fold and setting; each trains in a task of its own.

    `df` has (doc_id, label, idx, fold). Labelled rows are a bounded set: a fold's training rows fit one task.
    """
    grid = grid or [(L1, L2, RATE)]
    options = F.array(*[F.struct(F.lit(a).alias("l1"), F.lit(b).alias("l2"), F.lit(c).alias("rate")) for a, b, c in grid])
    rows = df.select("doc_id", "label", "idx", "fold").withColumn("o", F.explode(options)).withColumn("held", F.explode(F.sequence(F.lit(0), F.lit(k - 1))))

    def run(key: tuple, part: pd.DataFrame) -> pd.DataFrame:
        l1, l2, rate, held = key
        part = part.sort_values("doc_id")
        inside, outside = part[part.fold != held], part[part.fold == held]
        model = SgdClassifier(l1, l2, rate).fit([(list(i), int(y)) for i, y in zip(inside.idx, inside.label, strict=True)])
        got = [(model.predict(list(i)), int(y)) for i, y in zip(outside.idx, outside.label, strict=True)]
        count = lambda p, y: sum(1 for a, b in got if (a, b) == (p, y))
        return pd.DataFrame({"l1": [l1], "l2": [l2], "rate": [rate], "fold": [int(held)], "tp": [count(1, 1)], "fp": [count(1, 0)], "fn": [count(0, 1)], "tn": [count(0, 0)]})

    return rows.select("o.l1", "o.l2", "o.rate", "held", "doc_id", "label", "idx", "fold").groupBy("l1", "l2", "rate", "held").applyInPandas(run, "l1 double, l2 double, rate double, fold int, tp long, fp long, fn long, tn long")


def golden_section(f: Callable[[float], float], low: float, high: float, tolerance: float = 0.05) -> tuple[float, float]:
    """The place and value of the least f on [low, high], for f with one valley."""
    ratio = (math.sqrt(5) - 1) / 2
    a, b = high - ratio * (high - low), low + ratio * (high - low)
    fa, fb = f(a), f(b)
    while high - low > tolerance:
        if fa <= fb:
            high, b, fb = b, a, fa
            a = high - ratio * (high - low)
            fa = f(a)
        else:
            low, a, fa = a, b, fb
            b = low + ratio * (high - low)
            fb = f(b)
    return (a, fa) if fa <= fb else (b, fb)


def search_parameters(df: DataFrame, k: int = 10, tolerance: float = 1.0) -> tuple[float, float, float]:
    """L1, L2 and rate, one after another on a log10 scale; every probe is one job over all folds."""
    best = [L1, L2, RATE]

    def loss(at: int):
        def run(x: float) -> float:
            point = list(best)
            point[at] = 10**x
            rows = cross_validate(df, k, [tuple(point)]).collect()
            return -float(np.mean([2 * r.tp / max(1, 2 * r.tp + r.fp + r.fn) for r in rows]))

        return run

    for at, (low, high) in enumerate(((-9.0, -4.0), (-7.0, -2.0), (-2.0, 0.5))):
        best[at] = 10 ** golden_section(loss(at), low, high, tolerance)[0]
    return tuple(best)


def fold_majority(df: DataFrame) -> float:
    """F of always answering the larger class 1: what a classifier must beat."""
    r = df.agg(F.sum("label").alias("p"), F.count(F.lit(1)).alias("n")).first()
    return 2 * r.p / (r.p + r.n)
