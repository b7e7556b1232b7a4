"""Accuracy and cost measures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def accuracy_at_k(ranked: DataFrame, truth: DataFrame, ks: tuple[int, ...] = (1, 2, 3)) -> DataFrame:
    """A1, A2: per k, the share of cases (case_id) whose true article is among the top k of any of their pairs.

    `ranked` has (param, value_raw, article_id, rank), `truth` (case_id, param, value_raw, article_id).
    """
    best = truth.join(ranked.select("param", "value_raw", "article_id", "rank"), ["param", "value_raw", "article_id"], "left").groupBy("case_id").agg(F.min("rank").alias("rank"))
    return best.select(F.explode(F.array(*[F.lit(k) for k in ks])).alias("k"), "rank").groupBy("k").agg(F.avg((F.coalesce("rank", F.lit(10**9)) <= F.col("k")).cast("double")).alias("accuracy"), F.count(F.lit(1)).alias("cases"))


def accuracy_by_class(ranked: DataFrame, truth: DataFrame) -> DataFrame:
    """A3: first-place accuracy by panel and query class, with their rollups (panel null: all, class null: overall)."""
    got = truth.join(ranked.where("rank = 1").select("param", "value_raw", "article_id", F.lit(1).alias("hit")), ["param", "value_raw", "article_id"], "left")
    return got.rollup("panel", "query_class").agg(F.avg(F.coalesce("hit", F.lit(0)).cast("double")).alias("accuracy"), F.count(F.lit(1)).alias("cases"))


def ablation_delta(accuracies: DataFrame) -> DataFrame:
    """A4: (part, accuracy, delta): accuracy of the full engine less that without the part."""
    full = accuracies.where("part = 'full'").select(F.col("accuracy").alias("full"))
    return accuracies.crossJoin(F.broadcast(full)).select("part", "accuracy", (F.col("full") - F.col("accuracy")).alias("delta"))


def f_score(counts: DataFrame) -> DataFrame:
    """A5: precision, recall and F from tp, fp, fn."""
    part = lambda a, b: F.try_divide(a, b)
    return counts.select("*", part(F.col("tp"), F.col("tp") + F.col("fp")).alias("precision"), part(F.col("tp"), F.col("tp") + F.col("fn")).alias("recall"), part(2 * F.col("tp"), 2 * F.col("tp") + F.col("fp") + F.col("fn")).alias("f"))


def fold_mean(folds: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """Mean F over folds."""
    return f_score(folds).groupBy(*by).agg(F.avg("f").alias("f"), F.count(F.lit(1)).alias("folds"))


def stage_times(spark: SparkSession, stages: dict[str, Callable[[], DataFrame]], queries: int, repeats: int = 3) -> DataFrame:
    """Per stage, median, p95, deviation, coefficient of variation and worst of the batch's seconds, and queries a second."""
    rows = []
    for name, make in stages.items():
        for _ in range(repeats):
            began = time.perf_counter()
            make().write.format("noop").mode("overwrite").save()
            rows.append((name, time.perf_counter() - began))
    times = spark.createDataFrame(rows, "stage string, s double")
    return times.groupBy("stage").agg(
        F.percentile("s", 0.5).alias("median_s"), F.percentile("s", 0.95).alias("p95_s"), F.stddev("s").alias("sd_s"), F.try_divide(F.stddev("s"), F.avg("s")).alias("cv"), F.max("s").alias("worst_s"),
        (F.lit(float(queries)) / F.percentile("s", 0.5)).alias("per_second"),
    )


def recommendation_counts(ranked: DataFrame, months: DataFrame) -> DataFrame:
    """A10: recommendations by month and in all; `months` is (snapshot_id, month)."""
    by_month = ranked.join(months, "snapshot_id").groupBy("month").agg(F.count(F.lit(1)).alias("n"))
    return by_month.withColumn("cumulative", F.sum("n").over(Window.orderBy("month").rowsBetween(Window.unboundedPreceding, 0)))


def errors_per_snapshot(hits: DataFrame) -> DataFrame:
    """Mean number of distinct true articles of snapshots that have any."""
    return hits.groupBy("snapshot_id").agg(F.count_distinct("article_id").alias("n")).agg(F.avg("n").alias("errors"), F.count(F.lit(1)).alias("snapshots"))


def terms_per_query(names: DataFrame) -> DataFrame:
    """Share of queries with at most six terms, and the median."""
    return names.agg(F.avg((F.size("terms") <= 6).cast("double")).alias("at_most_six"), F.percentile(F.size("terms"), 0.5).alias("median_terms"), F.count(F.lit(1)).alias("queries"))


def index_size(variants: dict[str, DataFrame]) -> DataFrame:
    """Postings and tokens of each variant of the token rows."""
    parts = [rows.groupBy("term", "article_id").agg(F.count(F.lit(1)).alias("tf")).agg(F.lit(name).alias("variant"), F.count(F.lit(1)).alias("postings"), F.sum("tf").alias("tokens")) for name, rows in variants.items()]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def powerset_size(names: DataFrame) -> DataFrame:
    """Fuzzed variants of each query."""
    return names.select("param", F.size("terms").alias("n"), (F.pow(F.lit(2.0), F.size("terms")) - 1).cast("long").alias("variants"))


def hot_terms(dictionary: DataFrame, k: int = 20) -> DataFrame:
    """The terms with the most articles."""
    return dictionary.select("term", "df").orderBy(F.desc("df"), "term").limit(k)
