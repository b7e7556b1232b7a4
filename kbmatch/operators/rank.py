"""Aggregation of matchers, ranking policies, top-k."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

WEIGHTS = {"exact": 1.0, "proximity": 0.25}


def run_matchers(results: dict[str, DataFrame]) -> DataFrame:
    """Hits of all matchers with the matcher's name; the branches run in one job."""
    parts = [d.select("param", "value_raw", "article_id", F.lit(name).alias("matcher"), "score") for name, d in results.items()]
    return reduce(DataFrame.unionByName, parts)


def aggregate_matchers(hits: DataFrame, weights: dict[str, float] = WEIGHTS, how: str = "linear") -> DataFrame:
    """Weighted sum (or largest weighted score) of an article's matchers for each pair."""
    weight = F.coalesce(F.element_at(F.create_map(*[F.lit(x) for k, v in weights.items() for x in (k, float(v))]), F.col("matcher")), F.lit(0.0))
    weighed = F.col("score") * weight
    return hits.groupBy("param", "value_raw", "article_id").agg((F.sum(weighed) if how == "linear" else F.max(weighed)).alias("score")).where("score > 0")


def aggregate_snapshot(settings: DataFrame, scored: DataFrame, how: str = "sum") -> DataFrame:
    """Pair scores fanned out to the snapshots that hold the pair, and summed per article."""
    joined = settings.select("snapshot_id", "param", "value_raw").distinct().join(scored, ["param", "value_raw"])
    return joined.groupBy("snapshot_id", "article_id").agg((F.sum("score") if how == "sum" else F.max("score")).alias("score"))


def rank(hits: DataFrame, by: list[str], k: int = 3, policy: str = "score", extra: DataFrame | None = None) -> DataFrame:
    """The k best articles of each group, ties to the smaller article_id.

    Policies other than score order by a column of `extra` (article_id, popularity | guideline | feedback) first.
    """
    if policy == "score":
        order = [F.desc(F.round("score", 9)), F.asc("article_id")]  # sums in another order differ after that
    else:
        hits = hits.join(extra.select("article_id", F.col(policy)), "article_id", "left")
        order = [F.desc_nulls_last(policy), F.desc(F.round("score", 9)), F.asc("article_id")]
    return hits.withColumn("rank", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("rank") <= k)


def top_k(hits: DataFrame, k: int, by: list[str]) -> DataFrame:
    """Rank by score."""
    return rank(hits, by, k)


def sweep_weights(hits: DataFrame, grid: list[tuple[float, float]], k: int = 3) -> DataFrame:
    """Rankings per pair under every weight pair, in one job; the grid is a small literal."""
    options = F.array(*[F.struct(F.lit(float(a)).alias("w_exact"), F.lit(float(b)).alias("w_proximity")) for a, b in grid])
    rows = hits.withColumn("o", F.explode(options)).select("*", "o.w_exact", "o.w_proximity")
    scored = rows.groupBy("w_exact", "w_proximity", "param", "value_raw", "article_id").agg(F.sum(F.col("score") * F.when(F.col("matcher") == "exact", F.col("w_exact")).otherwise(F.col("w_proximity"))).alias("score"))
    return rank(scored.where("score > 0"), ["w_exact", "w_proximity", "param", "value_raw"], k)


def filter_relevant(ranked: DataFrame, kinds: DataFrame) -> DataFrame:
    """Ranked articles whose class (article_id, label) is problem-solving."""
    return ranked.join(kinds.where("label = 1").select("article_id"), "article_id", "left_semi")
