"""The positional inverted index: postings, dictionary, statistics, segments, forward stream."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import scores
from ..functions.tokens import tokens
from .filters import Pipeline


@dataclass
class Index:
    """Tables of an index; each is a DataFrame, read from its path or built on the fly."""

    postings: DataFrame  # term, article_id, tf, positions
    dictionary: DataFrame  # term, df, cf, max_tf, idf
    docs: DataFrame  # article_id, length
    stats: DataFrame  # one row: n_docs, avg_len


def postings(rows: DataFrame, id_col: str = "article_id") -> DataFrame:
    """M8: one row per (term, article) with tf and sorted positions."""
    return rows.groupBy("term", F.col(id_col).alias("article_id")).agg(F.count(F.lit(1)).alias("tf"), F.sort_array(F.collect_list("pos")).alias("positions"))


def doc_stats(articles: DataFrame, id_col: str = "article_id", text_col: str = "body") -> DataFrame:
    """Lengths in raw tokens, before expansion."""
    return articles.select(F.col(id_col).alias("article_id"), F.size(tokens(F.col(text_col))).alias("length"))


def corpus_stats(docs: DataFrame) -> DataFrame:
    """M9: one row of n_docs and avg_len."""
    return docs.agg(F.count(F.lit(1)).alias("n_docs"), F.avg("length").alias("avg_len"))


def dictionary(post: DataFrame, stats: DataFrame) -> DataFrame:
    """M9: df, cf, max_tf and idf of every term."""
    terms = post.groupBy("term").agg(F.count(F.lit(1)).alias("df"), F.sum("tf").alias("cf"), F.max("tf").alias("max_tf"))
    return terms.crossJoin(F.broadcast(stats)).withColumn("idf", scores.idf(F.col("df"), F.col("n_docs"))).drop("n_docs", "avg_len")


def build_index(articles: DataFrame, pipeline: Pipeline, id_col: str = "article_id", text_col: str = "body") -> Index:
    """M8, M9: a lazy index over the articles."""
    post = postings(pipeline.apply(articles, id_col, text_col), id_col)
    docs = doc_stats(articles, id_col, text_col)
    stats = corpus_stats(docs)
    return Index(post, dictionary(post, stats), docs, stats)


def write_segment(index: Index, path: str, files: int | None = None) -> None:
    """Postings in ranges of terms, sorted, so a lookup skips row groups; document lengths beside them."""
    ranged = index.postings.repartitionByRange(files, "term") if files else index.postings.repartitionByRange("term")
    ranged.sortWithinPartitions("term", "article_id").write.mode("overwrite").parquet(f"{path}/postings")
    index.docs.write.mode("overwrite").parquet(f"{path}/docs")


def read_segments(spark: SparkSession, paths: list[str], deleted: DataFrame | None = None) -> Index:
    """Segments as one index; later segments win over earlier ones, `deleted` (article_id) are left out.

    Statistics come from the union, so they equal those of one index over the same articles.
    """
    parts, shadow = [], deleted
    for path in reversed(paths):
        post, docs = spark.read.parquet(f"{path}/postings"), spark.read.parquet(f"{path}/docs")
        own = docs.select("article_id")
        if shadow is not None:
            post, docs = post.join(shadow, "article_id", "left_anti"), docs.join(shadow, "article_id", "left_anti")
        parts.append((post, docs))
        shadow = own if shadow is None else shadow.unionByName(own).distinct()
    post, docs = parts[0]
    for p, d in parts[1:]:
        post, docs = post.unionByName(p), docs.unionByName(d)
    stats = corpus_stats(docs)
    return Index(post, dictionary(post, stats), docs, stats)


def compact(spark: SparkSession, paths: list[str], path: str, deleted: DataFrame | None = None) -> Index:
    """Many segments rewritten as one."""
    write_segment(read_segments(spark, paths, deleted), path)
    return read_segments(spark, [path])


def forward_stream(articles: DataFrame, id_col: str = "article_id", text_col: str = "body") -> DataFrame:
    """Raw lower-case words of every article in order, stop words included."""
    return articles.select(F.col(id_col).alias("article_id"), tokens(F.lower(F.col(text_col))).alias("words"))
