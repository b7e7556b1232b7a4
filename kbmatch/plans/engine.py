"""The whole engine: settings against articles, by an index that is written first."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.lexicon import GENERAL_SYNONYMS
from ..functions.porter import stem_udf
from ..operators import entities, learn, match, query, rank
from ..operators.filters import ALL, Pipeline
from ..operators.index import Index, build_index, forward_stream, read_segments, write_segment
from ..sources.sinks import scratch_folder


@dataclass
class Options:
    """Switches of the engine, one for each part that the ablation leaves out."""

    pipeline: Pipeline = field(default_factory=lambda: Pipeline(ALL))  # F5 to F7 run once they have their tables, see with_tables
    exact: bool = True
    proximity: bool = True
    fuzzing: bool = True
    distance: int = match.DISTANCE
    weights: tuple[float, float] = (1.0, 0.25)  # fixed values of the reference
    laplace: bool = True  # 1/(1+D1+D2): a missing word costs as much here as in the exact matcher
    least_share: float = 0.7  # of a name's words that a fuzzed match must hold; 0 for any subset


def synonyms(spark, articles: DataFrame) -> DataFrame:
    """Corpus abbreviations and the general list, as one table (term, synonym, origin)."""
    general = spark.createDataFrame([(a, b, "general") for x, y in GENERAL_SYNONYMS for a, b in ((x, y), (y, x))], "term string, synonym string, origin string")
    return entities.mine_abbreviations(articles, "body").unionByName(general)


def entity_edges(articles: DataFrame) -> DataFrame:
    """The entity graph of the corpus's own phrases: frequent in few articles, by residual idf."""
    n = articles.agg(F.count(F.lit(1)).alias("n_docs"))
    return entities.ne_graph(entities.ridf(entities.mine_phrases(articles, "article_id", "body", 3, 4, 3), n, 0.5))


def with_tables(options: Options, articles: DataFrame) -> Options:
    """The options with the tables of F5 to F7 mined from the articles, where the chain has these filters and no tables."""
    p, spark = options.pipeline, articles.sparkSession
    if "F5" in p.filters and p.edges is None:
        p = replace(p, edges=entity_edges(articles))
    if {"F6", "F7"} & set(p.filters) and p.synonyms is None:
        p = replace(p, synonyms=synonyms(spark, articles))
    return replace(options, pipeline=p)


def written_index(articles: DataFrame, options: Options) -> Index:
    """The articles' index as one segment in the shared folder: every step of a plan reads it, none builds it again."""
    path = scratch_folder(articles.sparkSession, "index")
    write_segment(build_index(articles, with_tables(options, articles).pipeline), path)
    return read_segments(articles.sparkSession, [path])


def pair_scores(pairs: DataFrame, articles: DataFrame, options: Options | None = None, index: Index | None = None) -> DataFrame:
    """(param, value_raw, article_id, matcher, score): hits of both matchers for every distinct pair.

    Windows, spans, types beside them and comparisons depend on the name alone, so they are found once a distinct name;
    values enter with an equi join on distinct pairs. The proximity matcher asks for the generic type of the value near the
    name: without F2 the index holds none, and no typed value matches.
    """
    options = options or Options()
    camel, stem = "F1" in options.pipeline.filters, "F8" in options.pipeline.filters
    index = index or written_index(articles, options)
    names = query.name_queries(pairs, camel, stem).withColumnRenamed("param", "query")
    asked = query.analyze_queries(pairs, camel)
    hits = match.proximity_match(names, index, options.distance, laplace=options.laplace)
    hits = hits.where(F.col("m") >= (options.least_share * F.col("n") if options.fuzzing else F.col("n")))
    found = {}
    if options.exact:
        term = stem_udf(F.lower("value_raw")) if stem else F.lower("value_raw")
        found["exact"] = match.value_match(asked.withColumn("value_term", term), index, hits.join(names.select("query", "terms"), "query"))
    if options.proximity:
        constraints = match.extract_constraints(match.with_hints(hits, index, options.distance), forward_stream(articles))
        found["proximity"] = match.constraint_match(asked.select("param", "value_raw", "value", "hint"), constraints)
    return rank.run_matchers(found)


def learned_kinds(articles: DataFrame, labelled: DataFrame) -> DataFrame:
    """(article_id, label): the class of every article by a classifier of titles that learned from (article_id, label) of some."""
    rows = learn.title_features(articles.select("article_id", "title"))
    known = rows.join(labelled.select("article_id", "label"), "article_id").select("article_id", "idx", "label").orderBy("article_id")
    model = learn.SgdClassifier().fit([(r.idx, r.label) for r in known.collect()])  # labelled by hand, hence few
    return learn.predict(rows, model, "article_id").select("article_id", F.col("predicted").alias("label"))


def diagnose(settings: DataFrame, articles: DataFrame, k: int = 3, options: Options | None = None, kinds: DataFrame | None = None, per: str = "snapshot", index: Index | None = None) -> DataFrame:
    """The k best articles of every snapshot, or of every distinct pair.

    With `kinds` (article_id, label), as learned_kinds gives, articles that solve no problem leave the ranking before the k
    best are taken.
    """
    options = options or Options()
    hits = pair_scores(settings.select("param", "value_raw").distinct(), articles, options, index)
    scored = rank.aggregate_matchers(hits, {"exact": options.weights[0], "proximity": options.weights[1]})
    if kinds is not None:
        scored = rank.filter_relevant(scored, kinds)
    if per == "snapshot":
        return rank.top_k(rank.aggregate_snapshot(settings, scored), k, ["snapshot_id"])
    return rank.top_k(scored, k, ["param", "value_raw"])
