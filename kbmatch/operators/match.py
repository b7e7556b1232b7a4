"""Matchers: exact with fuzzing, phrase, proximity, and comparisons read from prose."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import scores, values
from .index import Index

#: Words between the first and the last matched position; words read to the left of a span; to its right.
DISTANCE, LEAD, TAIL = 15, 6, 8


def term_hits(queries: DataFrame, index: Index, with_positions: bool = False) -> DataFrame:
    """Postings of the queries' terms: (key columns of queries, n, term, rank, article_id, tf, idf[, positions]).

    Queries have (query, terms). The join is on the term; the postings' positions are read only if asked for.
    """
    words = queries.select("query", F.size("terms").alias("n"), F.posexplode("terms").alias("rank", "term"))
    post = index.postings if with_positions else index.postings.drop("positions")
    return post.join(words, "term").join(index.dictionary.select("term", "idf"), "term")


def exact_match(queries: DataFrame, index: Index, mode: str = "all_terms", combine: str = "max") -> DataFrame:
    """(query, article_id, m, n, score) without building subsets.

    `all_terms` with fuzzing: a subset hits where all its terms stand, so the best subset for an article is all that it
    holds: 1/(1+n-m) x sum tf idf^2; the sum over all subsets has binomial weights. `any_term`: the whole query
    dominates: m/n x sum. `strict`: all n terms are required.
    """
    hits = term_hits(queries, index).groupBy("query", "article_id").agg(F.first("n").alias("n"), F.count(F.lit(1)).alias("m"), F.sum(F.col("tf") * F.col("idf") * F.col("idf")).alias("w"))
    if mode == "strict":
        return hits.where("m = n").select("query", "article_id", "m", "n", scores.eq1(F.lit(1.0), F.lit(1.0), F.col("w")).alias("score"))
    if mode == "any_term":
        return hits.select("query", "article_id", "m", "n", scores.eq1(F.col("m") / F.col("n"), F.lit(1.0), F.col("w")).alias("score"))
    best = scores.eq1(F.lit(1.0), scores.fuzz_exact(F.col("n"), F.col("m")), F.col("w"))
    choose = lambda a, b: F.factorial(a) / (F.factorial(b) * F.factorial(a - b))
    every = F.col("w") * F.aggregate(F.sequence(F.lit(1), F.col("m").cast("int")), F.lit(0.0), lambda acc, s: acc + choose(F.col("m").cast("int") - 1, s - 1) / (F.lit(1.0) + F.col("n") - s))
    return hits.select("query", "article_id", "m", "n", (best if combine == "max" else every).alias("score"))


def phrase_match(queries: DataFrame, index: Index) -> DataFrame:
    """Articles where the terms follow one another; (query, article_id, starts)."""
    hits = term_hits(queries, index, True).select("query", "n", "article_id", F.transform("positions", lambda p: p - F.col("rank")).alias("p"))
    starts = hits.select("query", "n", "article_id", F.explode("p").alias("start")).groupBy("query", "n", "article_id", "start").agg(F.count(F.lit(1)).alias("m")).where("m = n")
    return starts.groupBy("query", "article_id").agg(F.count(F.lit(1)).alias("starts"))


def value_match(pairs: DataFrame, index: Index, windows: DataFrame, reach: int = TAIL) -> DataFrame:
    """Exact match of (param, value_raw, value_term): (param, value_raw, article_id, m, n, score).

    `windows` are the names' places (query = param, article_id, n, m, lo, hi), found once a distinct name. The value must
    stand between a place's first word and `reach` words after its last one. It is looked up by article and term, so a
    value that stands in many articles meets only those that hold the name. With the value always kept, fuzzing ranges
    over the name's terms that the place holds.
    """
    words = term_hits(windows.select("query", "terms").distinct(), index).groupBy("query", "article_id").agg(F.sum(F.col("tf") * F.col("idf") * F.col("idf")).alias("w"))
    places = windows.join(words, ["query", "article_id"]).withColumnRenamed("query", "param").select("param", "article_id", "n", "m", "lo", "hi", "w")
    values = index.postings.join(pairs.select(F.col("value_term").alias("term")).distinct(), "term").join(index.dictionary.select("term", "idf"), "term")
    values = values.select(F.col("term").alias("value_term"), "article_id", "positions", (F.col("tf") * F.col("idf") * F.col("idf")).alias("v"))
    near = places.join(pairs.select("param", "value_raw", "value_term"), "param").join(values, ["value_term", "article_id"])
    near = near.where(F.exists("positions", lambda p: (p >= F.col("lo")) & (p <= F.col("hi") + reach)))
    score = scores.eq1(F.lit(1.0), scores.fuzz_exact(F.col("n"), F.col("m")), F.col("w") + F.col("v"))
    return near.select("param", "value_raw", "article_id", (F.col("m") + 1).alias("m"), (F.col("n") + 1).alias("n"), score.alias("score"))


#: What the generic type of a setting's value may meet in a text; a truth value may be written as 1 or 0.
TYPE_FAMILY = {"NUMERIC": ("NUMERIC", "FLOAT"), "FLOAT": ("NUMERIC", "FLOAT"), "BOOLEAN": ("BOOLEAN", "NUMERIC"), "VERSION": ("VERSION",)}


def with_hints(hits: DataFrame, index: Index, reach: int = DISTANCE) -> DataFrame:
    """F2 in the query: adds `hints`, the generic types that the index holds within `reach` words of each hit.

    The generic token is part of the query, but is no term to look up: it stands in nearly every article. It is
    looked for beside the hits of the name, by article.
    """
    types = sorted({t for f in TYPE_FAMILY.values() for t in f})
    typed = index.postings.where(F.col("term").isin(types)).groupBy("article_id").agg(F.collect_list(F.struct("term", "positions")).alias("typed"))
    near = F.filter("typed", lambda t: F.exists(t["positions"], lambda p: (p >= F.col("lo") - reach) & (p <= F.col("hi") + reach)))
    found = F.coalesce(F.transform(near, lambda t: t["term"]), F.array().cast("array<string>"))
    return hits.join(typed, "article_id", "left").withColumn("hints", found).drop("typed")


def meets_hint(hint: Column, hints: Column) -> Column:
    """Whether a value's generic type may meet one of the types beside a hit; a value without a type asks for none."""
    family = F.element_at(F.create_map(*[x for k, v in TYPE_FAMILY.items() for x in (F.lit(k), F.array(*[F.lit(t) for t in v]))]), hint)
    return hint.isNull() | F.coalesce(F.arrays_overlap(family, hints), F.lit(False))


def _window(inside: Column) -> Column:
    """The window that begins at its first hit, of an array of (pos, rank, idf) in order of place: each term at its first position."""
    firsts = F.filter(inside, lambda h, i: ~F.exists(F.slice(inside, 1, i), lambda g: g["rank"] == h["rank"]))
    by_rank = F.array_sort(F.transform(firsts, lambda h: F.struct(h["rank"].alias("rank"), h["pos"].alias("pos"), h["idf"].alias("idf"))))
    positions = F.transform(by_rank, lambda h: h["pos"])
    return F.struct(
        F.size(firsts).alias("m"), (-scores.moves(positions)).alias("d2"), (-inside[0]["pos"]).alias("lo"), F.array_max(positions).alias("hi"),
        F.aggregate(by_rank, F.lit(0.0), lambda a, h: a + h["idf"]).alias("sum_idf"), F.aggregate(by_rank, F.lit(0.0), lambda a, h: a + h["idf"] * h["idf"]).alias("sum_idf2"),
    )


def proximity_match(queries: DataFrame, index: Index, distance: int = DISTANCE, least: int = 2, laplace: bool = False, coverage: str = "window") -> DataFrame:
    """(query, article_id, n, m, lo, hi, d1, d2, score) of the best window within the distance.

    Every hit is tried as the left end; its window is a range frame over the article's sorted hits, so a long article
    costs its hits times a window's, not their square. The best one has most terms, then fewest moves, then comes
    first. `least` terms must be in the window, one term can't be near another.
    """
    hits = term_hits(queries, index, True).select("query", "n", "article_id", "rank", "idf", F.explode("positions").alias("pos"))
    per_article = Window.partitionBy("query", "article_id")
    ahead = per_article.orderBy("pos").rangeBetween(0, distance)
    framed = hits.select("query", "n", "article_id", F.array_sort(F.collect_list(F.struct("pos", "rank", "idf")).over(ahead)).alias("inside"), F.col("rank"))
    framed = framed.where((F.size("inside") >= least) | (F.col("n") < least))
    best = framed.withColumn("w", _window(F.col("inside"))).groupBy("query", "article_id").agg(F.first("n").alias("n"), F.max("w").alias("w"))
    best = best.where((F.col("w.m") >= least) | (F.col("n") < least))
    if coverage == "window":
        covered = F.col("w.m") / F.col("n")
    else:
        best = best.join(hits.groupBy("query", "article_id").agg(F.count_distinct("rank").alias("in_doc")), ["query", "article_id"])
        covered = F.col("in_doc") / F.col("n")
    d1, d2 = F.col("n") - F.col("w.m"), -F.col("w.d2")
    scored = best.join(index.docs, "article_id").crossJoin(F.broadcast(index.stats))
    score = scores.eq3(covered, scores.fuzz_proximity(d1, d2, laplace), F.col("w.sum_idf"), F.col("w.sum_idf2"), F.col("length"), F.col("avg_len"))
    return scored.select("query", "article_id", "n", F.col("w.m").alias("m"), (-F.col("w.lo")).alias("lo"), F.col("w.hi").alias("hi"), d1.alias("d1"), d2.alias("d2"), score.alias("score"))


def span_text(hits: DataFrame, forward: DataFrame, lead: int = LEAD, tail: int = TAIL) -> DataFrame:
    """The words from `lead` before to `tail` after each hit, read back from the forward stream."""
    first = F.greatest(F.col("lo") - lead, F.lit(1))
    return hits.join(forward, "article_id").withColumn("span", F.array_join(F.slice("words", first, F.col("hi") + tail - first + 1), " ")).withColumn("after", F.get("words", F.col("hi"))).drop("words")


def extract_constraints(hits: DataFrame, forward: DataFrame, lead: int = LEAD, tail: int = TAIL) -> DataFrame:
    """(query, article_id, score, ops): comparisons in each hit's span.

    Where the span compares nothing but a value follows the name, the value is meant to be equal.
    """
    spans = span_text(hits, forward, lead, tail)
    found = values.comparisons(F.col("span"))
    beside = F.when(F.col("after").rlike(r"^(?:[0-9][0-9.,]*|true|false)$"), F.array(F.struct(F.lit("=").alias("op"), F.col("after").alias("value"))))
    return spans.withColumn("ops", F.when(F.size(found) > 0, found).otherwise(F.coalesce(beside, found)))


def constraint_match(pairs: DataFrame, constraints: DataFrame, keywords: bool = False) -> DataFrame:
    """(param, value_raw, article_id, score) of pairs for which a comparison in the text is true.

    `pairs` has (param, value_raw, value[, hint]), `constraints` has query = param [and hints]. With both, the value's
    generic type must stand beside the hit. With `keywords`, spans that compare nothing pass as well.
    """
    joined = pairs.join(constraints.withColumnRenamed("query", "param"), "param")
    if "hint" in pairs.columns and "hints" in constraints.columns:
        joined = joined.where(meets_hint(F.col("hint"), F.col("hints")))
    left = F.col("value")
    true = F.exists("ops", lambda o: F.coalesce(values.eval_comparison(o["op"], left, values.parse_value(o["value"])), F.lit(False)))
    return joined.where(true | ((F.size("ops") == 0) & F.lit(keywords))).select("param", "value_raw", "article_id", "score")
