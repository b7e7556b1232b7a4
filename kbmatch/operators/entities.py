"""Named entities and abbreviations mined from the corpus."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import scores
from ..functions.tokens import ngrams, tokens


def mine_phrases(articles: DataFrame, id_col: str, text_col: str, n_max: int = 4, min_cf: int = 5, min_df: int = 3) -> DataFrame:
    """Phrases of 2 to n_max words with cf and df; a floor on df keeps out one document's repetitions."""
    words = articles.select(F.col(id_col).alias("id"), tokens(F.lower(F.col(text_col))).alias("w"))
    grams = words.select("id", F.explode(F.flatten(F.array(*[ngrams(F.col("w"), n) for n in range(2, n_max + 1)]))).alias("phrase"))
    per_document = grams.groupBy("phrase", "id").agg(F.count(F.lit(1)).alias("tf"))
    return per_document.groupBy("phrase").agg(F.sum("tf").alias("cf"), F.count(F.lit(1)).alias("df")).where((F.col("cf") >= min_cf) & (F.col("df") >= min_df))


def ridf(phrases: DataFrame, n_docs: DataFrame, least: float | None = None) -> DataFrame:
    """Residual idf of each phrase; n_docs is one row (n_docs)."""
    out = phrases.crossJoin(F.broadcast(n_docs)).withColumn("ridf", scores.ridf(F.col("df"), F.col("cf"), F.col("n_docs"))).drop("n_docs")
    return out if least is None else out.where(F.col("ridf") >= least)


def ne_graph(phrases: DataFrame) -> DataFrame:
    """Edges (src, dst) between consecutive words of the phrases."""
    words = F.split("phrase", " ")
    return phrases.select(F.explode(F.zip_with(F.slice(words, 1, F.greatest(F.size(words) - 1, F.lit(0))), F.slice(words, 2, F.size(words)), lambda a, b: F.struct(a.alias("src"), b.alias("dst")))).alias("e")).select("e.src", "e.dst").where("src is not null and dst is not null").distinct()


def mine_abbreviations(articles: DataFrame, text_col: str) -> DataFrame:
    """F6d: (term, synonym, origin) from "long form (SHORT)", where the initials of the last words spell the short form."""
    pattern = r"((?:[\p{L}]+ ){2,6})\(([A-Z]{2,6})\)"
    found = articles.select(F.regexp_extract_all(F.col(text_col), F.lit(pattern), F.lit(1)).alias("l"), F.regexp_extract_all(F.col(text_col), F.lit(pattern), F.lit(2)).alias("s"))
    pairs = found.select(F.explode(F.arrays_zip("l", "s")).alias("p")).select(F.split(F.trim("p.l"), " ").alias("w"), F.col("p.s").alias("short"))
    last = pairs.where(F.size("w") >= F.length("short")).select("short", F.slice("w", F.size("w") - F.length("short") + 1, F.length("short")).alias("w"))
    spelled = last.where(F.upper(F.array_join(F.transform("w", lambda x: F.substring(x, 1, 1)), "")) == F.col("short"))
    long = F.lower(F.array_join("w", " "))
    both = F.array(F.struct(F.lower("short").alias("term"), long.alias("synonym")), F.struct(long.alias("term"), F.lower("short").alias("synonym")))
    return spelled.select(F.explode(both).alias("x")).select("x.term", "x.synonym", F.lit("corpus").alias("origin")).distinct()


def collocation_profile(rows: DataFrame, pairs: DataFrame, id_col: str = "article_id", most: int = 50) -> DataFrame:
    """(src, dst, distance, n) of two words' places in one document, at most `most` apart.

    `rows` has (id, pos, term), `pairs` (src, dst). Places meet by document and pair, so only listed pairs are formed.
    """
    a = rows.join(pairs, rows.term == pairs.src).select(id_col, "src", "dst", F.col("pos").alias("p"))
    b = rows.join(pairs, rows.term == pairs.dst).select(id_col, "src", "dst", F.col("pos").alias("q"))
    near = a.join(b, [id_col, "src", "dst"]).where((F.abs(F.col("q") - F.col("p")) <= most) & (F.col("src") != F.col("dst")))
    return near.groupBy("src", "dst", (F.col("q") - F.col("p")).alias("distance")).agg(F.count(F.lit(1)).alias("n"))


def suggest_distance(profile: DataFrame, coverage: float = 0.9) -> DataFrame:
    """One row: the least distance that holds `coverage` of all pairs, with their mean and deviation."""
    by_distance = profile.groupBy(F.abs("distance").alias("distance")).agg(F.sum("n").alias("n"))
    reached = F.sum("n").over(Window.orderBy("distance")) / F.sum("n").over(Window.partitionBy())
    shares = by_distance.withColumn("share", reached)
    mean = F.sum(F.col("distance") * F.col("n")) / F.sum("n")
    spread = F.sqrt(F.greatest(F.sum(F.col("distance") * F.col("distance") * F.col("n")) / F.sum("n") - mean * mean, F.lit(0.0)))
    return shares.agg(F.min(F.when(F.col("share") >= coverage, F.col("distance"))).alias("distance"), F.round(mean, 6).alias("mean"), F.round(spread, 6).alias("sd"), F.sum("n").alias("pairs"))
