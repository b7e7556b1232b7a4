"""Baselines that the engine is compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.values import eval_comparison, parse_value
from . import match
from .index import Index


def rule_engine(settings: DataFrame, rules: DataFrame) -> DataFrame:
    """B1: rules that fire on settings: a join on the name, the truth test as its condition."""
    typed = settings.withColumn("value", parse_value(F.col("value_raw")))
    limits = rules.select("param", "rule_id", "article_id", "slot", "query_class", "op", parse_value(F.col("threshold").cast("string")).alias("limit"))
    return typed.join(limits, "param").where(F.coalesce(eval_comparison(F.col("op"), F.col("value"), F.col("limit")), F.lit(False))).drop("value", "limit")


def restricted_rules(rules: DataFrame, share: float = 0.02) -> DataFrame:
    """B2: a hash-chosen part of the rules."""
    return rules.where(F.conv(F.substring(F.md5(F.col("rule_id").cast("string")), 1, 8), 16, 10).cast("double") < share * 2**32)


def panel_split(cases: DataFrame, panels: int = 4, size: int = 30, key: str = "case_id") -> DataFrame:
    """Panels of so many cases each, chosen in MD5 order."""
    first = cases.orderBy(F.md5(F.col(key).cast("string")), key).limit(panels * size)
    return first.withColumn("panel", F.pmod(F.conv(F.substring(F.md5(F.col(key).cast("string")), 9, 6), 16, 10).cast("long"), F.lit(panels)).cast("int"))


def keyword_tfidf(queries: DataFrame, index: Index) -> DataFrame:
    """Bag of words, tf-idf, any term."""
    return match.exact_match(queries, index, "any_term")


def bm25(queries: DataFrame, index: Index, k1: float = 1.2, b: float = 0.75) -> DataFrame:
    """The published ranking function with its usual constants."""
    hits = match.term_hits(queries, index).join(index.dictionary.select("term", "df"), "term").join(index.docs, "article_id").crossJoin(F.broadcast(index.stats))
    weight = F.log(F.lit(1.0) + (F.col("n_docs") - F.col("df") + 0.5) / (F.col("df") + 0.5))
    part = weight * F.col("tf") * (k1 + 1) / (F.col("tf") + k1 * (1 - b + b * F.col("length") / F.col("avg_len")))
    return hits.groupBy("query", "article_id").agg(F.sum(part).alias("score"))


def enumerate_values(rules: DataFrame, low: int, high: int) -> DataFrame:
    """Every satisfying whole number written out: (article_id, param, value); the index blows up by the range."""
    v = F.explode(F.sequence(F.lit(low), F.lit(high)))
    rows = rules.where("slot < 6").select("article_id", "param", "op", "threshold", v.alias("value"))
    return rows.where(F.when(F.col("op") == "<", F.col("value") < F.col("threshold")).when(F.col("op") == "<=", F.col("value") <= F.col("threshold")).when(F.col("op") == ">", F.col("value") > F.col("threshold")).when(F.col("op") == ">=", F.col("value") >= F.col("threshold")).otherwise(F.col("value") == F.col("threshold"))).select("article_id", "param", "value")


def ml_learners(df: DataFrame, k: int = 3) -> DataFrame:
    """Counts by fold of Spark ML's learners on hashed titles; df has (label, title, fold). Folds are fitted a few at a time."""
    from concurrent.futures import ThreadPoolExecutor

    from pyspark.ml import Pipeline
    from pyspark.ml.classification import DecisionTreeClassifier, GBTClassifier, LinearSVC, LogisticRegression, NaiveBayes, RandomForestClassifier
    from pyspark.ml.feature import HashingTF, StopWordsRemover, Tokenizer

    learners = {"logistic": LogisticRegression(maxIter=15), "bayes": NaiveBayes(), "svc": LinearSVC(maxIter=15), "tree": DecisionTreeClassifier(maxDepth=4), "forest": RandomForestClassifier(numTrees=10, maxDepth=4, seed=1), "boosted trees": GBTClassifier(maxIter=4, maxDepth=3, seed=1)}
    front = [Tokenizer(inputCol="title", outputCol="w"), StopWordsRemover(inputCol="w", outputCol="v"), HashingTF(inputCol="v", outputCol="features", numFeatures=512)]

    def one(task: tuple[str, int]) -> tuple:
        name, fold = task
        train, test = df.where(F.col("fold") % k != fold), df.where(F.col("fold") % k == fold)
        got = Pipeline(stages=[*front, learners[name].copy()]).fit(train).transform(test)
        yes, true = F.col("prediction") == 1, F.col("label") == 1
        r = got.agg(F.count_if(yes & true).alias("tp"), F.count_if(yes & ~true).alias("fp"), F.count_if(~yes & true).alias("fn")).first()
        return name, fold, r.tp, r.fp, r.fn

    with ThreadPoolExecutor(4) as pool:
        rows = list(pool.map(one, [(name, fold) for name in learners for fold in range(k)]))
    return df.sparkSession.createDataFrame(rows, "learner string, fold int, tp long, fp long, fn long")
