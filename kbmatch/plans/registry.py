"""Queries by name, each with its DuckDB SQL where there is one."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.tokens import TOKEN, tokens
from . import fixtures as fx

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(oracle: str | None = None, name: str | None = None):
    """Register a function (spark, sf_dir) under its name."""

    def keep(f):
        QUERIES[name or f.__name__] = f
        if oracle:
            ORACLES[name or f.__name__] = fx.duck_sql(oracle)
        return f

    return keep


def both(name: str, text: str, duck: str | None = None) -> None:
    """Register SQL text that both engines run; `duck` where the dialects differ."""
    QUERIES[name] = lambda spark, d: fx.spark_sql(spark, d, text)
    ORACLES[name] = fx.duck_sql(duck or text)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def token_rows(spark: SparkSession, sf_dir: str, name: str = "documents", key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, pos, term) of all lower-case tokens."""
    words = table(spark, sf_dir, name).select(key, F.posexplode(tokens(F.lower(F.col(text)))).alias("pos", "term"))
    return words.withColumn("pos", F.col("pos") + 1)


def duck_tokens(name: str = "documents", key: str = "doc_id", text: str = "text") -> str:
    """The same in DuckDB."""
    return f"(SELECT {key}, unnest(range(1, len(w) + 1)) AS pos, unnest(w) AS term FROM (SELECT {key}, regexp_extract_all(lower({text}), '{TOKEN}') AS w FROM {name}))"
