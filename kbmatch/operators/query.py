"""Snapshots to pair queries, query analysis and fuzzing."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import tokens as T
from ..functions.lexicon import STOP_WORDS
from ..functions.porter import stem_udf
from ..functions.values import parse_value


def snapshot_pairs(snapshots: DataFrame, form: str, raw: str = "raw", keys: tuple[str, ...] = ("snapshot_id",)) -> DataFrame:
    """(keys, param, value_raw) from files of one form: key=value, key: value, json, nested_json, xml, csv, ini."""
    text = F.col(raw)
    if form in ("key=value", "key: value"):
        pairs = F.str_to_map(text, F.lit("\n"), F.lit("=" if form == "key=value" else ": "))
    elif form == "json":
        pairs = F.from_json(text, "map<string,string>")
    elif form == "nested_json":
        inner = F.map_values(F.from_json(text, "map<string,map<string,string>>"))
        pairs = F.map_from_entries(F.flatten(F.transform(inner, F.map_entries)))
    elif form == "xml":
        pairs = F.map_from_arrays(F.xpath(text, F.lit("//setting/@name")), F.xpath(text, F.lit("//setting/@value")))
    elif form == "csv":
        rows = F.filter(F.split(text, "\n"), lambda r: (r != "") & (r != "name,value"))
        pairs = F.map_from_entries(F.transform(rows, lambda r: F.struct(F.substring_index(r, ",", 1), F.substring_index(r, ",", -1))))
    elif form == "ini":
        rows = F.filter(F.split(text, "\n"), lambda r: r.contains("=") & ~r.startswith(";"))
        pairs = F.map_from_entries(F.transform(rows, lambda r: F.struct(F.trim(F.substring_index(r, "=", 1)), F.trim(F.substring_index(r, "=", -1)))))
    else:
        raise ValueError(f"no such form: {form}")
    return snapshots.select(*keys, F.explode(pairs).alias("param", "value_raw"))


def query_terms(param: Column, use_camel: bool = True, stop: list[str] = STOP_WORDS) -> Column:
    """The words of a parameter's name, lower case, without stop words."""
    parts = T.camel_parts(param) if use_camel else T.tokens(param)
    return F.array_distinct(F.filter(F.transform(parts, F.lower), lambda w: ~w.isin(*stop)))


def analyze_queries(pairs: DataFrame, use_camel: bool = True) -> DataFrame:
    """Distinct (param, value_raw) with terms, the value's generic type and the value itself, kept apart."""
    distinct = pairs.select("param", "value_raw").distinct()
    value = parse_value(F.col("value_raw"))
    hint = F.element_at(F.create_map(*[F.lit(x) for x in ("numeric", "NUMERIC", "float", "FLOAT", "boolean", "BOOLEAN", "version", "VERSION")]), F.col("value.kind"))
    return distinct.select("param", "value_raw", query_terms(F.col("param"), use_camel).alias("terms"), value.alias("value")).withColumn("hint", hint)


def name_queries(pairs: DataFrame, use_camel: bool = True, stem: bool = False) -> DataFrame:
    """Distinct names with their terms: everything up to the truth of a comparison depends on these alone."""
    names = pairs.select("param").distinct().select("param", query_terms(F.col("param"), use_camel).alias("terms"))
    if stem:
        words = names.select("param", F.posexplode("terms").alias("i", "term")).withColumn("term", stem_udf("term"))
        names = words.groupBy("param").agg(F.transform(F.array_sort(F.collect_list(F.struct("i", "term"))), lambda x: x["term"]).alias("terms"))
    return names.withColumn("n", F.size("terms"))


def fuzz_powerset(queries: DataFrame, most: int = 8) -> DataFrame:
    """Every non-empty subset of a query's terms, by bit mask; queries of more than `most` terms raise.

    The literal form, for checks and sizes (A15). Scoring uses the closed form of M15b and builds no subsets.
    """
    terms = F.when(F.size("terms") <= most, F.col("terms")).otherwise(F.raise_error(F.lit("too many terms for a powerset")).cast("array<string>"))
    masks = F.sequence(F.lit(1), F.expr("shiftleft(1, size(terms)) - 1"))
    chosen = queries.withColumn("terms", terms).withColumn("mask", F.explode(masks))
    return chosen.withColumn("subset", F.filter("terms", lambda t, i: F.call_function("shiftright", F.col("mask"), i).bitwiseAND(1) == 1))


def expand_query(queries: DataFrame, dictionary: DataFrame) -> DataFrame:
    """A variant of each query for each synonym of each of its terms, besides the query itself."""
    rows = queries.select("param", "terms", F.posexplode("terms").alias("i", "term")).join(dictionary.select("term", "synonym"), "term")
    swapped = rows.select("param", F.transform("terms", lambda t, j: F.when(j == F.col("i"), F.col("synonym")).otherwise(t)).alias("terms"), F.lit(1).alias("variant"))
    return queries.select("param", "terms", F.lit(0).alias("variant")).unionByName(swapped)
