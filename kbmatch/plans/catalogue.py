"""Operators, sources and functions that users of the methods need, one query each."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import values
from ..functions.porter import stem_udf
from ..operators import entities, joins, learn, match, rank
from ..operators import query as Q
from ..operators.index import build_index
from ..sources import articles as sources
from ..sources import ini
from ..sources.sinks import scratch_folder
from . import fixtures as fx
from . import oracle
from .methods import _EDGES, _INDEXED, PLAIN, _edge_rows, _hits, labelled_titles
from .registry import both, duck_tokens, query, table, token_rows

# --- sources and sinks -----------------------------------------------------------------------------------------

both("scan_parquet", "SELECT doc_id, lang FROM {documents} WHERE lang = 'en'")
_KB = f"SELECT article_id, title, body FROM ({fx.ARTICLES}) a"


def _round_trip(spark, d, form: str):
    kb = fx.spark_sql(spark, d, _KB)
    path = f"{scratch_folder(spark, 'roundtrip')}/{form}"
    if form == "text":
        flat = kb.select(F.to_json(F.struct("article_id", "title", "body")).alias("value"))
        flat.write.mode("overwrite").text(path)
        return spark.read.text(path).select(F.from_json("value", kb.schema).alias("r")).select("r.*")
    if form == "csv":
        kb.write.mode("overwrite").option("quoteAll", True).option("escape", '"').option("ignoreLeadingWhiteSpace", False).option("ignoreTrailingWhiteSpace", False).csv(path)
        return spark.read.schema(kb.schema).option("multiLine", True).option("escape", '"').csv(path)
    if form == "json":
        kb.write.mode("overwrite").json(path)
        return spark.read.schema(kb.schema).json(path)
    kb.write.mode("overwrite").option("rowTag", "article").option("rootTag", "articles").xml(path)
    return spark.read.schema(kb.schema).option("rowTag", "article").option("ignoreSurroundingSpaces", False).xml(path)


for _form in ("text", "csv", "json", "xml"):
    query(_KB if _form != "xml" else None, f"roundtrip_{_form}")(lambda spark, d, form=_form: _round_trip(spark, d, form))


@query("SELECT count(*) AS files, sum(strlen(body)) AS bytes FROM (" + _KB + ") b")
def scan_binary(spark, d):
    """Whole files as binary: one article a file part, decoded again."""
    path = f"{scratch_folder(spark, 'binary')}/articles"
    fx.spark_sql(spark, d, _KB).select(F.col("body").alias("value")).write.mode("overwrite").option("lineSep", "\x1e").text(path)
    read = spark.read.format("binaryFile").load(path).select(F.explode(F.split(F.decode("content", "UTF-8"), "\x1e")).alias("body")).where("body <> ''")
    return read.agg(F.count(F.lit(1)).alias("files"), F.sum(F.octet_length("body")).alias("bytes"))


@query("SELECT CAST(p_partkey AS VARCHAR) AS machine, 'p_size' AS param, CAST(p_size AS VARCHAR) AS value_raw FROM part UNION ALL SELECT CAST(p_partkey AS VARCHAR), 'p_type', p_type FROM part")
def read_ini_snapshots(spark, d):
    """INI files of all machines, written by Spark, read through the custom source: each file is parsed where its text lies."""
    path = f"{scratch_folder(spark, 'ini')}/files"
    lines = F.format_string("[%d]\np_size = %d\np_type = %s", "p_partkey", "p_size", "p_type")
    table(spark, d, "part").select(lines.alias("value")).write.text(path)
    return ini.read(spark, path)


@query(f"SELECT term, count(DISTINCT doc_id) AS df, count(*) AS cf FROM {duck_tokens()} t GROUP BY term")
def write_postings(spark, d):
    """Postings written in sorted ranges of terms and read back."""
    path = f"{scratch_folder(spark, 'postings')}/p"
    post = token_rows(spark, d).groupBy("term", "doc_id").agg(F.count(F.lit(1)).alias("tf"))
    post.repartitionByRange("term").sortWithinPartitions("term", "doc_id").write.mode("overwrite").parquet(path)
    return spark.read.parquet(path).groupBy("term").agg(F.count(F.lit(1)).alias("df"), F.sum("tf").alias("cf"))


@query("SELECT doc_id, source FROM documents WHERE lang = 'de'")
def pruned_read(spark, d):
    """A partitioned table read for one partition only."""
    path = f"{scratch_folder(spark, 'pruned')}/p"
    table(spark, d, "documents").select("doc_id", "source", "lang").write.mode("overwrite").partitionBy("lang").parquet(path)
    return spark.read.parquet(path).where("lang = 'de'").select("doc_id", "source")


@query("SELECT CAST(r.article_id AS BIGINT) AS article_id, r.param FROM (" + fx.RULES + ") r")
def write_recommendations(spark, d):
    """JSON lines written and read back."""
    path = f"{scratch_folder(spark, 'recommendations')}/r"
    fx.rules(spark, d).select(F.to_json(F.struct("article_id", "param")).alias("value")).write.mode("overwrite").text(path)
    return spark.read.schema("article_id long, param string").json(path)


# --- projection and filters ------------------------------------------------------------------------------------

both("project_titles", "SELECT doc_id, trim(regexp_extract(text, '([^\\\\n]+)', 1)) AS title, length(text) AS chars FROM {documents}", "SELECT doc_id, trim(regexp_extract(text, '([^\\n]+)', 1)) AS title, length(text) AS chars FROM {documents}")
both("filter_mix", "SELECT p_partkey, p_name FROM {part} WHERE p_size BETWEEN 5 AND 20 AND p_type IN ('PROMO', 'LARGE') AND p_name LIKE '%ring' AND NOT (p_brand IS NOT DISTINCT FROM 'Brand#1')")

# --- joins -----------------------------------------------------------------------------------------------------

_POST = f"(SELECT term, doc_id, count(*) AS tf FROM {duck_tokens()} t GROUP BY term, doc_id)"
_ASKED = f"(SELECT DISTINCT term FROM {duck_tokens('benchmark', 'item_id')} b)"


def _postings(spark, d):
    return token_rows(spark, d).groupBy("term", "doc_id").agg(F.count(F.lit(1)).alias("tf"))


@query(f"SELECT p.term, p.doc_id, p.tf FROM {_POST} p JOIN {_ASKED} q USING (term)")
def join_terms(spark, d):
    """Postings of asked terms; Spark broadcasts the terms while they are few."""
    asked = token_rows(spark, d, "benchmark", "item_id").select("term").distinct()
    return _postings(spark, d).join(asked, "term")


@query("SELECT d.doc_id, d.lang, l.quality FROM documents d JOIN labels l USING (doc_id)")
def join_forward(spark, d):
    """Sort-merge join by document."""
    return table(spark, d, "documents").select("doc_id", "lang").join(table(spark, d, "labels").hint("merge").select("doc_id", "quality"), "doc_id")


@query(f"SELECT p.doc_id, count(*) AS terms, max(n.length) AS length FROM {_POST} p JOIN (SELECT doc_id, count(*) AS length FROM {duck_tokens()} t GROUP BY doc_id) n USING (doc_id) GROUP BY p.doc_id")
def join_stats(spark, d):
    """Hits with their document's length by a shuffled hash join."""
    length = token_rows(spark, d).groupBy("doc_id").agg(F.count(F.lit(1)).alias("length"))
    return _postings(spark, d).join(length.hint("shuffle_hash"), "doc_id").groupBy("doc_id").agg(F.count(F.lit(1)).alias("terms"), F.max("length").alias("length"))


both("join_rules", f"SELECT rule_id, count(*) AS firings, count(DISTINCT snapshot_id) AS snapshots FROM ({fx.TRUTH}) t GROUP BY rule_id")
both("join_theta", "SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM {nation} a JOIN {nation} b ON a.n_regionkey < b.n_regionkey AND a.n_nationkey > b.n_nationkey")


@query("SELECT l.l_orderkey, l.l_linenumber, count(*) AS hits FROM lineitem l JOIN (SELECT min(p_size) AS lo, min(p_size) + 2 AS hi, p_brand FROM part GROUP BY p_brand) p ON l.l_quantity BETWEEN p.lo AND p.hi GROUP BY ALL")
def join_range(spark, d):
    """Range join over buckets of the value axis."""
    ranges = table(spark, d, "part").groupBy("p_brand").agg(F.min("p_size").alias("lo")).withColumn("hi", F.col("lo") + 2)
    found = joins.range_join(table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_quantity"), ranges, "l_quantity", "lo", "hi", 5)
    return found.groupBy("l_orderkey", "l_linenumber").agg(F.count(F.lit(1)).alias("hits"))


both("join_interval", "SELECT e.event_id, count(*) AS near FROM {events} e JOIN {events} x ON e.user_id = x.user_id AND x.ts BETWEEN e.ts - INTERVAL 1 HOUR AND e.ts WHERE e.event_type = 'error' GROUP BY e.event_id")


@query("SELECT e.event_id, s.value FROM (SELECT * FROM events WHERE event_type = 'error') e ASOF LEFT JOIN (SELECT user_id, ts, value FROM events WHERE event_type = 'view') s ON e.user_id = s.user_id AND s.ts <= e.ts")
def join_asof(spark, d):
    """The newest view of the user at or before each error."""
    e = table(spark, d, "events")
    return joins.asof_join(e.where("event_type = 'error'").select("user_id", "ts", "event_id"), e.where("event_type = 'view'").select("user_id", "ts", "value"), "user_id", "ts", "value").select("event_id", "value")


_HITS = f"({fx.TRUTH})"
both("settings_matched", f"SELECT o_orderkey FROM {{orders}} o WHERE EXISTS (SELECT 1 FROM {_HITS} t WHERE t.snapshot_id = o.o_orderkey)")
both("settings_unmatched", f"SELECT o_orderkey FROM {{orders}} o WHERE NOT EXISTS (SELECT 1 FROM {_HITS} t WHERE t.snapshot_id = o.o_orderkey)")
both("snapshots_all", f"SELECT o.o_orderkey, coalesce(h.n, 0) AS n FROM {{orders}} o FULL OUTER JOIN (SELECT snapshot_id, count(*) AS n FROM {_HITS} t GROUP BY snapshot_id) h ON h.snapshot_id = o.o_orderkey")


@query(f"SELECT src, dst, b.pos - a.pos AS distance, count(*) AS n FROM {_INDEXED} a JOIN {_EDGES} e ON a.term = e.src JOIN {_INDEXED} b ON b.term = e.dst AND a.article_id = b.article_id AND abs(b.pos - a.pos) <= 50 AND src <> dst GROUP BY ALL")
def cooccurrence(spark, d):
    """How far apart the consecutive words of all names stand in the articles."""
    return entities.collocation_profile(PLAIN.apply(fx.kb_articles(spark, d)), _edge_rows(spark, d)).select("src", "dst", F.col("distance").cast("long").alias("distance"), "n")


# --- aggregation -----------------------------------------------------------------------------------------------


@query(f"SELECT term, count(*) AS cf, count(DISTINCT doc_id) AS df FROM {duck_tokens()} t GROUP BY term")
def df_cf(spark, d):
    """Document and collection frequencies, two partial aggregations instead of a distinct expansion."""
    return _postings(spark, d).groupBy("term").agg(F.sum("tf").alias("cf"), F.count(F.lit(1)).alias("df"))


@query(f"SELECT doc_id, list(pos ORDER BY pos) AS positions FROM {duck_tokens()} t WHERE term = 'the' GROUP BY doc_id")
def positions_list(spark, d):
    return token_rows(spark, d).where("term = 'the'").groupBy("doc_id").agg(F.sort_array(F.collect_list("pos")).alias("positions"))


@query(f"SELECT count(*) AS tokens, count(DISTINCT term) AS terms, count(DISTINCT doc_id) AS docs FROM {duck_tokens()} t")
def distinct_terms(spark, d):
    return token_rows(spark, d).agg(F.count(F.lit(1)).alias("tokens"), F.count_distinct("term").alias("terms"), F.count_distinct("doc_id").alias("docs"))


both("confusion_counts", "SELECT count_if(quality = 1 AND toxic = 1) AS tp, count_if(quality = 0 AND toxic = 1) AS fn, count_if(quality = 1 AND toxic = 0) AS fp, bool_or(toxic = 1) AS any_toxic FROM {labels}")
both("latency_percentiles", "SELECT event_type, round(percentile(value, 0.5), 6) AS p50, round(percentile(value, 0.95), 6) AS p95 FROM {events} GROUP BY event_type", "SELECT event_type, round(quantile_cont(value, 0.5), 6) AS p50, round(quantile_cont(value, 0.95), 6) AS p95 FROM {events} GROUP BY event_type")


@query()
def latency_percentiles_approx(spark, d):
    """Sketched percentiles; tests hold them to the exact ones within a tolerance."""
    return table(spark, d, "events").groupBy("event_type").agg(F.percentile_approx("value", [0.5, 0.95], 10000).alias("p"))


both("cov_by_class", "SELECT event_type, round(stddev_samp(value) / avg(value), 6) AS cv, round(stddev_samp(value), 6) AS sd, max(value) AS worst FROM {events} GROUP BY event_type")
both("accuracy_sets", f"SELECT slot, query_class, count(*) AS n, CAST(grouping(slot) AS INT) AS g FROM {_HITS} t GROUP BY GROUPING SETS ((slot), (query_class), ())")
both("recs_cube", f"SELECT s_nationkey % 5 AS region, query_class, count(*) AS n FROM {_HITS} t JOIN {{supplier}} s ON s.s_suppkey = t.machine_id GROUP BY CUBE (s_nationkey % 5, query_class)")
both("accuracy_rollup", f"SELECT machine_id % 4 AS panel, query_class, count(*) AS n FROM {_HITS} t GROUP BY ROLLUP (machine_id % 4, query_class)")


@query(f"SELECT machine_id % 4 AS panel, count(*) FILTER (query_class = 'exact') AS \"exact\", count(*) FILTER (query_class = 'proximity') AS proximity, count(*) FILTER (query_class = 'constraint') AS \"constraint\" FROM {_HITS} t GROUP BY 1")
def accuracy_pivot(spark, d):
    got = fx.truth(spark, d).groupBy((F.col("machine_id") % 4).alias("panel")).pivot("query_class", ["exact", "proximity", "constraint"]).agg(F.count(F.lit(1)))
    return got.na.fill(0)


@query("SELECT p_partkey AS machine, 'p_brand' AS param, p_brand AS value_raw FROM part UNION ALL SELECT p_partkey, 'p_type', p_type FROM part UNION ALL SELECT p_partkey, 'p_size', CAST(p_size AS VARCHAR) FROM part")
def wide_to_pairs(spark, d):
    wide = table(spark, d, "part").select("p_partkey", "p_brand", "p_type", F.col("p_size").cast("string").alias("p_size"))
    return wide.unpivot("p_partkey", ["p_brand", "p_type", "p_size"], "param", "value_raw").withColumnRenamed("p_partkey", "machine")


# --- windows, sorting, sets ------------------------------------------------------------------------------------

both("next_token", "SELECT event_id, lead(event_type) OVER w AS nxt, lag(event_type) OVER w AS prv, first_value(event_id) OVER w AS fst FROM {events} WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
both("cumulative_recs", "SELECT o_orderdate, n, sum(n) OVER (ORDER BY o_orderdate ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS total, round(avg(n) OVER (ORDER BY o_orderdate ROWS BETWEEN 6 PRECEDING AND CURRENT ROW), 6) AS week FROM (SELECT o_orderdate, count(*) AS n FROM {orders} GROUP BY o_orderdate) o")


@query(f"SELECT doc_id, pos, count(*) OVER (PARTITION BY doc_id ORDER BY pos RANGE BETWEEN 15 PRECEDING AND 15 FOLLOWING) AS near FROM {duck_tokens()} t WHERE term = 'the'")
def window15_counts(spark, d):
    w = Window.partitionBy("doc_id").orderBy("pos").rangeBetween(-15, 15)
    return token_rows(spark, d).where("term = 'the'").select("doc_id", "pos", F.count(F.lit(1)).over(w).alias("near"))


@query(f"""SELECT doc_id, min(pos) AS start, count(*) AS words FROM (SELECT doc_id, pos, pos - row_number() OVER (PARTITION BY doc_id ORDER BY pos) AS island FROM {duck_tokens()} t WHERE term IN ('the', 'of', 'and', 'is', 'to', 'in', 'that', 'it')) i GROUP BY doc_id, island HAVING count(*) > 1""")
def ne_runs(spark, d):
    """Islands of consecutive listed words."""
    w = Window.partitionBy("doc_id").orderBy("pos")
    listed = token_rows(spark, d).where(F.col("term").isin("the", "of", "and", "is", "to", "in", "that", "it"))
    return listed.withColumn("island", F.col("pos") - F.row_number().over(w)).groupBy("doc_id", "island").agg(F.min("pos").alias("start"), F.count(F.lit(1)).alias("words")).where("words > 1").drop("island")


# --- hits of the matchers, ranked, listed, united and compared ---------------------------------------------------


def _scored(spark, d):
    return rank.aggregate_matchers(_hits(spark, d))


_PAIR = ["param", "value_raw"]


@query(oracle.MATCHED + "SELECT param, value_raw, arg_max(article_id, round(score, 9) - article_id / 1e12) AS best, arg_min(article_id, round(score, 9) + article_id / 1e12) AS least FROM scored GROUP BY ALL")
def best_article(spark, d):
    """The article of the largest and of the smallest score of every pair."""
    low = F.col("article_id") / 1e12
    return _scored(spark, d).groupBy(*_PAIR).agg(F.max_by("article_id", F.round("score", 9) - low).alias("best"), F.min_by("article_id", F.round("score", 9) + low).alias("least"))


@query(oracle.MATCHED + "SELECT param, string_agg(DISTINCT CAST(article_id AS VARCHAR), ',' ORDER BY CAST(article_id AS VARCHAR)) AS articles, list(DISTINCT article_id ORDER BY article_id) AS ids FROM scored GROUP BY param")
def article_lists(spark, d):
    """The articles that any value of a name meets, as text and as a list."""
    ids = _scored(spark, d).groupBy("param").agg(F.array_sort(F.collect_set("article_id")).alias("ids"))
    return ids.select("param", F.array_join(F.array_sort(F.transform("ids", lambda i: i.cast("string"))), ",").alias("articles"), "ids")


@query(oracle.MATCHED + "SELECT param, value_raw, article_id, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, round(percent_rank() OVER w, 6) AS pr, ntile(3) OVER w AS nt FROM scored WINDOW w AS (PARTITION BY param, value_raw ORDER BY round(score, 9) DESC, article_id)")
def rank_articles(spark, d):
    """All ways to number a pair's articles."""
    w = Window.partitionBy(*_PAIR).orderBy(F.desc(F.round("score", 9)), "article_id")
    return _scored(spark, d).select(*_PAIR, "article_id", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.ntile(3).over(w).alias("nt"))


@query(oracle.MATCHED + "SELECT param, value_raw, article_id, round(score, 6) AS score FROM (SELECT * FROM scored ORDER BY round(score, 9) DESC, article_id, param, value_raw LIMIT 20 OFFSET 5) t")
def top_articles(spark, d):
    """The best hits of all, but the first five."""
    return _scored(spark, d).orderBy(F.desc(F.round("score", 9)), "article_id", *_PAIR).offset(5).limit(20).withColumn("score", F.round("score", 6))


@query(oracle.MATCHED + f"SELECT param, value_raw, article_id, rank FROM {oracle.top('scored', 'param, value_raw', 3)} t")
def topk_per_query(spark, d):
    """The three best articles of every pair; the group limit runs before the shuffle."""
    return rank.top_k(_scored(spark, d), 3, _PAIR).select(*_PAIR, "article_id", "rank")


@query(oracle.MATCHED + "SELECT matcher, param, value_raw, article_id, round(score, 6) AS score FROM hits")
def all_matchers(spark, d):
    """The union of what the matchers find."""
    return _hits(spark, d).withColumn("score", F.round("score", 6)).select("matcher", *_PAIR, "article_id", "score")


_MATCHER = "SELECT param, value_raw, article_id FROM hits WHERE matcher = '{}'"


def _of(hits, matcher: str):
    return hits.where(F.col("matcher") == matcher).select(*_PAIR, "article_id")


@query(oracle.MATCHED + f"{_MATCHER.format('exact')} INTERSECT {_MATCHER.format('proximity')}")
def matcher_overlap(spark, d):
    """What both matchers find."""
    hits = _hits(spark, d)
    return _of(hits, "exact").intersect(_of(hits, "proximity"))


@query(oracle.MATCHED + f"{_MATCHER.format('proximity')} EXCEPT ALL {_MATCHER.format('exact')}")
def ablation_loss(spark, d):
    """What would be lost without the proximity matcher."""
    hits = _hits(spark, d)
    return _of(hits, "proximity").exceptAll(_of(hits, "exact"))


both("distinct_pairs", f"SELECT DISTINCT param, value_raw FROM ({fx.SETTINGS}) s")

# --- functions -------------------------------------------------------------------------------------------------

both(
    "str_funcs",
    "SELECT p_partkey, lower(p_type) AS low, regexp_replace(p_name, ' ', '_') AS joined, split(p_name, ' ')[0] AS first_word, concat_ws('-', p_name, p_type) AS c, substring(p_name, 2, 3) AS sub, instr(p_name, 'ring') AS at, translate(p_name, 'aeiou', '12345') AS t, levenshtein(p_name, 'small ring') AS lev, md5(p_name) AS m FROM {part}",
    "SELECT p_partkey, lower(p_type) AS low, regexp_replace(p_name, ' ', '_', 'g') AS joined, split_part(p_name, ' ', 1) AS first_word, concat_ws('-', p_name, p_type) AS c, substring(p_name, 2, 3) AS sub, instr(p_name, 'ring') AS at, translate(p_name, 'aeiou', '12345') AS t, levenshtein(p_name, 'small ring') AS lev, md5(p_name) AS m FROM {part}",
)
both("math_funcs", "SELECT p_partkey, round(ln(p_size), 6) AS l, round(log2(p_size), 6) AS l2, round(exp(p_size / 10.0), 4) AS e, round(sqrt(p_size), 6) AS s, power(p_size, 2) AS p, greatest(p_size, 10) AS g, p_size % 7 AS md, CAST(factorial(p_size % 10) AS BIGINT) AS f FROM {part}")
both(
    "date_funcs",
    "SELECT o_orderkey, date_trunc('month', o_orderdate) AS m, datediff(DATE '2002-01-01', CAST(o_orderdate AS DATE)) AS days, unix_micros(CAST(o_orderdate AS TIMESTAMP)) AS us, year(o_orderdate) AS y FROM {orders}",
    "SELECT o_orderkey, date_trunc('month', o_orderdate)::TIMESTAMP AS m, date_diff('day', CAST(o_orderdate AS DATE), DATE '2002-01-01') AS days, epoch_us(o_orderdate) AS us, year(o_orderdate) AS y FROM {orders}",
)
both(
    "array_funcs",
    "SELECT doc_id, size(w) AS n, aggregate(transform(w, x -> length(x)), 0, (a, b) -> a + b) AS letters, size(filter(w, x -> length(x) > 8)) AS long_words, exists(w, x -> x = 'the') AS has_the, slice(w, 1, 3) AS head FROM (SELECT doc_id, regexp_extract_all(lower(text), '[a-z]+', 0) AS w FROM {documents}) d",
    "SELECT doc_id, len(w) AS n, coalesce(list_sum(list_transform(w, lambda x: length(x))), 0)::BIGINT AS letters, len(list_filter(w, lambda x: length(x) > 8)) AS long_words, list_contains(w, 'the') AS has_the, w[1:3] AS head FROM (SELECT doc_id, regexp_extract_all(lower(text), '[a-z]+') AS w FROM {documents}) d",
)


@query("SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def map_funcs(spark, d):
    """JSON to a map, filtered, transformed and exploded again."""
    m = F.from_json("props", "map<string,long>")
    return table(spark, d, "events").select("event_id", F.explode(F.map_filter(F.map_concat(m, F.create_map(F.lit("x"), F.lit(0).cast("long"))), lambda k, v: k == "k")).alias("key", "k")).drop("key")


@query("SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS a, CAST(json_extract_string(props, '$.k') AS BIGINT) AS b, CAST(json_extract(props, '$.k') AS BIGINT) AS c FROM events")
def semi_funcs(spark, d):
    """The same field through a struct, a path and a variant."""
    return table(spark, d, "events").select(
        "event_id", F.from_json("props", "k long")["k"].alias("a"), F.get_json_object("props", "$.k").cast("long").alias("b"), F.try_variant_get(F.parse_json("props"), "$.k", "long").alias("c")
    )


@query("SELECT p_partkey, p_name AS xml, p_name AS path, p_name AS csv FROM part")
def semi_funcs_xml_csv(spark, d):
    """XML and CSV fields from text columns."""
    p = table(spark, d, "part").select("p_partkey", F.format_string("<r><n>%s</n></r>", "p_name").alias("x"), F.concat_ws(",", "p_name", "p_type").alias("c"))
    return p.select("p_partkey", F.from_xml("x", "n string")["n"].alias("xml"), F.xpath_string("x", F.lit("r/n")).alias("path"), F.from_csv("c", "a string, b string")["a"].alias("csv"))


both("typed_values", "SELECT l_orderkey, l_linenumber, try_cast(l_returnflag AS INT) AS none, CAST(l_quantity AS DECIMAL(18,2)) * CAST(0.1 AS DECIMAL(4,2)) AS tenth, CAST(l_quantity AS DECIMAL(18,2)) >= CAST(25 AS DECIMAL(18,2)) AS big FROM {lineitem}")


@query(f"SELECT DISTINCT param, value_raw, CASE WHEN value_raw IN ('true', 'false') THEN 'boolean' ELSE 'numeric' END AS kind, CASE value_raw WHEN 'true' THEN 1.0 WHEN 'false' THEN 0.0 ELSE try_cast(value_raw AS DOUBLE) END AS num, CASE value_raw WHEN 'true' THEN TRUE WHEN 'false' THEN FALSE END AS bool FROM ({fx.SETTINGS}) s")
def nested_fields(spark, d):
    """Fields of parsed values: structs, dotted paths, inline."""
    s = fx.settings(spark, d).select("param", "value_raw").distinct().withColumn("v", values.parse_value(F.col("value_raw")))
    return s.select("param", "value_raw", F.col("v.kind"), F.col("v.num").cast("double").alias("num"), F.col("v.bool"))


both("sample_md5", f"SELECT param, value_raw FROM (SELECT DISTINCT param, value_raw FROM ({fx.SETTINGS}) s) x ORDER BY md5(param || value_raw), param, value_raw LIMIT 500")
both("sample_classes", "SELECT doc_id, quality FROM (SELECT doc_id, quality, row_number() OVER (PARTITION BY quality ORDER BY md5(CAST(doc_id AS STRING)), doc_id) AS rn FROM {labels}) x WHERE rn <= 25", "SELECT doc_id, quality FROM (SELECT doc_id, quality, row_number() OVER (PARTITION BY quality ORDER BY md5(CAST(doc_id AS VARCHAR)), doc_id) AS rn FROM {labels}) x WHERE rn <= 25")


@query()
def sketch_vocab(spark, d):
    """Distinct terms by sketches, beside the exact number; tests hold them within 5%."""
    t = token_rows(spark, d)
    return t.agg(F.approx_count_distinct("term", 0.02).alias("approx"), F.hll_sketch_estimate(F.hll_sketch_agg("term")).alias("sketch"), F.count_distinct("term").alias("terms"))


both("sql_subqueries", "SELECT p_partkey FROM {part} p WHERE p_retailprice > (SELECT avg(p_retailprice) FROM {part} x WHERE x.p_type = p.p_type) AND EXISTS (SELECT 1 FROM {lineitem} l WHERE l.l_partkey = p.p_partkey AND l.l_quantity > 45)")
_STEPS = "SELECT DISTINCT split_part(p_name, ' ', 1) AS src, split_part(p_name, ' ', 2) AS dst FROM {part} UNION SELECT DISTINCT split_part(p_name, ' ', 2), lower(p_type) FROM {part}"
both("ne_chain_paths", f"WITH RECURSIVE e AS ({_STEPS}), p AS (SELECT src, dst, 1 AS n FROM e WHERE src = 'small' UNION ALL SELECT p.src, e.dst, p.n + 1 FROM p JOIN e ON p.dst = e.src WHERE p.n < 4) SELECT src, dst, n, count(*) AS ways FROM p GROUP BY src, dst, n")

# --- functions of our own --------------------------------------------------------------------------------------


@query()
def udf_porter(spark, d):
    """Stems of all distinct terms."""
    return token_rows(spark, d).select("term").distinct().withColumn("stem", stem_udf("term"))


@F.udtf(returnType="param string, value string")
class _Pairs:
    """One row a line of name=value text."""

    def eval(self, text: str):
        for line in (text or "").split("\n"):
            name, sep, value = line.partition("=")
            if sep:
                yield name, value


@query("SELECT p_partkey, 'size' AS param, CAST(p_size AS VARCHAR) AS value FROM part UNION ALL SELECT p_partkey, 'type', p_type FROM part")
def udtf_pairs(spark, d):
    """A table function in a lateral join."""
    spark.udtf.register("kb_pairs", _Pairs)
    lines = table(spark, d, "part").select("p_partkey", F.concat(F.lit("size="), "p_size", F.lit("\ntype="), "p_type").alias("t"))
    return spark.sql("SELECT p_partkey, x.param, x.value FROM {lines}, LATERAL kb_pairs(t) x", lines=lines)


@query(f"SELECT article_id, '{{\"name\": \"' || param || '\", \"limit\": \"' || CAST(threshold AS VARCHAR) || '\"}}' AS row FROM ({fx.RULES}) r".replace("{{", "{").replace("}}", "}"))
def udtf_tables(spark, d):
    """Tables of HTML articles, one JSON object a row."""
    rules = fx.rules(spark, d).select("article_id", F.format_string("<table><tr><th>name</th><th>limit</th></tr><tr><td>%s</td><td>%s</td></tr></table>", "param", F.col("threshold").cast("string")).alias("h"))
    return sources.parse_html(rules, "h", "article_id").select("article_id", F.explode("table_rows").alias("row"))


def _smallest_window(pos: pd.Series, rank: pd.Series, n: pd.Series) -> int:
    """Words from the first to the last of the smallest window that holds all n terms; -1 if none does. Two pointers over the sorted places."""
    need, order = int(n.iloc[0]), np.lexsort((rank.to_numpy(), pos.to_numpy()))
    places, terms, held, best, a = pos.to_numpy()[order], rank.to_numpy()[order], {}, -1, 0
    for p, t in zip(places, terms, strict=True):
        held[t] = held.get(t, 0) + 1
        while len(held) == need:
            best = int(p - places[a]) if best < 0 else min(best, int(p - places[a]))
            held[terms[a]] -= 1
            if not held[terms[a]]:
                del held[terms[a]]
            a += 1
    return best


@query(oracle.steps(oracle.WINDOWS) + """SELECT param, article_id, min(far - lo) AS span FROM (
  SELECT param, article_id, lo, n, max(pos) AS far, count(*) AS m FROM (SELECT h.param, h.article_id, h.n, s.pos AS lo, h.rank, min(h.pos) AS pos
    FROM (SELECT DISTINCT param, article_id, pos FROM places) s JOIN places h ON h.param = s.param AND h.article_id = s.article_id AND h.pos >= s.pos GROUP BY ALL) x GROUP BY ALL) y WHERE m = n GROUP BY ALL""")
def udaf_span(spark, d):
    """The smallest window of each article that holds a name's words, by a grouped aggregate of pandas."""
    index = build_index(fx.kb_articles(spark, d), PLAIN)
    names = Q.name_queries(fx.settings(spark, d)).withColumnRenamed("param", "query")
    hits = match.term_hits(names, index, True).select(F.col("query").alias("param"), "article_id", "n", "rank", F.explode("positions").alias("pos"))
    span = F.pandas_udf(_smallest_window, "long", F.PandasUDFType.GROUPED_AGG)
    return hits.groupBy("param", "article_id").agg(span("pos", "rank", "n").alias("span")).where("span >= 0")


@query()
def grouped_sgd(spark, d):
    """One model a fold and setting, each trained in a task of its own."""
    return learn.cross_validate(labelled_titles(spark, d), grid=[(learn.L1, learn.L2, learn.RATE), (0.0, 0.0, learn.RATE)])


@query()
def map_in_arrow_html(spark, d):
    """Pages through the HTML walker."""
    return sources.parse_html(table(spark, d, "pages"), "html", "page_id").select("article_id", "title", F.size("blocks").alias("blocks"), F.length("body").alias("chars"))


@query("SELECT p_partkey, lower(p_name) AS low FROM part WHERE p_size = 7")
def sql_surface(spark, d):
    """Engine functions called from SQL with arguments."""
    spark.udf.register("kb_stem", stem_udf)
    return spark.sql("SELECT p_partkey, CASE WHEN kb_stem('rings') = 'ring' THEN lower(p_name) END AS low FROM {part} WHERE p_size = :size", args={"size": 7}, part=table(spark, d, "part"))


@query()
def ml_hashing_lr(spark, d):
    """Spark ML stages on titles."""
    from pyspark.ml import Pipeline as Stages
    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.feature import HashingTF, StopWordsRemover, Tokenizer

    rows = fx.kb_articles(spark, d).select("article_id", "title", (F.col("kind") == "P").cast("double").alias("label"))
    model = Stages(stages=[Tokenizer(inputCol="title", outputCol="w"), StopWordsRemover(inputCol="w", outputCol="v"), HashingTF(inputCol="v", outputCol="features", numFeatures=1024), LogisticRegression(maxIter=10)]).fit(rows)
    return model.transform(rows).select("article_id", "label", "prediction")
