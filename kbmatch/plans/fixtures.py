"""Articles, rules and settings derived from the given tables, as SQL that Spark and DuckDB both run.

Table names stand in braces: DataFrames in Spark, views in DuckDB.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..functions.lexicon import NUMBER_WORDS

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()

_CAP = "upper(substr(split_part(p_name, ' ', {i}), 1, 1)) || substr(split_part(p_name, ' ', {i}), 2)"
_PARAM = f"{_CAP.format(i=1)} || {_CAP.format(i=2)} || p_type"

#: One rule for each distinct name, that of its smallest part; slot = key mod 8 decides what it says.
RULES = f"""
SELECT p_partkey AS rule_id,
  CASE WHEN p_partkey % 8 = 6 THEN base || 'Enabled' ELSE base END AS param, base, lower(p_name || ' ' || p_type) AS spelled, p_partkey % 8 AS slot, p_partkey % 3 AS variant,
  CASE p_partkey % 8 WHEN 0 THEN '<' WHEN 1 THEN '>' WHEN 2 THEN '<=' WHEN 3 THEN '>=' WHEN 4 THEN '=' WHEN 5 THEN '<=' WHEN 6 THEN '=' ELSE 'none' END AS op,
  CASE WHEN p_partkey % 8 = 6 THEN 1 ELSE p_size END AS threshold, p_partkey AS article_id,
  CASE WHEN p_partkey % 8 = 7 THEN 'I' ELSE 'P' END AS kind,
  CASE WHEN p_partkey % 8 = 4 THEN 'exact' WHEN p_partkey % 8 IN (5, 6) THEN 'proximity' WHEN p_partkey % 8 = 7 THEN 'keyword' ELSE 'constraint' END AS query_class
FROM (SELECT *, {_PARAM} AS base, row_number() OVER (PARTITION BY {_PARAM} ORDER BY p_partkey) AS nth FROM {{part}}) p WHERE nth = 1
"""

_WORD = f"CASE WHEN threshold <= 20 THEN split_part('{','.join(NUMBER_WORDS)}', ',', CAST(threshold AS INT)) ELSE CAST(threshold AS VARCHAR(10)) END"
_NUM = "CAST(threshold AS VARCHAR(10))"


def _pick(*options: str) -> str:
    return f"CASE variant WHEN 0 THEN {options[0]} WHEN 1 THEN {options[1]} ELSE {options[2]} END"


#: What each slot's article says of its parameter; three wordings each.
_SENTENCE = f"""CASE slot
 WHEN 0 THEN {_pick(f"'The service stalls when ' || base || ' is less than ' || {_NUM} || ' on any host.'", f"'Jobs hang if ' || base || ' falls below ' || {_NUM} || ' during load.'", f"'Expect timeouts while ' || base || ' stays under ' || {_NUM} || ' after start.'")}
 WHEN 1 THEN {_pick(f"'Hosts with more than ' || {_NUM} || ' ' || spelled || ' entries run out of memory.'", f"'A value above ' || {_NUM} || ' for the ' || spelled || ' fills the queue.'", f"'Nodes set greater than ' || {_NUM} || ' as ' || spelled || ' drop requests.'")}
 WHEN 2 THEN {_pick(f"'Clusters fail if ' || base || ' is at most ' || {_WORD} || ' here.'", f"'Replication breaks when ' || base || ' is no more than ' || {_WORD} || ' slots.'", f"'Writers block as long as ' || base || ' is less than or equal to ' || {_WORD} || ' in total.'")}
 WHEN 3 THEN {_pick(f"'The queue overflows when ' || base || ' is at least ' || {_NUM} || ' units.'", f"'Disks fill if ' || base || ' is no less than ' || {_NUM} || ' units.'", f"'Latency grows when ' || base || ' is greater than or equal to ' || {_NUM} || ' units.'")}
 WHEN 4 THEN {_pick(f"'The log shows ' || base || ' ' || {_NUM} || ' before the crash.'", f"'A report of ' || base || ' ' || {_NUM} || ' means data loss.'", f"'Restart with ' || base || ' ' || {_NUM} || ' never ends.'")}
 WHEN 5 THEN {_pick(f"'The ' || split_part(spelled, ' ', 1) || ' type of ' || split_part(spelled, ' ', 2) || ' in ' || split_part(spelled, ' ', 3) || ' mode rejects clients with values up to ' || {_NUM} || ' today.'", f"'Every ' || split_part(spelled, ' ', 1) || ' and idle ' || split_part(spelled, ' ', 2) || ' under plan ' || split_part(spelled, ' ', 3) || ' restarts at most ' || {_NUM} || ' times.'", f"'Any ' || split_part(spelled, ' ', 1) || ' shared ' || split_part(spelled, ' ', 2) || ' of class ' || split_part(spelled, ' ', 3) || ' loops for values up to ' || {_NUM} || ' still.'")}
 WHEN 6 THEN {_pick("'The agent crashes once the ' || spelled || ' enabled flag is set to 1 by hand.'", "'Uploads stop after ' || spelled || ' enabled has been set to 1 there.'", "'Backups vanish with the ' || spelled || ' enabled switch set to true again.'")}
 ELSE {_pick("'How to view the ' || spelled || ' page: open the console and choose settings.'", "'Introduction to ' || spelled || ' and its history for new readers.'", "'Where the ' || spelled || ' documentation can be found and printed.'")}
END"""

_TITLE = """CASE WHEN slot = 7 THEN CASE variant WHEN 0 THEN 'How to view ' WHEN 1 THEN 'Introduction to ' ELSE 'Where to find ' END || spelled
 ELSE CASE variant WHEN 0 THEN 'Fix: failure caused by ' WHEN 1 THEN 'Error and workaround for ' ELSE 'Crash or hang related to ' END || base END"""

#: Articles: the begin of an English document, the sentence, and the rest of the document; every fifth names another number.
ARTICLES = f"""
SELECT r.article_id, 'kb' AS source, CASE WHEN r.article_id % 20 < 14 THEN 'text' WHEN r.article_id % 20 < 18 THEN 'html' WHEN r.article_id % 20 < 19 THEN 'csv' ELSE 'xml' END AS format,
  {_TITLE} AS title,
  substr(coalesce(f.text, ''), 1, 300) || '. ' || {_SENTENCE} || ' ' || CASE WHEN r.article_id % 5 = 0 THEN 'Ticket 4711 was closed. ' ELSE '' END || substr(coalesce(f.text, ''), 301) AS body,
  r.kind, r.query_class
FROM (SELECT *, article_id % (SELECT nullif(count(*), 0) FROM {{documents}} WHERE lang = 'en') AS pick FROM ({RULES}) q) r
LEFT JOIN (SELECT doc_id, row_number() OVER (ORDER BY doc_id) - 1 AS nth FROM {{documents}} WHERE lang = 'en') i ON i.nth = r.pick
LEFT JOIN (SELECT doc_id, text FROM {{documents}}) f ON f.doc_id = i.doc_id
"""

#: Settings of snapshots (orders) on machines (suppliers); names of boolean rules get a row of their own too.
SETTINGS = f"""
SELECT l_suppkey AS machine_id, l_orderkey AS snapshot_id, l_linenumber AS line_no, o_orderdate AS ts, base AS param, CAST(CAST(l_quantity AS INT) AS VARCHAR(10)) AS value_raw
FROM {{lineitem}} l JOIN (SELECT p_partkey, {_PARAM} AS base FROM {{part}}) p ON l_partkey = p_partkey JOIN {{orders}} o ON l_orderkey = o_orderkey
UNION ALL
SELECT l_suppkey, l_orderkey, l_linenumber, o_orderdate, r.param, CASE WHEN l_returnflag = 'R' THEN 'true' ELSE 'false' END
FROM {{lineitem}} l JOIN (SELECT p_partkey, {_PARAM} AS base FROM {{part}}) p ON l_partkey = p_partkey JOIN {{orders}} o ON l_orderkey = o_orderkey
JOIN ({RULES}) r ON r.base = p.base AND r.slot = 6
"""

#: B1: firings of the rules on the settings.
TRUTH = f"""
SELECT s.machine_id, s.snapshot_id, s.line_no, s.param, s.value_raw, r.rule_id, r.article_id, r.slot, r.query_class
FROM ({SETTINGS}) s JOIN ({RULES}) r ON s.param = r.param
WHERE CASE WHEN r.slot = 6 THEN s.value_raw = 'true' WHEN s.value_raw IN ('true', 'false') THEN FALSE
  ELSE CASE r.op WHEN '<' THEN CAST(s.value_raw AS INT) < r.threshold WHEN '<=' THEN CAST(s.value_raw AS INT) <= r.threshold WHEN '>' THEN CAST(s.value_raw AS INT) > r.threshold
    WHEN '>=' THEN CAST(s.value_raw AS INT) >= r.threshold WHEN '=' THEN CAST(s.value_raw AS INT) = r.threshold ELSE FALSE END END
"""


def tables(spark: SparkSession, sf_dir: str, text: str) -> dict[str, DataFrame]:
    """The tables that a SQL text names."""
    return {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in TABLES if "{" + t + "}" in text}


def spark_sql(spark: SparkSession, sf_dir: str, text: str) -> DataFrame:
    """Run SQL text over the tables of a folder."""
    text = text.replace("ANY_VALUE_OF", "any_value")
    return spark.sql(text, **tables(spark, sf_dir, text))


def duck_sql(text: str) -> str:
    """The same text over DuckDB's views."""
    for t in TABLES:
        text = text.replace("{" + t + "}", t)
    return text


def rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark_sql(spark, sf_dir, RULES)


def kb_articles(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark_sql(spark, sf_dir, ARTICLES)


def settings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark_sql(spark, sf_dir, SETTINGS)


def truth(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark_sql(spark, sf_dir, TRUTH)
