"""Methods, filters, baselines and measures, one query each."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import scores, values
from ..functions import tokens as T
from ..functions.lexicon import STOP_WORDS
from ..functions.tokens import TOKEN
from ..operators import baselines, entities, filters, learn, match, metrics, rank
from ..operators import query as Q
from ..operators.filters import Pipeline
from ..operators.index import build_index, compact, forward_stream, read_segments, write_segment
from ..sources import articles as sources
from ..sources.sinks import scratch_folder
from . import engine, oracle
from . import fixtures as fx
from .registry import both, duck_tokens, query, table

_STOP = "', '".join(STOP_WORDS)
_CAMEL = r"regexp_replace(regexp_replace({t}, '([a-z0-9])([A-Z])', '\1 \2', 'g'), '([A-Z]+)([A-Z][a-z])', '\1 \2', 'g')"
_PARTS = "list_filter(string_split(regexp_replace(" + _CAMEL + ", '_+', ' ', 'g'), ' '), lambda x: x <> '')"
#: DuckDB: (article_id, pos, term) after F1, F3 and F4 on the articles' bodies.
_ROWS = f"""(SELECT article_id, pos, lower(unnest(CASE WHEN len(p) > 1 THEN list_prepend(raw, p) ELSE [raw] END)) AS term
  FROM (SELECT article_id, pos, raw, {_PARTS.format(t='raw')} AS p FROM (SELECT article_id, unnest(range(1, len(w) + 1)) AS pos, unnest(w) AS raw FROM (SELECT article_id, regexp_extract_all(body, '{TOKEN}') AS w FROM ({fx.ARTICLES}) a))))"""
_INDEXED = f"(SELECT * FROM {_ROWS} r WHERE term NOT IN ('{_STOP}'))"
_POST = f"(SELECT term, article_id, count(*) AS tf FROM {_INDEXED} i GROUP BY term, article_id)"
_IDF = f"(SELECT term, count(*) AS df, 1 + ln((SELECT count(*) FROM ({fx.ARTICLES}) a) / count(*)) AS idf FROM {_POST} p GROUP BY term)"
#: DuckDB: the distinct terms of each distinct parameter name, in order.
_NAMES = f"""(SELECT param, term, row_number() OVER (PARTITION BY param ORDER BY first) - 1 AS rank, count(*) OVER (PARTITION BY param) AS n
  FROM (SELECT param, term, min(i) AS first FROM (SELECT param, unnest(t) AS term, unnest(range(0, len(t))) AS i
    FROM (SELECT param, list_transform({_PARTS.format(t='param')}, lambda x: lower(x)) AS t FROM (SELECT DISTINCT param FROM ({fx.SETTINGS}) s))) GROUP BY param, term))"""
PLAIN = Pipeline(("F1", "F3", "F4"))


def _articles(spark, d):
    return fx.kb_articles(spark, d)


def _names(spark, d):
    return Q.name_queries(fx.settings(spark, d)).withColumnRenamed("param", "query")


synonyms = engine.synonyms


# --- parsing and tokens ----------------------------------------------------------------------------------------


@query("SELECT doc_id AS article_id, trim(regexp_extract(text, '([^\\n]+)', 1)) AS title, strlen(text) AS bytes FROM documents")
def m01_parse_text(spark, d):
    return sources.parse_text(table(spark, d, "documents"), "text", "doc_id").select("article_id", "title", F.octet_length("body").cast("long").alias("bytes"))


@query(f"SELECT article_id, '{{\"name\":\"' || param || '\",\"limit\":\"' || CAST(threshold AS VARCHAR) || '\"}}' AS row FROM ({fx.RULES}) r".replace("{{", "{").replace("}}", "}"))
def m02_parse_csv(spark, d):
    rows = fx.rules(spark, d).select("article_id", F.concat(F.lit("name,limit\n"), "param", F.lit(","), F.col("threshold").cast("string")).alias("raw"))
    return sources.parse_csv_tables(rows, "raw", "article_id").select("article_id", F.explode("table_rows").alias("row"))


@query(f"SELECT article_id, title FROM ({fx.ARTICLES}) a")
def m03_parse_xml(spark, d):
    clean = lambda c: F.regexp_replace(F.regexp_replace(c, "&", "&amp;"), "<", "&lt;")
    rows = _articles(spark, d).select("article_id", F.concat(F.lit("<article><title>"), clean(F.col("title")), F.lit("</title><body>"), clean(F.col("body")), F.lit("</body></article>")).alias("raw"))
    return sources.parse_xml(rows, "raw", "article_id").select("article_id", "title")


@query()
def m04_parse_html(spark, d):
    return sources.parse_html(table(spark, d, "pages"), "html", "page_id").select("article_id", "title", "body")


@query(f"SELECT article_id, '{{\"name\": \"' || param || '\", \"limit\": \"' || CAST(threshold AS VARCHAR) || '\"}}' AS row FROM ({fx.RULES}) r".replace("{{", "{").replace("}}", "}"))
def m05_flatten_tables(spark, d):
    html = F.format_string("<table><tr><th>name</th><th>limit</th></tr><tr><td>%s</td><td>%s</td></tr></table>", "param", F.col("threshold").cast("string"))
    return sources.parse_html(fx.rules(spark, d).select("article_id", html.alias("h")), "h", "article_id").select("article_id", F.explode("table_rows").alias("row"))


both("m05b_strip_tags", "SELECT page_id, length(trim(regexp_replace(regexp_replace(html, '(?s)<(script|style)[^>]*>.*?</(script|style)>', ' '), '<[^>]*>', ' '))) AS chars FROM {pages}", "SELECT page_id, length(trim(regexp_replace(regexp_replace(html, '(?s)<(script|style)[^>]*>.*?</(script|style)>', ' ', 'g'), '<[^>]*>', ' ', 'g'))) AS chars FROM {pages}")


@query(f"SELECT doc_id, count(*) AS tokens, count(DISTINCT term) AS terms, max(pos) AS last FROM {duck_tokens()} t GROUP BY doc_id")
def m06_tokenize(spark, d):
    rows = table(spark, d, "documents").select("doc_id", F.explode(T.stream(F.lower("text"))).alias("t"))
    return rows.groupBy("doc_id").agg(F.count(F.lit(1)).alias("tokens"), F.count_distinct("t.term").alias("terms"), F.max("t.pos").cast("long").alias("last"))


@query(f"SELECT article_id, sent, len(regexp_extract_all(s, '{TOKEN}')) AS tokens FROM (SELECT article_id, unnest(p) AS s, unnest(range(1, len(p) + 1)) AS sent FROM (SELECT article_id, regexp_split_to_array(body, '[.!?]+\\s+|\\n+') AS p FROM ({fx.ARTICLES}) a))")
def m07_sentence_ids(spark, d):
    return _articles(spark, d).select("article_id", F.explode(T.sentences(F.col("body"))).alias("s")).select("article_id", "s.sent", F.size("s.tokens").alias("tokens"))


# --- filters ---------------------------------------------------------------------------------------------------


@query(f"SELECT param, array_to_string({_PARTS.format(t='param')}, ' ') AS parts FROM (SELECT DISTINCT param FROM ({fx.SETTINGS}) s)")
def f1_camel_case(spark, d):
    return fx.settings(spark, d).select("param").distinct().select("param", F.array_join(T.camel_parts(F.col("param")), " ").alias("parts"))


@query(f"SELECT value_raw, CASE WHEN value_raw IN ('true', 'false') THEN 'BOOLEAN' ELSE 'NUMERIC' END AS hint FROM (SELECT DISTINCT value_raw FROM ({fx.SETTINGS}) s)")
def f2_value_types(spark, d):
    return fx.settings(spark, d).select("value_raw").distinct().select("value_raw", T.value_type(F.col("value_raw")).alias("hint"))


@query(f"SELECT article_id, count(*) AS tokens, count(*) FILTER (term = lower(term)) AS low FROM {_ROWS} r GROUP BY article_id")
def f3_lowercase(spark, d):
    rows = Pipeline(("F1", "F3")).apply(_articles(spark, d))
    return rows.groupBy("article_id").agg(F.count(F.lit(1)).alias("tokens"), F.count_if(F.col("term") == F.lower("term")).alias("low"))


@query(f"SELECT article_id, count(*) AS tokens, max(pos) AS last FROM {_INDEXED} i GROUP BY article_id")
def f4_stop_words(spark, d):
    return PLAIN.apply(_articles(spark, d)).groupBy("article_id").agg(F.count(F.lit(1)).alias("tokens"), F.max("pos").cast("long").alias("last"))


_GRAMS = f"(SELECT doc_id, term || ' ' || lead(term) OVER (PARTITION BY doc_id ORDER BY pos) AS phrase FROM {duck_tokens()} t)"
_PHRASES = f"(SELECT phrase, sum(tf)::BIGINT AS cf, count(*) AS df FROM (SELECT phrase, doc_id, count(*) AS tf FROM {_GRAMS} g WHERE phrase IS NOT NULL GROUP BY ALL) x GROUP BY phrase HAVING sum(tf) >= 5 AND count(*) >= 3)"


@query(f"SELECT phrase, cf, df FROM {_PHRASES} p")
def f5a_phrases(spark, d):
    return entities.mine_phrases(table(spark, d, "documents"), "doc_id", "text", 2)


@query(f"SELECT phrase, round(log2(n / df) + log2(1 - exp(-cf / n)), 6) AS ridf FROM {_PHRASES} p, (SELECT count(*)::DOUBLE AS n FROM documents) c")
def f5b_ridf(spark, d):
    docs = table(spark, d, "documents")
    return entities.ridf(entities.mine_phrases(docs, "doc_id", "text", 2), docs.agg(F.count(F.lit(1)).alias("n_docs"))).select("phrase", F.round("ridf", 6).alias("ridf"))


@query("SELECT DISTINCT split_part(p_name, ' ', 1) AS src, split_part(p_name, ' ', 2) AS dst FROM part")
def f5c_graph(spark, d):
    return entities.ne_graph(table(spark, d, "part").select(F.col("p_name").alias("phrase")).distinct())


def _edge_rows(spark, d):
    return entities.ne_graph(table(spark, d, "part").select(F.col("p_name").alias("phrase")).distinct())


@query()
def f5d_recognition(spark, d):
    """Entities of the articles under the graph, and under the listed phrases only."""
    rows, names = Pipeline(("F1", "F3", "F4")).apply(_articles(spark, d)), table(spark, d, "part").select(F.col("p_name").alias("phrase")).distinct()
    count = lambda r, tag: r.where("kind = 'entity'").groupBy("term").agg(F.count(F.lit(1)).alias("n")).withColumn("mode", F.lit(tag))
    return count(filters.ne_filter(rows, _edge_rows(spark, d)), "graph").unionByName(count(filters.ne_filter(rows, _edge_rows(spark, d), strict=names), "strict"))


@query()
def f6_synonyms(spark, d):
    """Tokens that the corpus's abbreviations and the general list add."""
    a = _articles(spark, d)
    rows = Pipeline(("F1", "F3", "F4", "F5", "F6", "F7"), edges=_edge_rows(spark, d), synonyms=synonyms(spark, a)).apply(a)
    return rows.groupBy("kind").agg(F.count(F.lit(1)).alias("n"))


@query()
def f6b_query_expansion(spark, d):
    return Q.expand_query(Q.name_queries(fx.settings(spark, d)), synonyms(spark, _articles(spark, d))).groupBy("param").agg(F.count(F.lit(1)).alias("variants"))


@query()
def f6c_naive_synonyms(spark, d):
    """Synonyms added inside entities too: more than f6_synonyms adds."""
    a = _articles(spark, d)
    rows = filters.ne_filter(PLAIN.apply(a), _edge_rows(spark, d))
    both_ways = [(n, filters.synonym_filter(rows, synonyms(spark, a), entity_aware=n == "aware")) for n in ("aware", "naive")]
    out = [r.where("kind = 'synonym'").agg(F.lit(n).alias("mode"), F.count(F.lit(1)).alias("added")) for n, r in both_ways]
    return out[0].unionByName(out[1])


_ABBREVIATED = r"((?:[\p{L}]+ ){2,6})\(([A-Z]{2,6})\)"
_MINED = f"""(SELECT lower(s) AS short, lower(array_to_string(w, ' ')) AS long FROM (SELECT s, w[len(w) - length(s) + 1 :] AS w FROM (
  SELECT string_split(trim(z[1]), ' ') AS w, z[2] AS s FROM (SELECT unnest(list_zip(regexp_extract_all(t, '{_ABBREVIATED}', 1), regexp_extract_all(t, '{_ABBREVIATED}', 2))) AS z
    FROM (SELECT text AS t FROM documents UNION ALL SELECT p_name || ' ' || p_type || ' (' || upper(substr(p_name, 1, 1) || substr(split_part(p_name, ' ', 2), 1, 1) || substr(p_type, 1, 1)) || ')' FROM part) x) y) v WHERE len(w) >= length(s)) u
  WHERE upper(array_to_string(list_transform(w, lambda x: substr(x, 1, 1)), '')) = s)"""


@query(f"SELECT DISTINCT term, synonym, 'corpus' AS origin FROM (SELECT short AS term, long AS synonym FROM {_MINED} a UNION ALL SELECT long, short FROM {_MINED} b) c")
def f6d_abbreviations(spark, d):
    """Abbreviations of all documents, and of the parts' names with their initials in brackets."""
    part = table(spark, d, "part")
    first = lambda c: F.substring(c, 1, 1)
    initials = F.upper(F.concat(first("p_name"), first(F.split_part("p_name", F.lit(" "), F.lit(2))), first("p_type")))
    glossary = part.select(F.concat_ws(" ", "p_name", "p_type", F.concat(F.lit("("), initials, F.lit(")"))).alias("body"))
    return entities.mine_abbreviations(table(spark, d, "documents").select(F.col("text").alias("body")).unionByName(glossary), "body")


@query()
def f8_stems(spark, d):
    return filters.stem_filter(PLAIN.apply(_articles(spark, d))).groupBy("term").agg(F.count(F.lit(1)).alias("cf"))


# --- index -----------------------------------------------------------------------------------------------------


@query(f"SELECT term, article_id, tf FROM {_POST} p")
def m08_postings(spark, d):
    return build_index(_articles(spark, d), PLAIN).postings.select("term", "article_id", "tf")


@query(f"SELECT term, df, round(idf, 6) AS idf FROM {_IDF} i")
def m09_dictionary(spark, d):
    return build_index(_articles(spark, d), PLAIN).dictionary.select("term", "df", F.round("idf", 6).alias("idf"))


@query(f"SELECT term, df, round(idf, 6) AS idf FROM {_IDF} i")
def m10_segments(spark, d):
    """Two segments, read as one index and compacted: equal to an index built at once."""
    a, path = _articles(spark, d), scratch_folder(spark, "index")
    for i in range(2):
        write_segment(build_index(a.where(F.col("article_id") % 2 == i), PLAIN), f"{path}/{i}")
    return compact(spark, [f"{path}/0", f"{path}/1"], f"{path}/all").dictionary.select("term", "df", F.round("idf", 6).alias("idf"))


@query(f"SELECT article_id, len(w) AS words, w[1] AS first FROM (SELECT article_id, regexp_extract_all(lower(body), '{TOKEN}') AS w FROM ({fx.ARTICLES}) a)")
def m11_forward(spark, d):
    return forward_stream(_articles(spark, d)).select("article_id", F.size("words").alias("words"), F.get("words", 0).alias("first"))


@query(oracle.steps(oracle.WINDOWS, oracle.CONSTRAINTS) + "SELECT param AS query, article_id, o.op AS op, o.value AS value FROM (SELECT param, article_id, unnest(ops) AS o FROM compared WHERE m = n) u")
def m12_constraints(spark, d):
    """Comparisons found in the articles for each name."""
    a = _articles(spark, d)
    found = match.extract_constraints(match.proximity_match(_names(spark, d), build_index(a, PLAIN)), forward_stream(a))
    return found.where("m = n").select("query", "article_id", F.explode("ops").alias("o")).select("query", "article_id", "o.op", "o.value")


# --- queries and matchers --------------------------------------------------------------------------------------


@query(f"SELECT snapshot_id, param, value_raw FROM (SELECT DISTINCT snapshot_id, param, value_raw, row_number() OVER (PARTITION BY snapshot_id, param ORDER BY value_raw) AS rn FROM ({fx.SETTINGS}) s) x WHERE rn = 1")
def m13_snapshot_pairs(spark, d):
    """Snapshots written as key=value text and read back."""
    one = fx.settings(spark, d).groupBy("snapshot_id", "param").agg(F.min("value_raw").alias("value_raw"))
    files = one.groupBy("snapshot_id").agg(F.array_join(F.collect_list(F.concat("param", F.lit("="), "value_raw")), "\n").alias("raw"))
    return Q.snapshot_pairs(files, "key=value")


@query(f"SELECT param, value_raw, CASE WHEN value_raw IN ('true', 'false') THEN 'BOOLEAN' ELSE 'NUMERIC' END AS hint, CASE value_raw WHEN 'true' THEN 1 WHEN 'false' THEN 0 ELSE try_cast(value_raw AS INT) END AS num FROM (SELECT DISTINCT param, value_raw FROM ({fx.SETTINGS}) s)")
def m14_analyze(spark, d):
    return Q.analyze_queries(fx.settings(spark, d)).select("param", "value_raw", "hint", F.col("value.num").cast("int").alias("num"))


@query(f"SELECT param, CAST(power(2, max(n)) - 1 AS BIGINT) AS variants FROM {_NAMES} q GROUP BY param")
def m15_powerset(spark, d):
    return Q.fuzz_powerset(Q.name_queries(fx.settings(spark, d))).groupBy("param").agg(F.count(F.lit(1)).alias("variants"))


_SUMS = f"(SELECT q.param, p.article_id, max(q.n) AS n, count(*) AS m, sum(p.tf * i.idf * i.idf) AS w FROM {_NAMES} q JOIN {_POST} p USING (term) JOIN {_IDF} i USING (term) GROUP BY q.param, p.article_id)"


def _exact(spark, d, **options):
    return match.exact_match(_names(spark, d), build_index(_articles(spark, d), PLAIN), **options).select(F.col("query").alias("param"), "article_id", "m", F.round("score", 5).alias("score"))


@query(f"SELECT param, article_id, m, round(w / (1 + n - m), 5) AS score FROM {_SUMS} s")
def m15b_collapsed_fuzzing(spark, d):
    return _exact(spark, d)


@query(f"SELECT param, article_id, m, round(w * CASE m WHEN 1 THEN 1.0 / n WHEN 2 THEN 1.0 / n + 1.0 / (n - 1) WHEN 3 THEN 1.0 / n + 2.0 / (n - 1) + 1.0 / (n - 2) ELSE 1.0 / n + 3.0 / (n - 1) + 3.0 / (n - 2) + 1.0 / (n - 3) END, 5) AS score FROM {_SUMS} s")
def m15b_summed_fuzzing(spark, d):
    return _exact(spark, d, combine="sum")


@query(f"SELECT param, article_id, m, round(w * m / n, 5) AS score FROM {_SUMS} s")
def m15c_any_term(spark, d):
    return _exact(spark, d, mode="any_term")


@query(f"SELECT param, article_id, m, round(w, 5) AS score FROM {_SUMS} s WHERE m = n")
def m17_exact(spark, d):
    return _exact(spark, d, mode="strict")


#: DuckDB: tokens where a joined name is followed by its parts, each at a place of its own.
_SEQUENTIAL = f"""(SELECT article_id, pos, lower(raw) AS term FROM (SELECT article_id, unnest(range(1, len(s) + 1)) AS pos, unnest(s) AS raw FROM (
  SELECT article_id, flatten(list_transform(regexp_extract_all(body, '{TOKEN}'), lambda raw: CASE WHEN len({_PARTS.format(t='raw')}) > 1 THEN list_prepend(raw, {_PARTS.format(t='raw')}) ELSE [raw] END)) AS s FROM ({fx.ARTICLES}) a)))"""


@query(f"SELECT param, article_id, count(*) AS starts FROM (SELECT q.param, t.article_id, t.pos - q.rank AS start, q.n FROM {_NAMES} q JOIN {_SEQUENTIAL} t ON t.term = q.term WHERE t.term NOT IN ('{_STOP}') GROUP BY ALL HAVING count(*) = q.n) x GROUP BY ALL")
def m17b_phrase(spark, d):
    names = _names(spark, d)
    return match.phrase_match(names, build_index(_articles(spark, d), Pipeline(("F1", "F3", "F4"), camel_positions="sequential"))).select(F.col("query").alias("param"), "article_id", "starts")


_NEAR = f"""(SELECT h.param, h.article_id, h.n, h.start, count(*) AS m, max(pos) AS hi FROM (
  SELECT q.param, q.n, a.article_id, s.pos AS start, q.rank, min(a.pos) AS pos
  FROM {_NAMES} q JOIN {_INDEXED} a ON a.term = q.term JOIN (SELECT q.param, a.article_id, a.pos FROM {_NAMES} q JOIN {_INDEXED} a ON a.term = q.term GROUP BY ALL) s
    ON s.param = q.param AND s.article_id = a.article_id AND a.pos BETWEEN s.pos AND s.pos + 15 GROUP BY ALL) h GROUP BY ALL)"""


@query(f"SELECT param, article_id, max(m) AS m FROM {_NEAR} w WHERE m >= 2 GROUP BY param, article_id")
def m18_proximity(spark, d):
    return match.proximity_match(_names(spark, d), build_index(_articles(spark, d), PLAIN)).select(F.col("query").alias("param"), "article_id", F.col("m").cast("long").alias("m"))


@query(f"SELECT distance, count(*) AS n FROM (SELECT b.pos - a.pos AS distance FROM {duck_tokens()} a JOIN {duck_tokens()} b ON a.doc_id = b.doc_id AND a.term = 'the' AND b.term = 'of' AND abs(b.pos - a.pos) <= 50) x GROUP BY distance")
def m18b_collocation(spark, d):
    """How far apart two words stand, over all documents: one pass per word, a join inside the document."""
    rows = table(spark, d, "documents").select("doc_id", F.posexplode(T.tokens(F.lower("text"))).alias("pos", "term"))
    a, b = rows.where("term = 'the'").select("doc_id", F.col("pos").alias("p")), rows.where("term = 'of'").select("doc_id", F.col("pos").alias("q"))
    return a.join(b, "doc_id").where(F.abs(F.col("q") - F.col("p")) <= 50).groupBy((F.col("q") - F.col("p")).alias("distance")).agg(F.count(F.lit(1)).alias("n"))


_EDGES = "(SELECT DISTINCT split_part(p_name, ' ', 1) AS src, split_part(p_name, ' ', 2) AS dst FROM part)"
_APART = f"(SELECT abs(b.pos - a.pos) AS distance FROM {_INDEXED} a JOIN {_EDGES} e ON a.term = e.src JOIN {_INDEXED} b ON b.term = e.dst AND a.article_id = b.article_id AND abs(b.pos - a.pos) <= 50)"


@query(
    f"""SELECT min(distance) FILTER (share >= 0.9) AS distance, round(sum(distance * n) / sum(n), 6) AS mean,
    round(sqrt(greatest(sum(distance * distance * n) / sum(n) - (sum(distance * n) / sum(n)) * (sum(distance * n) / sum(n)), 0)), 6) AS sd, sum(n)::BIGINT AS pairs
    FROM (SELECT distance, n, sum(n) OVER (ORDER BY distance) / sum(n) OVER () AS share FROM (SELECT distance, count(*) AS n FROM {_APART} x GROUP BY distance) y) z"""
)
def m18b_suggest_distance(spark, d):
    """The distance that holds nine in ten places of a name's consecutive words."""
    return entities.suggest_distance(entities.collocation_profile(PLAIN.apply(_articles(spark, d)), _edge_rows(spark, d)))


@query(oracle.steps(oracle.WINDOWS) + "SELECT param, article_id, lo, hi, span FROM spans WHERE m = n")
def m19_read_back(spark, d):
    a = _articles(spark, d)
    hits = match.proximity_match(_names(spark, d), build_index(a, PLAIN)).where("m = n")
    return match.span_text(hits, forward_stream(a)).select(F.col("query").alias("param"), "article_id", F.col("lo").cast("long").alias("lo"), F.col("hi").cast("long").alias("hi"), "span")


@query("SELECT p_partkey, CASE p_partkey % 3 WHEN 0 THEN '<' WHEN 1 THEN '>=' ELSE '<=' END AS op, CAST(p_size AS VARCHAR) AS value FROM part")
def m20_comparisons(spark, d):
    words = F.when(F.col("p_partkey") % 3 == 0, "is less than").when(F.col("p_partkey") % 3 == 1, "must be at least").otherwise("is less than or equal to")
    span = F.concat(F.lit("the limit "), words, F.lit(" "), F.col("p_size").cast("string"), F.lit(" here"))
    return table(spark, d, "part").select("p_partkey", F.explode(values.comparisons(span)).alias("o")).select("p_partkey", "o.op", "o.value")


@query("SELECT p_partkey, p_size * 1024 AS num, 'byte' AS unit, 'numeric' AS kind FROM part")
def m21_parse_value(spark, d):
    v = values.parse_value(F.concat(F.col("p_size").cast("string"), F.lit(" KB")))
    return table(spark, d, "part").select("p_partkey", v["num"].cast("int").alias("num"), v["unit"].alias("unit"), v["kind"].alias("kind"))


@query("SELECT p_partkey, p_size < 25 AS lt, p_size >= 25 AS ge, p_size = 25 AS eq, p_size <> 25 AS ne FROM part")
def m22_truth(spark, d):
    left, right = values.parse_value(F.col("p_size").cast("string")), values.parse_value(F.lit("25"))
    return table(spark, d, "part").select("p_partkey", *[values.eval_comparison(F.lit(op), left, right).alias(n) for op, n in (("<", "lt"), (">=", "ge"), ("=", "eq"), ("!=", "ne"))])


@query(oracle.steps(oracle.WINDOWS, oracle.CONSTRAINTS, oracle.PAIRS) + "SELECT DISTINCT f.param, f.value_raw, f.article_id FROM fired f JOIN best b ON b.param = f.param AND b.article_id = f.article_id WHERE b.m = b.n")
def m23_constraint_match(spark, d):
    a, s = _articles(spark, d), fx.settings(spark, d)
    constraints = match.extract_constraints(match.proximity_match(_names(spark, d), build_index(a, PLAIN)).where("m = n"), forward_stream(a))
    return match.constraint_match(Q.analyze_queries(s), constraints).select("param", "value_raw", "article_id")


@query("SELECT p_partkey, round(1 / (1 + p_size % 7), 6) AS f FROM part")
def m25_fuzz_exact(spark, d):
    return table(spark, d, "part").select("p_partkey", F.round(scores.fuzz_exact(F.col("p_size") % 7 + 2, F.lit(2)), 6).alias("f"))


@query("SELECT p_partkey, p_size + 1 AS d2, round(1.0 / greatest(1, p_size + 1), 6) AS f, round(1.0 / (2 + p_size), 6) AS laplace FROM part")
def m28_fuzz_proximity(spark, d):
    d2 = scores.moves(F.array(F.col("p_size"), F.lit(0)))  # two words in the other order, so far apart
    return table(spark, d, "part").select("p_partkey", d2.alias("d2"), F.round(scores.fuzz_proximity(F.lit(0), d2), 6).alias("f"), F.round(scores.fuzz_proximity(F.lit(0), d2, True), 6).alias("laplace"))


@query(oracle.steps(oracle.WINDOWS) + "SELECT param, article_id, round(m / n / greatest(1, d1 + d2) * si / sqrt(si2) * avg_len / length, 6) AS score FROM best")
def m29_score_proximity(spark, d):
    return match.proximity_match(_names(spark, d), build_index(_articles(spark, d), PLAIN)).select(F.col("query").alias("param"), "article_id", F.round("score", 6).alias("score"))


def written(frame):
    """The frame as a table in the shared folder, for plans that read it several times."""
    path = f"{scratch_folder(frame.sparkSession, 'rows')}/t"
    frame.write.parquet(path)
    return frame.sparkSession.read.schema(frame.schema).parquet(path)


def expert_labels(spark, d, n: int = 320):
    """(article_id, label) of n articles that an expert has tagged, chosen by hash."""
    tagged = _articles(spark, d).select("article_id", (F.col("kind") == "P").cast("int").alias("label"))
    return tagged.orderBy(F.md5(F.concat(F.col("article_id").cast("string"), F.lit("tag"))), "article_id").limit(n)


def predicted_kinds(spark, d):
    """The class of every article, learned from the titles of the tagged ones."""
    return engine.learned_kinds(_articles(spark, d), expert_labels(spark, d))


def _hits(spark, d):
    """Hits of both matchers on all distinct pairs, with filters F1 to F4: what DuckDB can follow."""
    return engine.pair_scores(fx.settings(spark, d).select("param", "value_raw").distinct(), _articles(spark, d), engine.Options(pipeline=Pipeline()))


@query(oracle.MATCHED + "SELECT param, value_raw, article_id, round(score, 6) AS score FROM scored")
def m16_m30_aggregate(spark, d):
    return rank.aggregate_matchers(_hits(spark, d)).withColumn("score", F.round("score", 6))


_OF_SNAPSHOT = "(SELECT snapshot_id, article_id, sum(score) AS score FROM (SELECT DISTINCT snapshot_id, param, value_raw FROM settings) s JOIN scored c USING (param, value_raw) GROUP BY ALL)"


@query(oracle.MATCHED + f"SELECT snapshot_id, article_id, round(score, 6) AS score, rank FROM {oracle.top(_OF_SNAPSHOT, 'snapshot_id', 3)} t")
def m31_m33_snapshot_topk(spark, d):
    scored = rank.aggregate_matchers(_hits(spark, d))
    return rank.top_k(rank.aggregate_snapshot(fx.settings(spark, d), scored), 3, ["snapshot_id"]).withColumn("score", F.round("score", 6))


_BY = "(SELECT '{p}' AS policy, param, value_raw, article_id FROM (SELECT *, row_number() OVER (PARTITION BY param, value_raw ORDER BY {o}round(score, 9) DESC, article_id) AS rn FROM scored {j}) y WHERE rn = 1)"
_POLICIES = " UNION ALL ".join(
    "SELECT * FROM " + _BY.format(p=p, o=o, j=j) for p, o, j in (
        ("score", "", ""), ("popularity", "popularity DESC, ", "JOIN (SELECT article_id, count(*) AS popularity FROM scored GROUP BY article_id) x USING (article_id)"),
        ("guideline", "guideline DESC, ", "JOIN (SELECT p_partkey AS article_id, floor(p_retailprice) AS guideline FROM part) x USING (article_id)"),
        ("feedback", "feedback DESC, ", "JOIN (SELECT p_partkey AS article_id, p_partkey * 7 % 11 - 5 AS feedback FROM part) x USING (article_id)"),
    )
)


@query(oracle.MATCHED + _POLICIES)
def m32_policies(spark, d):
    """The best article of each pair by score, by popularity (how often an article fires), by an expert's guideline and by customers' votes."""
    scored = written(rank.aggregate_matchers(_hits(spark, d)))
    part = table(spark, d, "part")
    extra = {
        "popularity": scored.groupBy("article_id").agg(F.count(F.lit(1)).alias("popularity")),
        "guideline": part.select(F.col("p_partkey").alias("article_id"), F.floor("p_retailprice").alias("guideline")),  # dearer parts first
        "feedback": part.select(F.col("p_partkey").alias("article_id"), (F.col("p_partkey") * 7 % 11 - 5).alias("feedback")),  # votes for less votes against
    }
    ways = [rank.rank(scored, ["param", "value_raw"], 1, p, extra.get(p)).select(F.lit(p).alias("policy"), "param", "value_raw", "article_id") for p in ("score", *extra)]
    return reduce(DataFrame.unionByName, ways)


@query()
def m34_relevant(spark, d):
    """The ranking of all pairs, filtered by the classes that a classifier of titles predicts."""
    scored = rank.aggregate_matchers(_hits(spark, d))
    return rank.top_k(rank.filter_relevant(scored, predicted_kinds(spark, d)), 3, ["param", "value_raw"])


_GRID = [(1.0, 0.25), (1.0, 1.0), (0.0, 1.0), (1.0, 0.0)]
_SWEPT = "(SELECT a AS w_exact, b AS w_proximity, param, value_raw, article_id, sum(score * CASE matcher WHEN 'exact' THEN a ELSE b END) AS score FROM hits, (VALUES " + ", ".join(f"({a}::DOUBLE, {b}::DOUBLE)" for a, b in _GRID) + ") g(a, b) GROUP BY ALL HAVING sum(score * CASE matcher WHEN 'exact' THEN a ELSE b END) > 0)"


@query(oracle.MATCHED + f"SELECT w_exact, w_proximity, param, value_raw, article_id FROM {oracle.top(_SWEPT, 'w_exact, w_proximity, param, value_raw', 1)} t")
def m35_sweep(spark, d):
    """The first article of every pair under each pair of weights."""
    return rank.sweep_weights(_hits(spark, d), _GRID, 1).select("w_exact", "w_proximity", "param", "value_raw", "article_id")


# --- learning --------------------------------------------------------------------------------------------------


def labelled_titles(spark, d, task: str = "quality"):
    """(doc_id, label, title, idx, fold) of all labelled documents."""
    docs = table(spark, d, "documents").select("doc_id", learn.first_line(F.col("text")).alias("title"))
    rows = table(spark, d, "labels").select("doc_id", F.col(task).alias("label")).join(docs, "doc_id")
    return learn.stratified_folds(learn.title_features(rows))


@query(f"SELECT doc_id, label, len(list_filter(regexp_extract_all(lower(coalesce(trim(regexp_extract(text, '([^\\n]+)', 1)), '')), '{TOKEN}'), lambda w: w NOT IN ('{_STOP}')))::INT AS words FROM documents JOIN (SELECT doc_id, quality AS label FROM labels) l USING (doc_id)".replace("\\\\n", "\\n"))
def m36_title_features(spark, d):
    return labelled_titles(spark, d).select("doc_id", "label", F.size("idx").alias("words"))


@query()
def m36b_section_features(spark, d):
    """Titles with all words of the body: more features, no better F in the reference."""
    rows = _articles(spark, d).select(F.col("article_id").alias("doc_id"), (F.col("kind") == "P").cast("int").alias("label"), "title", F.col("body").alias("problem"))
    wide = metrics.fold_mean(learn.cross_validate(learn.stratified_folds(learn.title_features(rows, extra=("problem",))))).withColumn("features", F.lit("title+problem"))
    return wide.unionByName(metrics.fold_mean(learn.cross_validate(learn.stratified_folds(learn.title_features(rows)))).withColumn("features", F.lit("title")))


@query()
def m37_sgd_folds(spark, d):
    return metrics.f_score(learn.cross_validate(labelled_titles(spark, d)))


@query()
def m38_incremental(spark, d):
    """F on a held-out fifth after each further fifth of labels, one pass of single steps."""
    rows = labelled_titles(spark, d).select("fold", "label", "idx", "doc_id").orderBy("doc_id").collect()
    test, model, out = [r for r in rows if r.fold >= 8], learn.SgdClassifier(), []
    for part in range(4):
        model.partial_fit([(r.idx, r.label) for r in rows if r.fold // 2 == part])
        tp = sum(r.label for r in test if model.predict(r.idx))
        out.append((part + 1, 2.0 * tp / max(1, tp + sum(model.predict(r.idx) for r in test) + sum(r.label for r in test) - tp)))
    return spark.createDataFrame(out, "part int, f double")


@query()
def m39_golden_section(spark, d):
    l1, l2, rate = learn.search_parameters(labelled_titles(spark, d), 10, 2.5)
    return spark.createDataFrame([(l1, l2, rate)], "l1 double, l2 double, rate double")


@query("SELECT doc_id, CAST((row_number() OVER (PARTITION BY quality ORDER BY md5(CAST(doc_id AS VARCHAR) || 'fold'), doc_id) - 1) % 10 AS INT) AS fold FROM labels JOIN documents USING (doc_id)")
def m40_folds(spark, d):
    return labelled_titles(spark, d).select("doc_id", "fold")


@query()
def m43_diagnose(spark, d):
    """Every filter, both matchers, the learned classes, the three best of each snapshot."""
    return engine.diagnose(fx.settings(spark, d), _articles(spark, d), 3, kinds=predicted_kinds(spark, d))


# --- baselines -------------------------------------------------------------------------------------------------


@query(f"SELECT snapshot_id, line_no, rule_id FROM ({fx.TRUTH}) t")
def b01_rule_engine(spark, d):
    return baselines.rule_engine(fx.settings(spark, d), fx.rules(spark, d)).select("snapshot_id", "line_no", "rule_id")


@query(f"SELECT rule_id, param FROM ({fx.RULES}) r WHERE CAST('0x' || substr(md5(CAST(rule_id AS VARCHAR)), 1, 8) AS BIGINT) < 0.02 * 4294967296.0")
def b02_restricted_rules(spark, d):
    return baselines.restricted_rules(fx.rules(spark, d)).select("rule_id", "param")


@query(f"SELECT case_id, CAST(CAST('0x' || substr(md5(CAST(case_id AS VARCHAR)), 9, 6) AS BIGINT) % 4 AS INT) AS panel FROM (SELECT DISTINCT snapshot_id AS case_id FROM ({fx.TRUTH}) t) c ORDER BY md5(CAST(case_id AS VARCHAR)), case_id LIMIT 120")
def b03_panels(spark, d):
    return baselines.panel_split(fx.truth(spark, d).select(F.col("snapshot_id").alias("case_id")).distinct())


@query(f"SELECT param, article_id, round(w * m / n, 5) AS score FROM {_SUMS} s")
def b04_keyword_tfidf(spark, d):
    return baselines.keyword_tfidf(_names(spark, d), build_index(_articles(spark, d), PLAIN)).select(F.col("query").alias("param"), "article_id", F.round("score", 5).alias("score"))


@query(
    f"""SELECT q.param, p.article_id, round(sum(ln(1 + (c.n - i.df + 0.5) / (i.df + 0.5)) * p.tf * 2.2 / (p.tf + 1.2 * (1 - 0.75 + 0.75 * l.length / c.avg_len))), 5) AS score
    FROM {_NAMES} q JOIN {_POST} p USING (term) JOIN {_IDF} i USING (term)
    JOIN (SELECT article_id, len(regexp_extract_all(body, '{TOKEN}')) AS length FROM ({fx.ARTICLES}) a) l USING (article_id),
    (SELECT count(*) AS n, avg(len(regexp_extract_all(body, '{TOKEN}'))) AS avg_len FROM ({fx.ARTICLES}) a) c GROUP BY q.param, p.article_id"""
)
def b05_bm25(spark, d):
    return baselines.bm25(_names(spark, d), build_index(_articles(spark, d), PLAIN)).select(F.col("query").alias("param"), "article_id", F.round("score", 5).alias("score"))


@query(f"SELECT r.article_id, r.param, CAST(v AS INT) AS value FROM ({fx.RULES}) r, range(0, 51) t(v) WHERE slot < 6 AND CASE op WHEN '<' THEN v < threshold WHEN '<=' THEN v <= threshold WHEN '>' THEN v > threshold WHEN '>=' THEN v >= threshold ELSE v = threshold END")
def b06_enumerate_values(spark, d):
    return baselines.enumerate_values(fx.rules(spark, d), 0, 50)


@query()
def b09_without_camel(spark, d):
    """Hits of the engine without F1."""
    options = engine.Options(pipeline=engine.Options().pipeline.without("F1"))
    return engine.pair_scores(fx.settings(spark, d), _articles(spark, d), options).groupBy("matcher").agg(F.count(F.lit(1)).alias("hits"))


@query(oracle.MATCHED + f"SELECT param, value_raw, article_id, round(score, 6) AS score, rank FROM {oracle.top('exact_hits', 'param, value_raw', 3)} t")
def b10_exact_only(spark, d):
    return engine.diagnose(fx.settings(spark, d), _articles(spark, d), 3, engine.Options(pipeline=Pipeline(), proximity=False), per="pair").withColumn("score", F.round("score", 6))


@query()
def b11_other_learners(spark, d):
    """Mean F of six learners over ten folds."""
    return metrics.fold_mean(baselines.ml_learners(written(labelled_titles(spark, d).where("title <> ''")), 10), ("learner",))


@query()
def b12_batch_refit(spark, d):
    """F after refitting from nothing at each size, beside m38_incremental."""
    rows = labelled_titles(spark, d).select("fold", "label", "idx", "doc_id").orderBy("doc_id").collect()
    test, out = [r for r in rows if r.fold >= 8], []
    for part in range(4):
        model = learn.SgdClassifier().fit([(r.idx, r.label) for r in rows if r.fold // 2 <= part])
        tp = sum(r.label for r in test if model.predict(r.idx))
        out.append((part + 1, 2.0 * tp / max(1, tp + sum(model.predict(r.idx) for r in test) + sum(r.label for r in test) - tp)))
    return spark.createDataFrame(out, "part int, f double")


# --- measures that need no workload ----------------------------------------------------------------------------

both("a12_errors_per_snapshot", f"SELECT avg(n) AS errors, count(*) AS snapshots FROM (SELECT snapshot_id, count(DISTINCT article_id) AS n FROM ({fx.TRUTH}) t GROUP BY snapshot_id) x")


@query(f"SELECT avg(CASE WHEN n <= 6 THEN 1.0 ELSE 0.0 END) AS at_most_six, quantile_cont(n, 0.5) AS median_terms, count(*) AS queries FROM (SELECT param, max(n) AS n FROM {_NAMES} q GROUP BY param) x")
def a13_terms_per_query(spark, d):
    return metrics.terms_per_query(Q.name_queries(fx.settings(spark, d)))


@query()
def a14_index_size(spark, d):
    a = _articles(spark, d)
    dictionary = synonyms(spark, a)
    return metrics.index_size({"plain": PLAIN.apply(a), "no_camel": PLAIN.without("F1").apply(a), "no_stop": PLAIN.without("F4").apply(a), "hints": Pipeline().apply(a), "synonyms": Pipeline(("F1", "F3", "F4", "F6", "F7"), synonyms=dictionary).apply(a)})


@query(f"SELECT param, max(n) AS n, CAST(power(2, max(n)) - 1 AS BIGINT) AS variants FROM {_NAMES} q GROUP BY param")
def a15_powerset_size(spark, d):
    return metrics.powerset_size(Q.name_queries(fx.settings(spark, d))).withColumn("n", F.col("n").cast("long"))


@query(f"SELECT term, df FROM {_IDF} i ORDER BY df DESC, term LIMIT 20")
def a16_hot_terms(spark, d):
    return metrics.hot_terms(build_index(_articles(spark, d), PLAIN).dictionary)
