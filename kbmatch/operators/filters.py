"""The filter chain F1 to F8 as one composable plan; any filter can be left out."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import tokens as T
from ..functions.lexicon import STOP_WORDS
from ..functions.porter import stem_udf
from ..sources.sinks import scratch_folder

ALL = ("F1", "F2", "F3", "F4", "F5", "F6", "F7", "F8")


@dataclass(frozen=True)
class Pipeline:
    """Which filters run, with their tables: edges (src, dst) for F5, synonyms (term, synonym, origin) for F6 and F7."""

    filters: tuple[str, ...] = ("F1", "F2", "F3", "F4")
    camel_positions: str = "stacked"
    stop: tuple[str, ...] = tuple(STOP_WORDS)
    edges: DataFrame | None = field(default=None, compare=False)
    synonyms: DataFrame | None = field(default=None, compare=False)
    stem_languages: tuple[str, ...] | None = None

    def without(self, *names: str) -> Pipeline:
        """The same chain with filters left out (ablation, B9)."""
        return replace(self, filters=tuple(f for f in self.filters if f not in names))

    def for_queries(self) -> Pipeline:
        """Queries skip expansion: the index holds all synonyms already."""
        return self.without("F5", "F6", "F7")

    def stream(self, text, replace_values: bool = False):
        """F1 to F4 on a text column: array of (pos, term, kind)."""
        s = T.stream(text)
        if "F1" in self.filters:
            s = T.camel_filter(s, self.camel_positions)
        if "F2" in self.filters:
            s = T.value_type_filter(s, replace_values)
        if "F3" in self.filters:
            s = T.lowercase_filter(s)
        if "F4" in self.filters:
            s = T.stop_filter(s, self.stop)
        return s

    def apply(self, articles: DataFrame, id_col: str = "article_id", text_col: str = "body") -> DataFrame:
        """Rows (id, pos, term, kind) of all articles."""
        rows = articles.select(F.col(id_col), F.explode(self.stream(F.col(text_col))).alias("t")).select(id_col, "t.pos", "t.term", "t.kind")
        if "F5" in self.filters and self.edges is not None:
            rows = ne_filter(_written(rows), self.edges, id_col)
        for name, origin in (("F6", "corpus"), ("F7", "general")):
            if name in self.filters and self.synonyms is not None:
                rows = synonym_filter(_written(rows), self.synonyms.where(F.col("origin") == origin), id_col)
        return stem_filter(_written(rows)) if "F8" in self.filters else rows


def _written(rows: DataFrame) -> DataFrame:
    """The rows as a table in the shared folder: the filters after F4 read their input more than once, and plans would double with each."""
    path = f"{scratch_folder(rows.sparkSession, 'rows')}/t"
    rows.write.parquet(path)
    return rows.sparkSession.read.schema(rows.schema).parquet(path)


def ne_filter(rows: DataFrame, edges: DataFrame, id_col: str = "article_id", strict: DataFrame | None = None) -> DataFrame:
    """F5d: maximal runs of consecutive words along edges move to the run's first position, and the joined phrase is added there.

    A run is an island of rows whose step to the next word is an edge. `strict` is a table (phrase): only
    listed phrases are joined then. The edge table is joined on the pair of words, so it need not be broadcast.
    """
    w = Window.partitionBy(id_col).orderBy("pos", "term")
    words = rows.where("kind = 'word'")
    pairs = words.withColumns({"_next": F.lead("term").over(w), "_gap": F.lead("pos").over(w) - F.col("pos")})
    stepped = pairs.join(edges.select(F.col("src").alias("term"), F.col("dst").alias("_next"), F.lit(True).alias("_edge")), ["term", "_next"], "left")
    linked = stepped.withColumn("_link", F.coalesce(F.col("_edge") & (F.col("_gap") == 1), F.lit(False)))
    starts = linked.withColumn("_new", (~F.coalesce(F.lag("_link").over(w), F.lit(False))).cast("int"))
    runs = starts.withColumn("_run", F.sum("_new").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    joined = runs.groupBy(id_col, "_run").agg(F.min("pos").alias("_first"), F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("pos", "term"))), lambda t: t["term"]), " ").alias("_phrase"), F.count(F.lit(1)).alias("_n"))
    joined = joined.where("_n > 1")
    if strict is not None:
        joined = joined.join(strict.select(F.col("phrase").alias("_phrase")).distinct(), "_phrase", "left_semi")
    moved = runs.join(joined.select(id_col, "_run", "_first"), [id_col, "_run"], "left").select(id_col, F.coalesce("_first", "pos").alias("pos"), "term", "kind")
    phrases = joined.select(id_col, F.col("_first").alias("pos"), F.col("_phrase").alias("term"), F.lit("entity").alias("kind"))
    return moved.unionByName(phrases).unionByName(rows.where("kind <> 'word'"))


def synonym_filter(rows: DataFrame, dictionary: DataFrame, id_col: str = "article_id", entity_aware: bool = True) -> DataFrame:
    """all synonyms of a token or entity at its own position. Not entity-aware (F6c, B8): words inside an entity expand too."""
    entities = rows.where("kind = 'entity'").select(id_col, "pos").distinct()
    open_words = rows.where("kind = 'word'")
    if entity_aware:
        open_words = open_words.join(entities, [id_col, "pos"], "left_anti")
    found = open_words.unionByName(rows.where("kind = 'entity'")).join(dictionary.select("term", "synonym"), "term")
    return rows.unionByName(found.select(id_col, "pos", F.col("synonym").alias("term"), F.lit("synonym").alias("kind")))


def stem_filter(rows: DataFrame) -> DataFrame:
    """F8: terms by their stems; the stemmer sees every distinct term once."""
    stems = rows.where("kind <> 'hint'").select("term").distinct().withColumn("stem", stem_udf("term"))
    return rows.join(stems, "term", "left").withColumn("term", F.coalesce("stem", "term")).drop("stem").select(*rows.columns)
