"""Token streams as arrays of (pos, term, kind), built from column expressions only."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from .lexicon import NUMBER_WORDS, STOP_WORDS

#: Numbers with their separators stay whole; else runs of letters, digits and underscores.
TOKEN = r"[0-9]+(?:[.,][0-9]+)+|[\p{L}\p{N}_]+"
SENTENCE = r"[.!?]+\s+|\n+"


def tokens(text: Column) -> Column:
    """M6: tokens in order; positions count from 1. Null gives an empty array."""
    return F.coalesce(F.regexp_extract_all(text, F.lit(TOKEN), F.lit(0)), F.array().cast("array<string>"))


def stream(text: Column) -> Column:
    """M6: array of (pos, term, kind)."""
    return F.transform(tokens(text), lambda t, i: F.struct((i + 1).alias("pos"), t.alias("term"), F.lit("word").alias("kind")))


def sentences(text: Column) -> Column:
    """M7: array of (sent, tokens)."""
    return F.transform(F.split(F.coalesce(text, F.lit("")), SENTENCE), lambda s, i: F.struct((i + 1).alias("sent"), tokens(s).alias("tokens")))


def camel_parts(term: Column) -> Column:
    """the words inside a joined name; one word stays alone. Runs of capitals are one word, the last one may begin the next."""
    spaced = F.regexp_replace(F.regexp_replace(term, r"([a-z0-9])([A-Z])", "$1 $2"), r"([A-Z]+)([A-Z][a-z])", "$1 $2")
    return F.filter(F.split(F.regexp_replace(spaced, "_+", " "), " +"), lambda p: p != "")


def camel_filter(tokens: Column, positions: str = "stacked") -> Column:
    """every joined name followed by its parts, at its own position or ('sequential') at positions of their own."""
    word = lambda pos, term: F.struct(pos.alias("pos"), term.alias("term"), F.lit("word").alias("kind"))
    if positions == "stacked":
        grown = F.transform(tokens, lambda t: F.concat(F.array(t), F.when((t["kind"] == "word") & (F.size(camel_parts(t["term"])) > 1), F.transform(camel_parts(t["term"]), lambda p: word(t["pos"], p))).otherwise(F.filter(F.array(t), lambda _: F.lit(False)))))
        return F.flatten(grown)
    parts = F.flatten(F.transform(tokens, lambda t: F.when((t["kind"] == "word") & (F.size(camel_parts(t["term"])) > 1), F.concat(F.array(t["term"]), camel_parts(t["term"]))).otherwise(F.array(t["term"]))))
    return F.transform(parts, lambda p, i: word(i + 1, p))


def value_type(term: Column) -> Column:
    """The generic type of a token, or null: VERSION, FLOAT, NUMERIC, BOOLEAN. Number words are numeric."""
    low = F.lower(term)
    return (
        F.when(term.rlike(r"^[0-9]+(\.[0-9]+){2,}$"), "VERSION").when(term.rlike(r"^[0-9]{1,3}(,[0-9]{3})+(\.[0-9]+)?$"), "NUMERIC").when(term.rlike(r"^[0-9]+\.[0-9]+$"), "FLOAT")
        .when(term.rlike(r"^[0-9]+$"), "NUMERIC").when(low.rlike(r"^0x[0-9a-f]+$"), "NUMERIC").when(low.isin(*NUMBER_WORDS), "NUMERIC").when(low.isin("true", "false"), "BOOLEAN")
    )


def value_type_filter(tokens: Column, replace: bool = False) -> Column:
    """a type hint at each value's own position, beside it (index) or in its place (query)."""
    hint = lambda t: F.struct(t["pos"].alias("pos"), value_type(t["term"]).alias("term"), F.lit("hint").alias("kind"))
    typed = lambda t: (t["kind"] == "word") & value_type(t["term"]).isNotNull()
    return F.flatten(F.transform(tokens, lambda t: F.when(typed(t), F.array(hint(t)) if replace else F.array(t, hint(t))).otherwise(F.array(t))))


def lowercase_filter(tokens: Column) -> Column:
    """lower case; hints keep their capitals, so they meet no word."""
    return F.transform(tokens, lambda t: F.struct(t["pos"].alias("pos"), F.when(t["kind"] == "hint", t["term"]).otherwise(F.lower(t["term"])).alias("term"), t["kind"].alias("kind")))


def stop_filter(tokens: Column, stop: tuple[str, ...] | list[str] = STOP_WORDS) -> Column:
    """without frequent words; positions keep their holes."""
    return F.filter(tokens, lambda t: (t["kind"] == "hint") | ~F.lower(t["term"]).isin(*stop))


def ngrams(terms: Column, n: int) -> Column:
    """Runs of n terms as strings."""
    return F.when(F.size(terms) >= n, F.transform(F.sequence(F.lit(1), F.size(terms) - n + 1), lambda i: F.array_join(F.slice(terms, i, n), " "))).otherwise(F.array().cast("array<string>"))
