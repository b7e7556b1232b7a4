"""Typed values, units, comparisons in prose, and the truth of a comparison: one expression, compiled once a plan."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from .lexicon import COMPARATORS, NUMBER_WORDS, UNITS, WEAK_COMPARATORS


def _lookup(pairs, key: Column) -> Column:
    return F.element_at(F.create_map(*[F.lit(x) for pair in pairs for x in pair]), key)


def parse_value(raw: Column) -> Column:
    """struct(kind, num, bool, ver, unit, text); kind is numeric, float, boolean, version or text. Units become base units."""
    s = F.trim(raw)
    number = F.regexp_replace(F.regexp_extract(s, r"^([+-]?[0-9][0-9,]*(?:\.[0-9]+)?)", 1), ",", "")
    unit = F.lower(F.regexp_extract(s, r"^[+-]?[0-9][0-9,]*(?:\.[0-9]+)?\s*([A-Za-z]+)(?:/s| per second)?$", 1))
    word = F.array_position(F.array(*[F.lit(w) for w in NUMBER_WORDS]), F.lower(s))
    version = s.rlike(r"^[0-9]+(\.[0-9]+){2,}$")
    boolean = F.lower(s).isin("true", "false", "on", "off", "yes", "no")
    hexed = F.lower(s).rlike(r"^0x[0-9a-f]+$")
    factor = F.coalesce(_lookup([(u, float(f)) for u, _, f in UNITS], unit), F.lit(1.0))
    plain = number.try_cast("decimal(38,9)")
    scaled = F.when(unit == "", plain).otherwise((plain.cast("double") * factor).try_cast("decimal(38,9)"))
    numeric = ~version & ~boolean & (number != "") & ((unit == "") | _lookup([(u, b) for u, b, _ in UNITS], unit).isNotNull())
    num = F.when(word > 0, word.cast("decimal(38,9)")).when(hexed, F.conv(F.substring(s, 3, 16), 16, 10).try_cast("decimal(38,9)")).when(numeric, scaled).when(boolean, F.lower(s).isin("true", "on", "yes").cast("int").cast("decimal(38,9)"))
    kind = F.when(version, "version").when(boolean, "boolean").when((word > 0) | hexed, "numeric").when(numeric, F.when(number.contains("."), "float").otherwise("numeric")).otherwise("text")
    rate = s.rlike(r"(/s| per second)$")
    return F.struct(
        kind.alias("kind"), num.alias("num"), F.when(boolean, F.lower(s).isin("true", "on", "yes")).alias("bool"),
        F.when(version, F.transform(F.split(s, r"\."), lambda x: x.try_cast("int"))).alias("ver"),
        F.when(numeric & (unit != ""), F.concat(_lookup([(u, b) for u, b, _ in UNITS], unit), F.when(rate, "/s").otherwise(""))).alias("unit"), s.alias("text"),
    )


def eval_comparison(op: Column, left: Column, right: Column, default_deviation: bool = False) -> Column:
    """Truth of left op right for two parsed values; null where they can't be compared.

    Numbers compare as numbers, a truth value with a number only for (in)equality (true is 1), versions part by part, texts
    only for (in)equality. Units must agree where both sides have one. The operator `default` is true for another value, if asked for.
    """
    versions = (left["kind"] == "version") & (right["kind"] == "version")
    numbers = left["num"].isNotNull() & right["num"].isNotNull() & (left["unit"].isNull() | right["unit"].isNull() | (left["unit"] == right["unit"]))
    numbers = numbers & (((left["kind"] == "boolean") == (right["kind"] == "boolean")) | op.isin("=", "!="))
    by = lambda a, b: (
        F.when(op == "<", a < b).when(op == "<=", a <= b).when(op == ">", a > b).when(op == ">=", a >= b).when(op == "=", a == b).when(op == "!=", a != b).when((op == "default") & F.lit(default_deviation), a != b)
    )
    text = F.when(op == "=", F.lower(left["text"]) == F.lower(right["text"])).when(op == "!=", F.lower(left["text"]) != F.lower(right["text"]))
    return F.when(versions, by(left["ver"], right["ver"])).when(numbers, by(left["num"], right["num"])).when((left["kind"] == "text") & (right["kind"] == "text"), text)


_NUMBER = r"[0-9]+(?:[.,][0-9]+)*|true|false|" + "|".join(sorted(NUMBER_WORDS, key=len, reverse=True))
_VALUE = r"((?:" + _NUMBER + r")(?: (?:" + "|".join(sorted((u for u, _, _ in UNITS if len(u) > 1), key=len, reverse=True)) + r"))?(?: per second)?)\b"


def _phrases(pairs) -> str:
    return r"\b(" + "|".join(sorted((p for p, _ in pairs), key=len, reverse=True)) + ")"


#: A comparative phrase, at most two words, and a value with an optional unit; the longest phrase first.
COMPARISON = _phrases(COMPARATORS) + r"(?: [a-z]+){0,2}? " + _VALUE
WEAK_COMPARISON = _phrases(WEAK_COMPARATORS) + " " + _VALUE


def _found(span: Column, pattern: str, pairs) -> Column:
    phrases, values = (F.regexp_extract_all(span, F.lit(pattern), F.lit(g)) for g in (1, 2))
    return F.zip_with(phrases, values, lambda p, v: F.struct(_lookup(pairs, p).alias("op"), v.alias("value")))


def comparisons(span: Column) -> Column:
    """Array of (op, value) from a lower-case span of text; an empty array if it compares nothing."""
    strong = _found(span, COMPARISON, COMPARATORS)
    return F.when(F.size(strong) > 0, strong).otherwise(_found(span, WEAK_COMPARISON, WEAK_COMPARATORS))
