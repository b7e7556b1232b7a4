"""Mixing sources to target weights by systematic sampling."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .support import WORD, Scratch, rank_within

#: Weights of the sources in order, repeated.
WEIGHTS = (5, 2, 1)
#: No source may be used more than so many times over.
MOST = 3


def targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST) -> DataFrame:
    """Share the total size among sources by weight, none above `most` times its own size.

    `sizes` has (source, source_size), one row a source, so this table is small. What a source can't take goes to
    the others by weight, until none is above; that is the level at which sum(min(cap, level * weight)) is the
    total. Sorted by cap / weight, sources up to some point are full and the rest share what is left.
    """
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    cycle = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.pmod(F.row_number().over(by_name) - 1, F.lit(len(weights))) + 1).cast("int"))
    weighed = sizes.withColumn("weight", cycle).withColumn("cap", F.lit(float(most)) * F.col("source_size"))
    whole = Window.partitionBy()
    full = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").asc_nulls_last())
    left = F.sum(F.col("source_size").cast("double")).over(whole) - F.coalesce(F.sum("cap").over(full.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
    weight_left = F.sum("weight").over(full.rowsBetween(Window.currentRow, Window.unboundedFollowing))
    level = weighed.withColumns({"_level": left / weight_left, "_place": F.row_number().over(full)}).withColumn("_open", F.col("_level") * F.col("weight") < F.col("cap"))
    # the first source that isn't filled sets the level for itself and all after it
    first = F.min(F.when(F.col("_open"), F.struct("_place", "_level"))).over(whole)
    shared = first["_level"]
    return level.withColumn("target", F.least(F.col("cap"), F.coalesce(shared * F.col("weight"), F.col("cap")))).select("source", "source_size", "target")


def _fraction(text: Column) -> Column:
    """A number in [0, 1) from the first 32 bits of an MD5 digest."""
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("double") / F.lit(float(1 << 32))


def mix(docs: DataFrame, seed: str = "mix", weights: tuple[int, ...] = WEIGHTS, most: int = MOST, blocks: int = 64, scratch: Scratch | None = None) -> DataFrame:
    """Copies of each document that the mix takes.

    Returns doc_id, source, size (words; 0 for null), source_size, target, copies and taken = copies * size, one row
    per row of docs. Every document of a source expects target / source_size copies. Their prefix sums, plus one
    offset in [0, 1) per source, are laid on a line, and a document is taken once for each whole number it
    crosses: floor or ceiling of its expectation, at most `most`. Documents stand in order of size, so
    what is taken differs from the target by no more than about the source's largest document. Offsets come from
    the seed and the source's name: reruns agree. A source of no words has target 0 and none is taken; null is a
    source of its own, last in order; rows that repeat a doc_id are documents of their own.
    """
    scratch = scratch or Scratch(docs.sparkSession, "mixing")
    size = F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long")
    sized = scratch.keep(docs.select("doc_id", "source", size.alias("size")), "sizes")
    sources = scratch.keep(targets(sized.groupBy("source").agg(F.sum("size").alias("source_size")), weights, most), "targets")
    tie = F.conv(F.substring(F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))), 1, 8), 16, 10).cast("long")
    key = F.shiftleft(F.least(F.col("size"), F.lit(2**30)), 32) + F.col("_tie")
    ranked = rank_within(scratch, sized.withColumn("_tie", tie), ["source"], [F.col("size"), F.col("_tie"), F.col("doc_id")], key, blocks, "_at")
    rated = ranked.alias("l").join(sources.alias("r"), F.col("l.source").eqNullSafe(F.col("r.source")), "left").select("l.*", "r.source_size", "r.target")
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    offset = _fraction(F.concat(F.lit(f"{seed}:"), F.coalesce(F.concat(F.lit("="), "source"), F.lit(""))))
    point = lambda i: F.floor(F.col("_offset") + F.col("_rate") * i)
    copies = (point(F.col("_at") + 1) - point(F.col("_at"))).cast("long")
    out = rated.withColumns({"_rate": rate, "_offset": offset}).withColumn("copies", copies)
    return out.select("doc_id", "source", "size", "source_size", "target", "copies", (F.col("copies") * F.col("size")).alias("taken"))


def take(docs: DataFrame, seed: str = "mix", weights: tuple[int, ...] = WEIGHTS, most: int = MOST, scratch: Scratch | None = None) -> DataFrame:
    """The mix itself: each row of docs as often as mix() takes it, with the columns of docs, whatever their names.

    Rows that agree in doc_id, source and size share their copies as evenly as whole numbers allow; nulls agree with
    nulls. Rows travel as one value beside two hashes of these three, so the join and the numbering of equal rows need one
    shuffle of the texts. An empty table gives an empty one.
    """
    scratch = scratch or Scratch(docs.sparkSession, "mixing")
    named = [F.coalesce(F.col(c).cast("string"), F.lit("")) for c in ("doc_id", "source", "size")]
    nulls = [F.col(c).isNull() for c in ("doc_id", "source", "size")]
    hashes = [F.xxhash64(F.lit(salt), *named, *nulls).alias(f"k{salt}") for salt in (1, 2)]
    totals = mix(docs, seed, weights, most, scratch=scratch).select(*hashes, "copies").groupBy("k1", "k2").agg(F.sum("copies").alias("total"), F.count(F.lit(1)).alias("rows")).where("total > 0")
    size = F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long")
    packed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), "doc_id", "source", size.alias("size")).select("row", *hashes)
    joined = packed.join(totals, ["k1", "k2"])
    turn = F.row_number().over(Window.partitionBy("k1", "k2").orderBy("total"))
    copies = (F.floor(F.col("total") / F.col("rows")) + (turn <= F.pmod("total", "rows")).cast("long")).cast("int")
    return joined.withColumn("copies", copies).select("row", F.explode(F.array_repeat(F.lit(1), F.col("copies")))).select("row.*")
