"""Shared helpers: tables in the cluster's shared folder, bounded broadcast filters, ranks without one big window."""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Words are runs of anything but these ASCII separators.
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share (spark.checkpoint.dir).

    Only a session in one process may do without it; it then gets a temporary folder of its own.
    """
    context = spark.sparkContext
    folder = spark.conf.get("spark.checkpoint.dir", None) or context.getConf().get("spark.checkpoint.dir")
    if folder:
        return folder.rstrip("/")
    set_by_hand = context._jsc.sc().getCheckpointDir()
    if set_by_hand.isDefined():
        return set_by_hand.get().rstrip("/")
    if not context.master.startswith("local") or context.master.startswith("local-cluster"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
    folder = tempfile.mkdtemp(prefix="kbmatch-")
    context.setCheckpointDir(folder)
    return context._jsc.sc().getCheckpointDir().get().rstrip("/")


class Scratch:
    """Tables of one operator run in the shared folder: they cut lineage and survive lost executors."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark, self.root, self.n = spark, f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}", 0
        path = spark._jvm.org.apache.hadoop.fs.Path(self.root)
        system = path.getFileSystem(spark._jsc.hadoopConfiguration())
        system.mkdirs(path)
        system.deleteOnExit(path)  # with the application; results read from here until then

    def path(self, name: str) -> str:
        self.n += 1
        return f"{self.root}/{self.n:03d}-{name}"

    def keep(self, frame: DataFrame, name: str) -> DataFrame:
        path = self.path(name)
        frame.write.parquet(path)
        out = self.spark.read.schema(frame.schema).parquet(path)
        out._scratch_path = path
        return out

    def drop(self, *frames: DataFrame) -> None:
        """Delete tables that nothing reads any more."""
        jvm = self.spark._jvm
        for frame in frames:
            path = jvm.org.apache.hadoop.fs.Path(frame._scratch_path)
            path.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(path, True)


def rank_within(scratch: Scratch, frame: DataFrame, groups: list[str], order: list[Column], block_by: Column, blocks: int, into: str) -> DataFrame:
    """Number rows from 0 within each group in the given order, without a window over a whole group.

    `block_by` is the first sort key as a number. Its approximate quantiles cut every group into at most
    `blocks` ranges; a small table of counts gives the offset of each range. The result does not depend on
    where the cuts lie, so the sketch's error only moves the balance. The cuts are written once, because a
    sketch need not come out the same twice.
    """
    shares = [i / blocks for i in range(1, blocks)]
    keyed = frame.withColumn("_by", block_by.cast("double"))
    cuts = scratch.keep(keyed.groupBy(*groups).agg(F.array_distinct(F.percentile_approx("_by", shares, 1000)).alias("_cuts")), "cuts")
    on = [F.col(f"l.{g}").eqNullSafe(F.col(f"r.{g}")) for g in groups]
    placed = (
        keyed.alias("l").join(cuts.alias("r"), on, "left")
        .select("l.*", F.size(F.filter(F.coalesce("r._cuts", F.array().cast("array<double>")), lambda c: c < F.col("l._by"))).alias("_block"))
    )
    per_block = placed.groupBy(*groups, "_block").agg(F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy(*groups).orderBy("_block").rowsBetween(Window.unboundedPreceding, -1)
    offsets = per_block.withColumn("_offset", F.coalesce(F.sum("_n").over(before), F.lit(0)))
    within = Window.partitionBy(*groups, "_block").orderBy(*order)
    ranked = placed.withColumn("_rank", F.row_number().over(within))
    on = [F.col(f"l.{g}").eqNullSafe(F.col(f"r.{g}")) for g in groups] + [F.col("l._block") == F.col("r._block")]
    joined = ranked.alias("l").join(offsets.alias("r"), on, "left")
    return joined.select("l.*", (F.col("r._offset") + F.col("l._rank") - 1).cast("long").alias(into)).drop("_by", "_block", "_rank")


#: Fewest and most bits of the membership filter, as powers of two: 8 kB to 16 MB, so it may go to every worker.
LEAST_BITS, MOST_BITS = 16, 27


def membership_filter(ids: DataFrame, column: str) -> np.ndarray:
    """A bit map over hashed ids, about ten bits an id up to MOST_BITS; a set bit means 'perhaps'."""
    n = ids.select(column).count()
    bits_of = min(MOST_BITS, max(LEAST_BITS, (10 * n).bit_length()))
    at = F.shiftrightunsigned(F.xxhash64(F.col(column).cast("long")), 64 - bits_of)
    words = ids.select(F.shiftright(at, 6).alias("w"), F.call_function("shiftleft", F.lit(1).cast("long"), at.bitwiseAND(63).cast("int")).alias("b"))
    found = words.groupBy("w").agg(F.bit_or("b").alias("b")).toPandas()
    bits = np.zeros(1 << (bits_of - 6), np.uint64)
    bits[found["w"].to_numpy(np.int64)] = found["b"].to_numpy(np.int64).view(np.uint64)
    return bits


def perhaps_in(bits: np.ndarray, hashes: np.ndarray) -> np.ndarray:
    """Whether each xxhash64 value's bit is set."""
    at = hashes.astype(np.int64).view(np.uint64) >> np.uint64(64 - (len(bits) * 64).bit_length() + 1)
    return (bits[at >> np.uint64(6)] >> (at & np.uint64(63))) & np.uint64(1) == 1
