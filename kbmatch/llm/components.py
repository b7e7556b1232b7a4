"""Connected components of an edge table, with the smallest id as label."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .support import Scratch


def forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The edges of each batch as stars around the smallest id of each of its components."""
    for batch in batches:
        a, b = (batch.column(i).to_numpy(zero_copy_only=False) for i in (0, 1))
        if not len(a):
            continue
        ids, flat = np.unique(np.concatenate([a, b]), return_inverse=True)
        u, v = flat[: len(a)], flat[len(a) :]
        label = np.arange(len(ids))
        while True:
            low = np.minimum(label[u], label[v])
            new = label.copy()
            np.minimum.at(new, label[u], low)
            np.minimum.at(new, label[v], low)
            while (jumped := new[new] != new).any():
                new = np.where(jumped, new[new], new)
            new = new[label]
            if (new == label).all():
                break
            label = new
        away = label != np.arange(len(ids))
        yield pa.RecordBatch.from_arrays([pa.array(ids[away]), pa.array(ids[label[away]])], ["u", "v"])


def components(scratch: Scratch, edges: DataFrame, most_rounds: int = 60, contracted: bool = False) -> DataFrame:
    """(id, label) of every id in the edges (a, b); label is the smallest id that can be reached.

    Batches are first contracted where they lie, unless they come `contracted` from Python: a second Python step in a
    stage doubles its workers, and each holds its memory. Then large stars and small stars alternate: every node points its
    larger, then its smaller neighbours at the smallest one, until nothing changes. A round is a minimum per node,
    taken partly before the shuffle, and a join that may be split on hubs; no adjacency list is gathered. Each
    round is a table in the shared folder.
    """
    stars = edges.select(F.col("a").cast("long").alias("u"), F.col("b").cast("long").alias("v")).where("u <> v")
    stars = stars if contracted else stars.mapInArrow(forest, "u long, v long")
    now, mark = scratch.keep(stars.distinct(), "edges"), None
    for _ in range(most_rounds):
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = scratch.keep(large.where("u <> v").distinct(), "large")  # u is the larger id from here on
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(low.select("u", F.col("m").alias("v")))
        after = scratch.keep(small.where("u <> v").distinct(), "small")
        scratch.drop(now, large)
        now = after
        sums = now.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
        if mark == (sums.n, sums.h):
            break
        mark = (sums.n, sums.h)
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("u").alias("id"), F.col("v").alias("label")).unionByName(now.select(F.col("v").alias("id"), F.col("v").alias("label")).distinct())
