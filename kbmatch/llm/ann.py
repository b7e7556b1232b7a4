"""Nearest neighbours by multiprobe p-stable hashing, with exact distances at the end."""

from __future__ import annotations

import heapq
import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .support import Scratch
from .textbatch import mix

#: Vectors that the hash is fitted on, tables, fewest hash values in a table, vectors that a bucket should hold.
SAMPLE, TABLES, LEAST_HASHES, BUCKET = 4_000, 2, 3, 512
#: A cell's width as a multiple of the distance to the k-th neighbour.
WIDTH = 1.25
#: Estimated chance, over all tables, that a neighbour's bucket is probed.
SUCCESS = 0.95
#: Vectors and queries that one task meets at a time.
BLOCK, QUERY_BLOCK = 8_192, 2_048


@dataclass
class Hashes:
    """floor((a.x + b) / width) for each of `hashes` directions in each table, with what the sample says of them."""

    directions: np.ndarray  # tables, hashes, dimension
    shifts: np.ndarray
    width: float
    sample: np.ndarray
    shrink: float = 1.0  # from distances in the sample to those among all vectors
    spread: float = 1.0  # mean squared distance from the centre
    middle: np.ndarray | None = None  # of the projections on each line
    sd: np.ndarray | None = None
    success: float = SUCCESS

    def lines(self, x: np.ndarray) -> np.ndarray:
        """Projections: tables, rows, hashes."""
        return np.einsum("thd,nd->tnh", self.directions, x)

    def cells(self, x: np.ndarray) -> np.ndarray:
        return np.floor((self.lines(x) + self.shifts[:, None, :]) / self.width).astype(np.int64)

    def buckets(self, table: int, cells: np.ndarray) -> np.ndarray:
        """One number for a row of cells; the table's number is part of it."""
        out = np.full(len(cells), table + 1, np.uint64)
        for i in range(cells.shape[1]):
            out = mix(out * np.uint64(0x9E3779B97F4A7C15) + cells[:, i].astype(np.int64).view(np.uint64))
        return out.view(np.int64)

    def radius(self, x: np.ndarray, k: int) -> np.ndarray:
        """Estimated distance from each row to its k-th neighbour among all: that in the sample, shrunk."""
        d = (x**2).sum(1)[:, None] + (self.sample**2).sum(1)[None] - 2 * x @ self.sample.T
        k = min(k, d.shape[1] - 1)
        return self.shrink * np.sqrt(np.maximum(np.partition(d, k, 1)[:, k], 1e-12))

    def probes(self, x: np.ndarray, k: int) -> Iterator[np.ndarray]:
        """Buckets to visit for each row, likeliest first, until the chance of having met a neighbour suffices.

        On each line a neighbour at distance r stands around a point between the query and the middle of all vectors:
        the further it is, compared with the spread of all, the less the query says of its place. Both follow from the
        correlation 1 - r^2 / (2 spread). A cell's chance is a difference of two normal distribution values, a bucket's
        the product over its lines; perturbed buckets come from a heap in order of that product.
        """
        tables, hashes = self.shifts.shape
        enough = 1 - (1 - self.success) ** (1 / tables)
        near = np.clip(1 - self.radius(x, k) ** 2 / (2 * self.spread), 0.0, 1 - 1e-9)[:, None]
        lines, own = self.lines(x), self.cells(x)
        for i in range(len(x)):
            visits = []
            for t in range(tables):
                at = self.middle[t] + near[i] * (lines[t, i] - self.middle[t])
                wide = np.maximum(np.sqrt(1 - near[i] ** 2) * self.sd[t], 1e-9 * self.width)
                chosen = [own[t, i]]
                options = [_likely_cells((at[h] + self.shifts[t, h]) / self.width, wide[h] / self.width) for h in range(hashes)]
                for met, cells in _best_products(options):
                    chosen.append(cells)
                    if met >= enough:
                        break
                visits.append(self.buckets(t, np.array(chosen)))
            yield np.unique(np.concatenate(visits))


def _normal(x: float) -> float:
    return 0.5 * (1 + math.erf(x / math.sqrt(2)))


def _likely_cells(at: float, wide: float, reach: float = 4.0) -> list[tuple[float, int]]:
    """(chance, cell) of the cells within `reach` deviations, likeliest first."""
    cells = range(math.floor(at - reach * wide), math.floor(at + reach * wide) + 1)
    return sorted(((_normal((c + 1 - at) / wide) - _normal((c - at) / wide), c) for c in cells), key=lambda x: (-x[0], x[1]))


def _best_products(options: list[list[tuple[float, int]]]) -> Iterator[tuple[float, list[int]]]:
    """Combinations of one option a line in order of their product, with the sum of the products so far.

    A combination's successors move one line to its next option; moving only lines from the last moved one on reaches
    each combination once.
    """
    total, first = 0.0, (0,) * len(options)
    heap = [(-math.prod(o[0][0] for o in options), first, 0)]
    while heap:
        p, at, last = heapq.heappop(heap)
        total -= p
        yield total, [o[i][1] for o, i in zip(options, at, strict=True)]
        for j in range(last, len(options)):
            if at[j] + 1 < len(options[j]) and options[j][at[j]][0] > 0:
                after = p / options[j][at[j]][0] * options[j][at[j] + 1][0]
                heapq.heappush(heap, (after, (*at[:j], at[j] + 1, *at[j + 1 :]), j))


def fit(sample: np.ndarray, rows: int, k: int, seed: int = 11) -> Hashes:
    """Hashes for `rows` vectors from a bounded sample.

    The distance to the k-th neighbour is that in the sample, shrunk by (sample / rows)^(1 / dimension), for the
    dimension that the growth from the k-th to the 2k-th neighbour shows; the cells' width follows it. A line has about
    sqrt(2 pi e) deviations over width cells that matter, so as many lines are taken as leave about BUCKET vectors in a
    bucket.
    """
    random, dimension = np.random.default_rng(seed), sample.shape[1]
    made = Hashes(np.zeros((TABLES, 0, dimension)), np.zeros((TABLES, 0)), 1.0, sample, success=SUCCESS)
    some = sample[:500]
    one, two = (float(np.median(made.radius(some, n))) for n in (k, 2 * k))
    grows = min(float(dimension), max(1.0, math.log(2) / math.log(two / one))) if two > one * (1 + 1e-9) else float(dimension)
    made.shrink = min(1.0, (len(sample) / max(1, rows)) ** (1 / grows))
    made.width = WIDTH * float(np.quantile(made.radius(some, k), 0.9)) or 1.0
    made.spread = float(((sample - sample.mean(0)) ** 2).sum(1).mean()) or 1.0
    cells = max(2.0, math.sqrt(2 * math.pi * math.e * made.spread) / made.width)
    hashes = max(LEAST_HASHES, round(math.log(max(1, rows) / BUCKET, cells)))
    made.directions, made.shifts = random.standard_normal((TABLES, hashes, dimension)), random.uniform(0, made.width, (TABLES, hashes))
    lines = made.lines(sample)
    made.middle, made.sd = lines.mean(1), lines.std(1)
    return made


def _matrix(column: pa.Array) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(column), -1) if len(column) else np.zeros((0, 1))


def _nearest(k: int):
    """For one bundle of buckets and the queries that visit any of them: each query's k nearest there, exact distances."""

    def run(vectors: pa.Table, queries: pa.Table) -> pa.Table:
        names = ["query", "found", "distance"]
        if not vectors.num_rows or not queries.num_rows:
            return pa.table([pa.array([], pa.int64()), pa.array([], pa.int64()), pa.array([], pa.float64())], names)
        vectors = vectors.sort_by("bucket")
        x, q = _matrix(vectors.column("v").combine_chunks()), _matrix(queries.column("v").combine_chunks())
        ids, asked, of = vectors.column("id").to_numpy(), queries.column("id").to_numpy(), vectors.column("bucket").to_numpy()
        visits = queries.column("visits").combine_chunks()
        visitor, visited = np.repeat(np.arange(len(q)), visits.value_lengths().to_numpy()), visits.flatten().to_numpy()
        order = np.argsort(visited, kind="stable")
        visitor, visited = visitor[order], visited[order]
        square, best = (x**2).sum(1), [(np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0))]
        buckets, first = np.unique(of, return_index=True)
        for bucket, a, b in zip(buckets, first, np.append(first[1:], len(of)), strict=True):
            who = visitor[np.searchsorted(visited, bucket) : np.searchsorted(visited, bucket, "right")]
            for c in range(0, len(who), 256):
                part = q[who[c : c + 256]]
                d = (part**2).sum(1)[:, None] + square[None, a:b] - 2 * part @ x[a:b].T
                n = min(k, b - a) - 1
                edge = np.partition(d, n, 1)[:, n] + 1e-12 * ((part**2).sum(1) + square[a:b].max())  # rounding must not cut ties
                i, j = np.nonzero(d <= edge[:, None])
                best.append((who[c + i], a + j, np.sqrt(((part[i] - x[a + j]) ** 2).sum(1))))
        i, j, d = (np.concatenate(z) for z in zip(*best, strict=True))
        same = np.unique(ids, return_inverse=True)[1]
        once = np.unique(i * len(ids) + same[j], return_index=True)[1]  # buckets of two tables may hold a vector twice
        i, j, d = i[once], j[once], d[once]
        order = np.lexsort((ids[j], d, i))
        i, j, d = i[order], j[order], d[order]
        keep = np.arange(len(i)) - np.searchsorted(i, i) < k
        return pa.table([pa.array(asked[i[keep]]), pa.array(ids[j[keep]]), pa.array(d[keep])], names)

    return run


@dataclass
class Searched:
    """The tables of one search: classes of equal vectors, the index, the queries' classes and their visits."""

    classes: DataFrame  # id, ids, v
    asked: DataFrame  # vec_id, id, v
    queries: DataFrame  # id, v
    index: DataFrame  # bucket, id, v
    probes: DataFrame  # bucket, id
    rows: int


def _prepare(vectors: DataFrame, queries: DataFrame, k: int, scratch: Scratch) -> Searched | None:
    finite = lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf")))
    usable = F.forall("v", finite) & F.exists("v", lambda x: x != 0) & F.col("vec_id").isNotNull()
    clean = lambda frame: frame.select("vec_id", F.col("embedding").cast("array<double>").alias("v")).where(usable)
    usual = clean(vectors).groupBy(F.size("v").alias("n")).count().orderBy(F.desc("count"), "n").first()
    if usual is None:
        return None
    same = F.size("v") == usual.n
    few = Window.partitionBy("v").orderBy("vec_id")
    members = clean(vectors).where(same).distinct().withColumn("_n", F.row_number().over(few)).where(F.col("_n") <= k + 1)
    classes = scratch.keep(members.groupBy("v").agg(F.sort_array(F.collect_list("vec_id")).alias("ids")).withColumn("id", F.col("ids")[0]), "classes")
    asked = clean(queries).where(same).distinct().join(classes.select("v", "id"), "v", "left").withColumn("id", F.coalesce("id", -1 - F.col("vec_id")))
    asked = scratch.keep(asked, "asked")
    distinct = scratch.keep(asked.groupBy("id").agg(F.first("v").alias("v")), "queries")
    total = classes.count()
    sample = classes.orderBy(F.xxhash64("id")).select("v").limit(SAMPLE).toPandas()["v"]
    hashes = fit(np.array(sample.tolist(), np.float64), total, k + 1)

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                cells = hashes.cells(_matrix(batch.column("v")))
                for t in range(len(cells)):
                    yield pa.RecordBatch.from_arrays([pa.array(hashes.buckets(t, cells[t])), batch.column("id"), batch.column("v")], ["bucket", "id", "v"])

    def visit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a in range(0, batch.num_rows, 64):
                part = batch.slice(a, 64)
                visits = list(hashes.probes(_matrix(part.column("v")), k + 1))
                at = np.repeat(np.arange(len(visits)), [len(v) for v in visits])
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(visits)), part.column("id").take(pa.array(at))], ["bucket", "id"])

    index = scratch.keep(classes.select("id", "v").mapInArrow(place, "bucket long, id long, v array<double>"), "index")
    spread = distinct.select("id", "v").repartition(vectors.sparkSession.sparkContext.defaultParallelism, "id")  # few rows, but each costs a heap
    return Searched(classes, asked, distinct, index, scratch.keep(spread.mapInArrow(visit, "bucket long, id long"), "probes"), total)


def _best(vectors: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """(query, found, distance): the k nearest over all bundles; `vectors` has (bundle, turn, bucket, id, v), `queries` (bundle, turn, id, v, visits)."""
    keys = ["bundle", "turn"]
    met = vectors.select(*keys, "bucket", "id", "v").groupBy(*keys).cogroup(queries.select(*keys, "id", "v", "visits").groupBy(*keys)).applyInArrow(_nearest(k), "query long, found long, distance double")
    nearest = Window.partitionBy("query").orderBy("distance", "found")
    return met.distinct().withColumn("_n", F.row_number().over(nearest)).where(F.col("_n") <= k).drop("_n")


def _deal(n: Column, mine: bool) -> Column:
    """A row's own part of n, or a copy of it for each part."""
    return F.pmod(F.xxhash64("id"), n) if mine else F.explode(F.sequence(F.lit(0).cast("long"), n - 1))


def share_met(vectors: DataFrame, queries: DataFrame, k: int = 10) -> float:
    """The mean share of all distinct vectors that a query's visits meet in one table."""
    own = _prepare(vectors, queries, k, Scratch(vectors.sparkSession, "ann"))
    sizes = own.index.groupBy("bucket").agg(F.count(F.lit(1)).alias("n"))
    return own.probes.join(sizes, "bucket").agg(F.sum("n").alias("n")).first().n / (TABLES * own.rows * own.queries.count())


def search(vectors: DataFrame, queries: DataFrame, k: int = 10, scratch: Scratch | None = None) -> DataFrame:
    """query_id, rank, vec_id, score: the k nearest vectors found for each query, nearest first, ties to the smaller vec_id.

    `vectors` and `queries` have (vec_id, embedding) and may have other columns; a query's own vec_id is no candidate.
    Vectors that are null, zero, empty or hold a null or non-finite component take no part, nor do those of another
    length than most; a null vec_id takes no part; an empty table gives no rows. Repeated rows count once. Equal vectors
    are one class, represented by their k + 1 smallest ids, so many copies cost no more than one. Every class is in the
    index; only cell width and chances come from a sample. Buckets meet their queries in bundles
    of about BLOCK vectors, of which a hot bucket takes many. A query for which fewer than k + 1 ids were found meets all vectors, in blocks too.
    """
    spark = vectors.sparkSession
    scratch = scratch or Scratch(spark, "ann")
    own = _prepare(vectors, queries, k, scratch)
    if own is None:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    sizes = own.index.groupBy("bucket").agg(F.count(F.lit(1)).alias("n"))
    shape = scratch.keep(sizes.select("bucket", F.ceil(F.col("n") / BLOCK).alias("blocks")), "shape")
    parts = lambda rows, size: F.lit(max(1, -(-rows // size))).cast("long")
    bundle, turns = F.pmod(F.xxhash64("bucket", "block"), parts(TABLES * own.rows, BLOCK)), parts(own.queries.count(), QUERY_BLOCK)
    one = own.index.join(shape, "bucket").withColumn("block", _deal(F.col("blocks"), True)).withColumn("bundle", bundle).withColumn("turn", _deal(turns, False))
    seen = own.probes.join(shape, "bucket").withColumn("block", _deal(F.col("blocks"), False)).groupBy(bundle.alias("bundle"), "id").agg(F.collect_set("bucket").alias("visits"))
    two = seen.join(own.queries, "id").withColumn("turn", _deal(turns, True))
    near = scratch.keep(_best(one, two, k + 1), "found")
    wide = near.join(own.classes.select(F.col("id").alias("found"), F.size("ids").alias("held")), "found").groupBy("query").agg(F.sum("held").alias("held"))
    short = scratch.keep(own.queries.join(wide, own.queries.id == wide.query, "left").where(F.coalesce("held", F.lit(0)) < k + 1).select("id", "v"), "short")
    left = short.count()
    if left:
        turns, none = parts(left, QUERY_BLOCK), F.lit(0).cast("long")
        every = own.classes.withColumns({"bucket": none, "bundle": _deal(parts(own.rows, BLOCK), True)}).withColumn("turn", _deal(turns, False))
        some = short.withColumns({"visits": F.array(none), "turn": _deal(turns, True)}).withColumn("bundle", _deal(parts(own.rows, BLOCK), False))
        again = scratch.keep(_best(every, some, k + 1), "again")
        near = near.join(short.select(F.col("id").alias("query")), "query", "left_anti").unionByName(again)
    ids = near.join(own.classes.select(F.col("id").alias("found"), "ids"), "found").select("query", "distance", F.explode("ids").alias("found"))
    per_query = Window.partitionBy("query_id").orderBy("score", "vec_id")
    rows = own.asked.select(F.col("vec_id").alias("query_id"), F.col("id").alias("query")).join(ids, "query").where("found <> query_id")
    rows = rows.select("query_id", F.col("found").alias("vec_id"), F.col("distance").alias("score")).withColumn("rank", F.row_number().over(per_query)).where(F.col("rank") <= k)
    return rows.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
