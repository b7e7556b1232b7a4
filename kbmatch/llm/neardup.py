"""Near duplicates by a MinHash LSH forest, with links confirmed on full shingle sets."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .components import components, forest
from .support import Scratch, membership_filter, perhaps_in
from .textbatch import mix, shingles, words

#: Words in a shingle; percent of similarity from which documents are linked.
SHINGLE, PERCENT = 5, 75
#: Sorted orders in the forest, least common prefix of candidates in values, rows that a row is compared with in an order.
TREES, DEPTH, NEAR = 24, 4, 16
#: Of all values' lowest two bits, so many must agree in candidates: 4.2 deviations less than at the similarity itself.
AGREE = 62
#: Shingles of a region that one task confirms; larger regions go through a join of rare shingles.
REGION = 4_000_000
_HASHES = TREES * DEPTH
_R = np.random.default_rng(9_176)
_XOR, _MULTIPLY = _R.integers(0, 2**32, _HASHES, dtype=np.uint32), _R.integers(0, 2**31, _HASHES, dtype=np.uint32) * np.uint32(2) + np.uint32(1)


def _sets(texts: pa.Array) -> Iterator[np.ndarray]:
    """The sorted distinct shingles of each text."""
    for w in words(texts):
        made, offsets = shingles(w, SHINGLE)
        for a, b in zip(offsets[:-1], offsets[1:], strict=True):
            yield np.unique(made[a:b])


def _signatures(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    names = ["doc_id", "n_shingles", "digest", "signature"]
    for batch in batches:
        sizes, digests, signatures = [], [], []
        for w in words(batch.column("text")):
            made, offsets = shingles(w, SHINGLE)
            some = np.flatnonzero(np.diff(offsets))
            least = np.zeros((_HASHES, w.rows), np.uint32)
            if len(some):
                halves = made.astype(np.uint32), (made >> np.uint64(32)).astype(np.uint32)
                for k in range(_HASHES):
                    least[k, some] = np.minimum.reduceat((halves[k & 1] ^ _XOR[k]) * _MULTIPLY[k], offsets[some])
            least = np.ascontiguousarray(least.T)
            for i, (a, b) in enumerate(zip(offsets[:-1], offsets[1:], strict=True)):
                own = np.unique(made[a:b])
                sizes.append(len(own))
                digests.append(hashlib.blake2b(own.tobytes(), digest_size=16).digest() if len(own) else None)
                signatures.append(least[i].tobytes() if len(own) else None)
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(sizes, pa.int64()), pa.array(digests, pa.binary()), pa.array(signatures, pa.binary())], names)


ORDERED = "id long, n long, bucket long, deep long, s0 long, s1 long, s2 long"


def _orders(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A row for each sorted order: the bucket (least prefix), the values after it, and two bits of every value."""
    names = [x.split()[0] for x in ORDERED.split(", ")]
    for batch in batches:
        n = batch.num_rows
        if not n:
            continue
        values = np.frombuffer(b"".join(batch.column("signature").to_pylist()), np.uint32).reshape(n, TREES, DEPTH)
        low = (values.reshape(n, 3, 32) & np.uint32(3)).astype(np.uint64) << (np.arange(32, dtype=np.uint64) * np.uint64(2))
        sketch = [pa.array(np.bitwise_or.reduce(low[:, i], 1).view(np.int64)) for i in range(3)]
        for t in range(TREES):
            head = np.full(n, np.uint64(t + 1))
            for k in range(DEPTH):
                head = mix(head * np.uint64(0x9E3779B97F4A7C15) + values[:, t, k].astype(np.uint64))
            after = values[:, (t + 1) % TREES, :2].astype(np.uint64)
            deep = (after[:, 0] << np.uint64(31)) | (after[:, 1] >> np.uint64(1))
            yield pa.RecordBatch.from_arrays([batch.column("id"), batch.column("n"), pa.array(head.view(np.int64)), pa.array(deep.view(np.int64)), *sketch], names)


def _neighbours(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Pairs of a sorted run, at most NEAR rows apart, that share a bucket and whose sizes and sketches may do."""
    ones, names = np.uint64(0x5555555555555555), [x.split()[0] for x in ORDERED.split(", ")]
    before: list[np.ndarray] | None = None
    for batch in batches:
        if not batch.num_rows:
            continue
        now = [batch.column(c).to_numpy() for c in names]
        if before is not None:
            now = [np.concatenate(x) for x in zip(before, now, strict=True)]
        old = 0 if before is None else len(before[0])
        before = [x[-NEAR:] for x in now]
        ids, sizes, buckets, _, *sketch = now
        sketch = [x.view(np.uint64) for x in sketch]
        found = []
        for apart in range(1, min(NEAR, len(ids) - 1) + 1):
            j = np.arange(max(apart, old), len(ids))
            j = j[(buckets[j] == buckets[j - apart]) & (ids[j] != ids[j - apart])]
            i = j - apart
            differ = np.zeros(len(j), np.int64)
            for x in sketch:
                d = x[i] ^ x[j]
                differ += np.bitwise_count((d | (d >> np.uint64(1))) & ones)
            fits = (differ <= TREES * DEPTH - AGREE) & (100 * np.minimum(sizes[i], sizes[j]) >= PERCENT * np.maximum(sizes[i], sizes[j]))
            found.append((ids[i[fits]], ids[j[fits]]))
        if found:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*found, strict=True)], ["a", "b"])


def _candidates(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The neighbours, contracted to stars at once: a large group of copies gives no more pairs than rows."""
    return forest(_neighbours(batches))


def _sets_of(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """(id, shingles) of the documents of ids.

    Texts are read where they lie; a bit map of fixed size keeps most other texts from being hashed again.
    """
    bits = membership_filter(ids, "id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            batch = batch.filter(pa.array(perhaps_in(bits, batch.column("h").to_numpy())))
            packed = [s.tobytes() for s in _sets(batch.column("text"))]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(packed, pa.binary())], ["id", "shingles"])

    hashed = docs.where("doc_id is not null").select("doc_id", "text", F.xxhash64(F.col("doc_id").cast("long")).alias("h"))
    return hashed.mapInArrow(run, "id long, shingles binary").where("length(shingles) > 0")


def resolve(sets: list[np.ndarray]) -> np.ndarray:
    """Labels of the components of these sets under the similarity; exact.

    Overlaps of one set with all others come from lists of the sets that hold each shingle. First, one set after
    another that nothing links yet is compared with all. A link that this can miss joins two components, and one of
    them is not the largest; so then sets outside the largest component are compared with all too, until none is
    left there. Which component is the largest is asked anew each time, as joins may change it.
    """
    m = len(sets)
    sizes = np.array([len(s) for s in sets])
    flat, owner = np.concatenate(sets), np.repeat(np.arange(m), sizes)
    order = np.argsort(flat, kind="stable")
    held = owner[order]
    new = np.flatnonzero(np.concatenate([[True], flat[order][1:] != flat[order][:-1]]))
    stops = np.append(new[1:], len(flat))
    place = np.empty(len(flat), np.int64)
    place[order] = np.repeat(np.arange(len(new)), stops - new)
    ends = np.concatenate([[0], np.cumsum(sizes)])
    label, compared = np.arange(m), np.zeros(m, bool)

    def compare(i: int) -> None:
        own = place[ends[i] : ends[i + 1]]
        common = np.bincount(np.concatenate([held[new[k] : stops[k]] for k in own]), minlength=m)
        linked = np.flatnonzero(100 * common >= PERCENT * (sizes[i] + sizes - common))
        compared[i] = True
        joined = np.unique(label[linked])
        if len(joined) > 1:
            label[np.isin(label, joined)] = joined[0]

    for i in range(m):
        if (label == label[i]).sum() == 1:
            compare(i)
    while len(rest := np.flatnonzero(~compared & (label != np.bincount(label).argmax()))):
        compare(rest[0])
    return label


def _resolve_region(region: pa.Table) -> pa.Table:
    region = region.sort_by("id")
    ids = region.column("id").to_numpy()
    label = resolve([np.frombuffer(x.as_buffer(), np.uint64) for x in region.column("shingles")])
    return pa.table({"id": ids, "label": ids[label]})


def _confirm(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Those pairs whose full sets reach the similarity."""
    for batch in batches:
        good = []
        for x, y in zip(batch.column("x"), batch.column("y"), strict=True):
            common = len(np.intersect1d(np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64), assume_unique=True))
            good.append(100 * common >= PERCENT * ((len(x.as_buffer()) + len(y.as_buffer())) // 8 - common))
        yield pa.RecordBatch.from_arrays([batch.column("a"), batch.column("b")], ["a", "b"]).filter(pa.array(good, pa.bool_()))


def _rare_shingle_links(scratch: Scratch, sets: DataFrame) -> DataFrame:
    """All links (a, b) inside regions too large for one task, of (region, id, shingles).

    Shingles are put in order of rarity. Of two sets that reach similarity s, the larger one has, among its first
    n - ceil(s * n) + 1 shingles, one of the smaller one's first n - ceil(2s / (1 + s) * n) + 1. So a join on these loses no
    link, and what a shared passage has in common stands last and joins nothing.
    """

    def explode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r, i, s in zip(batch.column("region").to_pylist(), batch.column("id").to_pylist(), batch.column("shingles"), strict=True):
                s = np.frombuffer(s.as_buffer(), np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(s), r)), pa.array(np.full(len(s), i)), pa.array(s), pa.array(np.full(len(s), len(s)))], ["region", "id", "s", "n"])

    rows = scratch.keep(sets.mapInArrow(explode, "region long, id long, s long, n long"), "shingles")
    spread = rows.groupBy("region", "s").agg(F.count(F.lit(1)).alias("df"))
    ranked = rows.join(spread, ["region", "s"]).withColumn("at", F.row_number().over(Window.partitionBy("id").orderBy("df", "s")))
    t = 100 + PERCENT
    long = F.col("n") - F.ceil(F.col("n") * PERCENT / 100) + 1
    short = F.col("n") - F.ceil(F.col("n") * (2 * PERCENT) / t) + 1
    prefix = scratch.keep(ranked.where((F.col("at") <= long) & (F.col("df") > 1)).select("region", "s", "id", "n", "at", short.alias("short")), "prefixes")
    x, y = prefix.alias("x"), prefix.alias("y")
    larger = (F.col("x.n") > F.col("y.n")) | ((F.col("x.n") == F.col("y.n")) & (F.col("x.id") > F.col("y.id")))
    needed = F.ceil((F.col("x.n") + F.col("y.n")) * PERCENT / t)
    can = (F.least(F.col("x.n") - F.col("x.at"), F.col("y.n") - F.col("y.at")) + 1 >= needed) & (F.col("y.n") * 100 >= F.col("x.n") * PERCENT)
    pairs = x.join(y, (F.col("x.region") == F.col("y.region")) & (F.col("x.s") == F.col("y.s")) & larger & (F.col("y.at") <= F.col("y.short")) & can)
    pairs = scratch.keep(pairs.select(F.col("x.id").alias("a"), F.col("y.id").alias("b")).distinct(), "pairs")
    both = pairs.join(sets.select(F.col("id").alias("a"), F.col("shingles").alias("x")), "a").join(sets.select(F.col("id").alias("b"), F.col("shingles").alias("y")), "b")
    return scratch.keep(both.select("a", "b", "x", "y").mapInArrow(_confirm, "a long, b long"), "links")


def near_duplicates(docs: DataFrame, scratch: Scratch | None = None, region: int = REGION) -> DataFrame:
    """doc_id, n_shingles, component_id, kept; one row per row of docs.

    1. Shingle sets, their digests and signatures; rows of equal sets share one representative, the smallest doc_id.
    2. The forest: representatives in TREES sorted orders of their signatures. Rows near each other in an order that
       share DEPTH values or more are candidates, if their sizes and sketches allow the similarity. Where many share
       them, the values after them decide who stands next to whom, so the depth follows the region. Range
       partitions cut on these values too, so a crowded region is split over tasks.
    3. Candidates that hang together are a region. A region's full sets meet in one task, where all its links
       are found exactly; a region of more than `region` shingles is joined by rare shingles instead, exactly too.
    4. Links make components.

    Null and empty texts have no shingles and are linked with nothing. Rows that repeat a doc_id are one document for
    the links; each keeps its own n_shingles. A null doc_id is left alone, with component null.
    """
    scratch = scratch or Scratch(docs.sparkSession, "neardup")
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    made = scratch.keep(docs.mapInArrow(_signatures, "doc_id long, n_shingles long, digest binary, signature binary"), "signatures")
    classes = scratch.keep(
        made.where("digest is not null and doc_id is not null").groupBy("digest").agg(F.min("doc_id").alias("id"), F.first("n_shingles").alias("n"), F.first("signature").alias("signature")), "classes"
    )
    rows = classes.select("id", "n", "signature").mapInArrow(_orders, ORDERED)
    run = rows.repartitionByRange("bucket", "deep", "id").sortWithinPartitions("bucket", "deep", "id")
    near = run.mapInArrow(_candidates, "u long, v long").select(F.col("u").alias("a"), F.col("v").alias("b"))
    regions = scratch.keep(components(scratch, near, contracted=True), "regions")
    sets = _sets_of(docs, regions).join(regions.select("id", F.col("label").alias("region")), "id")
    sizes = regions.join(classes.select("id", "n"), "id").groupBy(F.col("label").alias("region")).agg(F.sum("n").alias("size"))
    large = scratch.keep(sizes.where(F.col("size") > region).select("region"), "large")
    sets = scratch.keep(sets.select("region", "id", "shingles"), "sets")
    small = sets.join(large, "region", "left_anti").groupBy("region").applyInArrow(_resolve_region, "id long, label long")
    labels = scratch.keep(small.groupBy("id").agg(F.min("label").alias("label")), "labels")
    if large.take(1):
        links = _rare_shingle_links(scratch, sets.join(large, "region", "left_semi"))
        labels = scratch.keep(labels.unionByName(components(scratch, links)), "labels")
    of_class = classes.select("id", "digest").join(labels, "id", "left").select("digest", F.coalesce("label", "id").alias("label"))
    out = made.select("doc_id", "n_shingles", "digest").join(scratch.keep(of_class, "class-labels"), "digest", "left")
    return out.select("doc_id", "n_shingles", F.coalesce("label", "doc_id").alias("component_id"), (F.coalesce("label", "doc_id") == F.col("doc_id")).alias("kept"))


def keep_one(docs: DataFrame) -> DataFrame:
    """One row of docs for each component, that of the smallest doc_id, with the columns of docs, whatever their names.

    Rows of a null doc_id all stay. Of rows that repeat a doc_id, one of each different text stays: they can't be told
    apart by their component, and no text may get lost; of equal ones that whose row is first as JSON.
    """
    scratch = Scratch(docs.sparkSession, "neardup")
    kept = scratch.keep(near_duplicates(docs, scratch).where("kept").groupBy("doc_id").agg(F.count(F.lit(1)).alias("rows")), "kept")
    packed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), "doc_id", "text")
    once = packed.join(kept.where("rows = 1").select("doc_id"), "doc_id", "left_semi").select("row")
    several = scratch.keep(kept.where("rows > 1").select("doc_id"), "several")
    if several.take(1):
        order = Window.partitionBy("doc_id", F.sha2("text", 256)).orderBy(F.to_json("row"))
        again = packed.join(several, "doc_id", "left_semi").withColumn("turn", F.row_number().over(order)).where("turn = 1")
        once = once.unionByName(again.select("row"))
    return once.unionByName(packed.where("doc_id is null").select("row")).select("row.*")
