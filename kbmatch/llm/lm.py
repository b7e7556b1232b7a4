"""A hashed maximum-entropy language model with class-factored softmax, and the unigram score beside it."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .support import Scratch
from .textbatch import Words, mix, words

#: Words with a softmax of their own in frequency classes; classes of all other words, by their first two bytes.
CLASSES, MEMBERS, OTHERS = 16, 32, 16
#: At most so many of the most frequent words: those whose counts and hashes every worker holds; rarer words meet their counts in a join.
HEAD = 1 << 17
#: Most frequent words that count as themselves in a context; others count as their class.
CONTEXT = 4_096
#: Hashed rows of class weights and of member weights.
CLASS_BITS, MEMBER_BITS = 14, 15
#: Rounds of training; each position of every document is stepped on in one of them.
ROUNDS, MINIBATCH, RATE = 2, 4_096, 0.25
#: Tokens of a training task, unless cores would lie idle: each sends a whole model, so many small ones would write more than they read.
SHARE = 2_000_000
#: Leading bits of a hash by which the head is looked up; slots of a minibatch that occur more often than MANY are summed one by one.
BUCKET_BITS, MANY = 18, 32
#: Widest range of logits, in natural logarithms, that one shift keeps within single precision.
RANGE = 60
#: Added to each count.
ADD = 0.1
_END, _START = np.uint64(0x5851F42D4C957F2D), np.uint64(0x14057B7EF767814F)
_ALL = CLASSES + OTHERS


def held_out(doc_id: Column) -> Column:
    """Rows that nothing is learned from: crc32(doc_id as text) mod 10 is 0."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 10 == 0, F.lit(False))


@dataclass
class Tokens:
    """Words of some rows, each row closed by an end."""

    hash: np.ndarray
    group: np.ndarray  # class among OTHERS by the first two bytes
    offsets: np.ndarray


def tokens(w: Words) -> Tokens:
    offsets = w.offsets + np.arange(w.rows + 1)
    place = np.arange(len(w.hash)) + np.repeat(np.arange(w.rows), w.counts)
    hashed, group = np.full(offsets[-1], _END), np.zeros(offsets[-1], np.int64)
    hashed[place] = w.hash
    second = np.where(w.end - w.start > 1, w.data[np.minimum(w.start + 1, max(0, len(w.data) - 1))], 0) if len(w.start) else np.zeros(0, np.uint8)
    low = lambda b: np.where((b >= 65) & (b <= 90), b + 32, b).astype(np.uint64)
    group[place] = (mix(low(w.data[w.start]) * np.uint64(256) + low(second)) >> np.uint64(40)).astype(np.int64) % OTHERS
    return Tokens(hashed, group, offsets)


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    size = 0

    def merged():
        h, g, c = (np.concatenate(x) for x in zip(*held, strict=True))
        ids, first, back = np.unique(h, return_index=True, return_inverse=True)
        return ids, g[first], np.bincount(back, c).astype(np.int64)

    def out(x):
        return pa.RecordBatch.from_arrays([pa.array(x[0].view(np.int64)), pa.array(x[1]), pa.array(x[2])], ["h", "g", "c"])

    for batch in batches:
        for w in words(batch.column("text")):
            t = tokens(w)
            ids, first, n = np.unique(t.hash, return_index=True, return_counts=True)
            held.append((ids, t.group[first], n))
            size += len(ids)
            if size > 1_500_000:
                held = [merged()]
                size = len(held[0][0])
                if size > 1_000_000:
                    yield out(held.pop())
                    size = 0
    if held:
        yield out(merged())


@dataclass
class Vocabulary:
    """Counts of the head, sorted by hash, and sums over all words."""

    hash: np.ndarray
    count: np.ndarray
    rank: np.ndarray  # by count, 0 for the most frequent word
    total: int
    distinct: int
    other_mass: np.ndarray  # for each class of OTHERS: sum of its words' counts + ADD, and ADD for unseen words

    def look(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rank and count; rank is past the head's end for other words."""
        first, hashed, rank, count = self._buckets
        at = first[h >> np.uint64(64 - BUCKET_BITS)]
        below = np.flatnonzero(hashed[at] < h)
        while len(below):  # a bucket holds few words
            at[below] += 1
            below = below[hashed[at[below]] < h[below]]
        hit = hashed[at] == h
        return np.where(hit, rank[at], HEAD), np.where(hit, count[at], 0)

    @cached_property
    def _buckets(self) -> tuple[np.ndarray, ...]:
        """Where each bucket of leading bits starts in the head, and the head with an end that is no word; made where it is used."""
        first = np.searchsorted(self.hash, np.arange(1 << BUCKET_BITS, dtype=np.uint64) << np.uint64(64 - BUCKET_BITS))
        return first, np.append(self.hash, ~np.uint64(0)), np.append(self.rank, HEAD), np.append(self.count, 0)


@dataclass
class Model:
    by_class: np.ndarray
    by_member: np.ndarray

    @classmethod
    def new(cls) -> Model:
        return cls(np.zeros((1 << CLASS_BITS, _ALL), np.float32), np.zeros((1 << MEMBER_BITS, MEMBERS), np.float32))


def _contexts(t: Tokens, rank: np.ndarray, place: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Hashed features of the positions `at`: the word before, the two before, skips of one and two words, and a constant; `place` is every position's place in its row."""
    sign = np.where(rank < CONTEXT, t.hash, mix(np.arange(OTHERS, dtype=np.uint64) + np.uint64(77))[t.group])
    before = lambda k: np.where(place[at] >= k, sign[np.maximum(at - k, 0)], _START)
    one, two, three = before(1), before(2), before(3)
    u = np.uint64
    return np.stack([np.full(len(at), mix(u(5) + np.zeros(1, u))[0]), mix(one + u(1)), mix(two + u(2)), mix(three + u(3)), mix(one * u(3) + two + u(4)), mix(one * u(5) + three + u(6))])


def _slots(features: np.ndarray, klass: np.ndarray | None) -> np.ndarray:
    if klass is None:
        return (features >> np.uint64(64 - CLASS_BITS)).astype(np.int32)
    return (mix(features ^ ((klass.astype(np.uint64) + np.uint64(1)) << np.uint64(32))) >> np.uint64(64 - MEMBER_BITS)).astype(np.int32)


def _logits(weights: np.ndarray, slots: np.ndarray) -> np.ndarray:
    out = np.take(weights, slots[0], axis=0)
    for s in slots[1:]:
        out += np.take(weights, s, axis=0)
    return out


def _exp(x: np.ndarray) -> np.ndarray:
    """exp of the rows, in place, each less a shift that keeps it in range: one for all rows where that does; then their sums."""
    most = x.max(initial=-np.inf)
    x -= most if most - x.min(initial=np.inf) <= RANGE else x.max(1, keepdims=True)
    np.exp(x, out=x)
    return x @ np.ones(x.shape[1], x.dtype)


def _log_probabilities(logits: np.ndarray, target: np.ndarray) -> np.ndarray:
    """The log of each row's softmax at its target."""
    own = logits[np.arange(len(target)), target]
    most = logits.max(1)
    logits -= most[:, None]
    np.exp(logits, out=logits)
    return own - most - np.log(logits @ np.ones(logits.shape[1], logits.dtype))


def _sums_by_slot(rows: np.ndarray, slots: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The slots that occur, in order, and the sum of the rows at each; rows[i % len(rows)] belongs to the i-th slot.

    Most slots occur once. The second rows of all others are added at once, then the third ones and so on.
    """
    flat = slots.astype(np.uint16).reshape(-1)  # at most 16 bits, which sort by digits
    order = np.argsort(flat, kind="stable")
    flat, order = flat[order], order % len(rows)
    first = np.flatnonzero(np.concatenate([[True], flat[1:] != flat[:-1]]))
    size = np.diff(np.append(first, len(flat)))
    out = np.take(rows, order[first], axis=0)
    more, k = np.flatnonzero((size > 1) & (size <= MANY)), 1
    while len(more):
        out[more] += np.take(rows, order[first[more] + k], axis=0)
        k += 1
        more = more[size[more] > k]
    for i in np.flatnonzero(size > MANY).tolist():
        out[i] = np.ones(size[i], rows.dtype) @ np.take(rows, order[first[i] : first[i] + size[i]], axis=0)
    return flat[first].astype(np.int64), out


def _step(weights: np.ndarray, squares: np.ndarray, slots: np.ndarray, target: np.ndarray) -> None:
    """One step on a minibatch, with a rate that falls with each weight's own gradients."""
    gradient = _logits(weights, slots)
    gradient *= (1 / _exp(gradient))[:, None]
    gradient[np.arange(len(target)), target] -= 1
    at, sums = _sums_by_slot(gradient, slots)
    sums /= 16
    own = np.take(squares, at, axis=0)
    own += sums * sums
    squares[at] = own
    own += np.float32(1e-2)
    sums *= np.float32(RATE)
    sums /= np.sqrt(own, out=own)
    weights[at] = np.subtract(np.take(weights, at, axis=0), sums, out=sums)


def _trainer(model: Model, vocabulary: Vocabulary, turn: int, parts: int, spread: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        mine = Model(model.by_class.copy(), model.by_member.copy())
        squares = np.full_like(mine.by_class, 1e-3), np.full_like(mine.by_member, 1e-3)
        held: list[tuple] = []
        seen = size = 0

        def learn() -> None:
            features, klass, member = np.concatenate([x[0] for x in held], 1), *(np.concatenate([x[i] for x in held]) for i in (1, 2))
            for a in range(0, len(klass), MINIBATCH):
                b = slice(a, a + MINIBATCH)
                _step(mine.by_class, squares[0], _slots(features[:, b], None), klass[b])
                some = np.flatnonzero(klass[b] < CLASSES)
                if len(some):
                    _step(mine.by_member, squares[1], _slots(features[:, b][:, some], klass[b][some]), member[b][some])

        for batch in batches:
            for w in words(batch.column("text")):
                t = tokens(w)
                rank, _ = vocabulary.look(t.hash)
                # a position's round is a hash of its row's length and its place in the row, whatever the batches are
                length = np.repeat(np.diff(t.offsets), np.diff(t.offsets))
                place = np.arange(len(rank)) - np.repeat(t.offsets[:-1], np.diff(t.offsets))
                at = np.flatnonzero(mix(place.astype(np.uint64) * np.uint64(31) + length.astype(np.uint64)) % np.uint64(ROUNDS) == turn)
                features = _contexts(t, rank, place, at)
                held.append((features, np.where(rank[at] < CLASSES * MEMBERS, rank[at] // MEMBERS, CLASSES + t.group[at]), rank[at] % MEMBERS))
                size += len(at)
                seen += len(at)
                if size >= 4 * MINIBATCH:
                    learn()
                    held, size = [], 0
        if size:
            learn()
        if seen:
            salt = int(mix(np.array([seen], np.uint64))[0] % np.uint64(spread))
            flat = np.concatenate([mine.by_class.reshape(-1), mine.by_member.reshape(-1)])
            blocks = np.array_split(flat, parts)
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.arange(parts)), pa.array(np.full(parts, salt)), pa.array(np.full(parts, float(seen))), pa.array([b.astype(np.float32).tobytes() for b in blocks], pa.binary())],
                ["block", "salt", "weight", "bytes"],
            )

    return run


def _average(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Weighted means by block of a stream of rows; memory is one row a block."""
    sums: dict[tuple[int, int], list] = {}
    for batch in batches:
        for block, salt, weight, raw in zip(*(batch.column(c) for c in ("block", "salt", "weight", "bytes")), strict=True):
            own = sums.setdefault((block.as_py(), salt.as_py()), [0.0, 0.0])
            own[0] += weight.as_py()
            own[1] = own[1] + weight.as_py() * np.frombuffer(raw.as_buffer(), np.float32).astype(np.float64)
    if sums:
        yield pa.RecordBatch.from_arrays(
            [pa.array([k[0] for k in sums]), pa.array([k[1] for k in sums]), pa.array([v[0] for v in sums.values()]), pa.array([(v[1] / v[0]).astype(np.float32).tobytes() for v in sums.values()], pa.binary())],
            ["block", "salt", "weight", "bytes"],
        )


def train(scratch: Scratch, docs: DataFrame) -> tuple[Model, Vocabulary, DataFrame]:
    """The model, the head of the vocabulary and the table of all counts (h, g, c), from all texts of docs.

    Counts are exact and cover every token. In each of ROUNDS rounds every task starts from the common weights,
    steps through its share of the positions of its own documents, and the weights come together as their mean, in two levels of
    sums by block; so what is gathered grows with the number of tasks, which small partitions share (SHARE).
    """
    counted = docs.select("text").mapInArrow(_count, "h long, g long, c long")
    counts = scratch.keep(counted.groupBy("h").agg(F.min("g").alias("g"), F.sum("c").alias("c")), "counts")
    sums = counts.groupBy("g").agg(F.sum("c").alias("c"), F.count(F.lit(1)).alias("v")).collect()
    # words by size of their count, 64 steps to a doubling: a bounded table that says from where on words fit the head
    step = F.floor(F.log2("c") * 64)
    steps = sorted(((r.s, r.n) for r in counts.groupBy(step.alias("s")).agg(F.count(F.lit(1)).alias("n")).collect()), reverse=True)
    held = np.cumsum([n for _, n in steps])
    last = int(np.searchsorted(held, HEAD, "right")) - 1
    least = steps[last][0] if last >= 0 else steps[0][0] + 1 if steps else 0  # a first step too large to hold leaves the head empty
    head = counts.where(step >= least).toPandas().sort_values(["c", "h"], ascending=[False, True])
    hashed, g, c = head["h"].to_numpy(np.int64).view(np.uint64), head["g"].to_numpy(np.int64), head["c"].to_numpy(np.int64)
    other = np.full(OTHERS, ADD)
    for r in sums:
        other[r.g] += r.c + ADD * r.v
    for i in range(min(len(c), CLASSES * MEMBERS)):
        other[g[i]] -= c[i] + ADD
    order = np.argsort(hashed)
    vocabulary = Vocabulary(hashed[order], c[order], order, sum(r.c for r in sums), sum(r.v for r in sums), other)
    model, parts, spread = Model.new(), 16, 16
    shares = docs.select("text").coalesce(max(1, docs.sparkSession.sparkContext.defaultParallelism, -(-vocabulary.total // SHARE)))  # all rows, in fewer tasks
    for turn in range(ROUNDS if len(c) else 0):
        made = shares.mapInArrow(_trainer(model, vocabulary, turn, parts, spread), "block long, salt long, weight double, bytes binary")
        some = made.repartition(parts * spread, "block", "salt").mapInArrow(_average, made.schema).withColumn("salt", F.lit(0).cast("long"))
        rows = some.repartition(parts, "block").mapInArrow(_average, made.schema).orderBy("block").collect()
        if rows:
            flat = np.concatenate([np.frombuffer(r.bytes, np.float32) for r in rows])
            cut = model.by_class.size
            model = Model(flat[:cut].reshape(model.by_class.shape), flat[cut:].reshape(model.by_member.shape))
    return model, vocabulary, counts


def _scorer(model: Model, vocabulary: Vocabulary):
    names = ["doc_id", "held_out", "n_tokens", "known", "base", "own", "rare"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n_tokens, known, base, own, rare, sizes = ([] for _ in range(6))
            for w in words(batch.column("text")):
                t = tokens(w)
                rank, count = vocabulary.look(t.hash)
                every = np.arange(len(rank))
                features = _contexts(t, rank, every - np.repeat(t.offsets[:-1], np.diff(t.offsets)), every)
                soft = rank < CLASSES * MEMBERS
                klass = np.where(soft, rank // MEMBERS, CLASSES + t.group)
                log = np.zeros(len(rank))
                for a in range(0, len(rank), 8192):
                    b = slice(a, a + 8192)
                    log[b] = _log_probabilities(_logits(model.by_class, _slots(features[:, b], None)), klass[b])
                    at = np.flatnonzero(soft[b])
                    if len(at):
                        log[a + at] += _log_probabilities(_logits(model.by_member, _slots(features[:, b][:, at], klass[b][at])), rank[b][at] % MEMBERS)
                log /= np.log(10)
                head = rank < HEAD
                counted = np.where(head, np.log10(count + ADD), 0.0)  # a rare word's own count comes from the join
                log += np.where(soft, 0.0, counted - np.log10(vocabulary.other_mass[t.group]))
                sum_of = lambda x: np.add.reduceat(x, t.offsets[:-1])
                n_tokens.append(np.diff(t.offsets))
                known.append(sum_of((head & (count > 0)).astype(np.int64)))
                base.append(sum_of(counted))
                own.append(sum_of(log))
                sizes.append(sum_of((~head).astype(np.int64)))
                rare.append(t.hash[~head])
            flat = np.concatenate([*rare, np.zeros(0, np.uint64)]).view(np.int64)
            ends = np.concatenate([[0], np.cumsum(np.concatenate([*sizes, np.zeros(0, np.int64)]))]).astype(np.int32)
            columns = [pa.array(np.concatenate([*x, np.zeros(0, kind)]).astype(kind)) for x, kind in ((n_tokens, np.int64), (known, np.int64), (base, np.float64), (own, np.float64))]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("held_out"), *columns, pa.ListArray.from_arrays(pa.array(ends), pa.array(flat))], names)

    return run


def score(docs: DataFrame, scratch: Scratch | None = None) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score; one row per row of docs.

    Learns from the rows outside the held-out tenth. A token's probability is that of its class in its context
    times, for the CLASSES * MEMBERS most frequent words, a second softmax inside the class, and for all
    others (count + ADD) over the class's mass, so the probabilities of all known words and one unseen word a class add
    up to 1. The unigram score uses the same counts over the whole vocabulary. Null and empty texts are one end
    token. Rows that repeat count as often as they stand. A null doc_id is learned from.
    """
    scratch = scratch or Scratch(docs.sparkSession, "lm")
    rows = docs.select("doc_id", "text", held_out(F.col("doc_id")).alias("held_out"))
    model, vocabulary, counts = train(scratch, rows.where(~F.col("held_out")))
    kept = rows.select("doc_id", "held_out", "text").mapInArrow(_scorer(model, vocabulary), "doc_id long, held_out boolean, n_tokens long, known long, base double, own double, rare array<long>")
    scored = scratch.keep(kept.withColumn("row", F.monotonically_increasing_id()), "scored")  # written, so row stays
    rare = scored.select("row", F.explode("rare").alias("h")).join(counts.select("h", "c"), "h", "left")
    rare = rare.select("row", F.log10(F.coalesce("c", F.lit(0)) + F.lit(ADD)).alias("l"), F.col("c").isNotNull().cast("long").alias("k"))
    sums = rare.groupBy("row").agg(F.sum("l").alias("l"), F.sum("k").alias("k"))
    joined = scored.drop("rare").join(sums, "row", "left").withColumns({"l": F.coalesce("l", F.lit(0.0)), "k": F.coalesce("k", F.lit(0))})
    every = float(np.log10(vocabulary.total + ADD * (vocabulary.distinct + 1)))
    return joined.select(
        "doc_id", "held_out", "n_tokens", (F.col("known") + F.col("k")).alias("n_known"), F.lit(vocabulary.total).cast("long").alias("train_tokens"),
        (F.col("base") + F.col("l") - F.col("n_tokens") * F.lit(every)).alias("base_score"), (F.col("own") + F.col("l")).alias("score"),
    )
