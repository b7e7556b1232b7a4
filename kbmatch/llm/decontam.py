"""Benchmark decontamination by latent semantic retrieval and longest common subsequences."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .support import Scratch
from .textbatch import plain_words as words

#: Slots of the document frequency table.
DF_BITS = 18
#: Words in a window of a document and from one window to the next; longer passages are cut into pieces of at most a window.
WINDOW, STEP = 48, 24
#: For passages of fewer than SHORT words, further windows: for those of so many words or more, so wide, from one to the next.
NARROW, SHORT = ((1, 1, 1), (2, 2, 1), (3, 3, 1), (6, 6, 1), (12, 12, 3)), 24
#: Least cosine of a candidate; least part of a passage's words in the common subsequence; least part of its answer.
COSINE, COMMON, ANSWER = 0.35, 0.60, 0.5
#: Groups of pieces, each with a bound of its own on what a window's words can add; they change the work, not the result.
GROUPS = 8
#: Axes of a block's latent space: half as many as pieces, at most RANK, and one more for each piece of which they hold less than HELD.
RANK, HELD = 128, 0.25
#: Least length of a window's place, of 1, for its other words to learn from it; least length of what a word learns; slots of the table.
CONTEXT, LEARNED, FOLD_BITS = 0.3, 0.15, 16
#: Tasks of a pass over a block's passages; ranges of the vocabulary by which their sums come together.
PARTS, RANGES = 8, 16
#: Words of a passage without a stated answer that stand for one: its rarest.
ANSWER_WORDS = 8


def _frequencies(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """In how many texts each hash slot's words occur, as blocks of counts; one set of blocks a task."""
    counts, rows = np.zeros(1 << DF_BITS, np.int64), 0
    for batch in batches:
        rows += batch.num_rows
        for w in words(batch.column("text")):
            slot = (w.hash >> np.uint64(64 - DF_BITS)).astype(np.int64)
            ends = w.offsets.tolist()
            for i, j in zip(ends[:-1], ends[1:], strict=True):
                counts[slot[i:j]] += 1  # reads all, then writes: a slot that comes twice in a text counts once
    if rows:
        blocks = np.split(counts, 16)
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(16)), pa.array(np.full(16, rows)), pa.array([b.tobytes() for b in blocks], pa.binary())], ["block", "rows", "counts"])


def _add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sums by block of a stream; memory is one row a block."""
    sums: dict[int, list] = {}
    for batch in batches:
        for block, rows, raw in zip(*(batch.column(c) for c in ("block", "rows", "counts")), strict=True):
            own = sums.setdefault(block.as_py(), [0, np.zeros((1 << DF_BITS) // 16, np.int64)])
            own[0] += rows.as_py()
            own[1] = own[1] + np.frombuffer(raw.as_buffer(), np.int64)
    if sums:
        yield pa.RecordBatch.from_arrays([pa.array(list(sums)), pa.array([v[0] for v in sums.values()]), pa.array([v[1].tobytes() for v in sums.values()], pa.binary())], ["block", "rows", "counts"])


def inverse_frequencies(docs: DataFrame) -> tuple[np.ndarray, int]:
    """idf of each hash slot over all texts of docs, 1 + ln((n + 1) / (df + 1)), and n; the table's size is fixed."""
    made = docs.select(F.lower("text").alias("text")).mapInArrow(_frequencies, "block long, rows long, counts binary")
    rows = made.repartition(16, "block").mapInArrow(_add, made.schema).orderBy("block").collect()
    if not rows:
        return np.ones(1 << DF_BITS, np.float32), 0
    df = np.concatenate([np.frombuffer(r.counts, np.int64) for r in rows])
    return (1 + np.log((rows[0].rows + 1) / (df + 1))).astype(np.float32), rows[0].rows


def _pieces(offsets: np.ndarray) -> Iterator[tuple[int, int, int]]:
    """Row, begin and end of every piece: each row in equal parts of at most WINDOW words."""
    for row, (a, b) in enumerate(zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True)):
        parts = -(-(b - a) // WINDOW)
        for k in range(parts):
            yield row, a + (b - a) * k // parts, a + (b - a) * (k + 1) // parts


def _count_pieces(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        yield pa.RecordBatch.from_arrays([pa.array([sum(int((-(-w.counts // WINDOW)).sum()) for w in words(batch.column("text")))])], ["n"])


@dataclass
class Space:
    """Latent axes: a row of `axes` for each word of the passages, and rows of `folded` for words that documents use in their contexts."""

    vocabulary: np.ndarray  # sorted hashes
    axes: np.ndarray
    folded: np.ndarray | None = None  # of the hash slots that have a place, in order
    spot: np.ndarray | None = None  # the row of each slot in `folded`, -1 for others

    def __post_init__(self) -> None:
        if self.folded is None:
            self.folded, self.spot = np.zeros((0, self.axes.shape[1]), np.float16), np.full(1 << FOLD_BITS, -1, np.int32)


def _sketch(vocabulary: np.ndarray, idf: np.ndarray, guess: np.ndarray):
    """One pass of the range finder: A'(A guess) summed over the pieces of a task's passages, for A their TF-IDF rows; by range of words."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((len(vocabulary), guess.shape[1]))
        for batch in batches:
            for w in words(batch.column("text")):
                at = np.searchsorted(vocabulary, w.hash)
                weight = idf[w.hash >> np.uint64(64 - DF_BITS)].astype(np.float64)
                for _, a, b in _pieces(w.offsets):
                    ids, back = np.unique(at[a:b], return_inverse=True)
                    x = np.sqrt(np.bincount(back, weight[a:b] ** 2))
                    x /= np.sqrt((x * x).sum())
                    total[ids] += np.outer(x, x @ guess[ids])
        some = [(k, x.tobytes()) for k, x in enumerate(np.array_split(total, RANGES)) if x.any()]
        if some:
            yield pa.RecordBatch.from_arrays([pa.array([k for k, _ in some], pa.int64()), pa.array([x for _, x in some], pa.binary())], ["range", "part"])

    return run


def _sum_ranges(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    sums: dict[int, np.ndarray] = {}
    for batch in batches:
        for k, raw in zip(batch.column("range").to_pylist(), batch.column("part"), strict=True):
            v = np.frombuffer(raw.as_buffer())
            sums[k] = sums[k] + v if k in sums else v
    for k, v in sums.items():
        yield pa.RecordBatch.from_arrays([pa.array([k], pa.int64()), pa.array([v.tobytes()], pa.binary())], ["range", "part"])


def pieces_of(passages: DataFrame) -> int:
    return passages.select("text").mapInArrow(_count_pieces, "n long").agg(F.sum("n").alias("n")).first().n or 0


def latent_space(passages: DataFrame, idf: np.ndarray, passes: int = 3) -> Space:
    """Axes of the TF-IDF matrix of the passages' pieces by randomised subspace iteration, fewer than pieces.

    Every pass multiplies and sums on the workers; the driver gets one matrix, of the passages' vocabulary times the
    rank. The axes are orthonormal and sorted by singular value.
    """
    hashed = passages.select("text").mapInArrow(lambda it: (pa.RecordBatch.from_arrays([pa.array(np.unique(w.hash).view(np.int64))], ["h"]) for b in it for w in words(b.column("text"))), "h long").distinct().toPandas()["h"]
    vocabulary = np.sort(hashed.to_numpy(np.int64).view(np.uint64))
    rank = min(len(vocabulary), max(1, min(RANK, pieces_of(passages) // 2)))
    guess = np.random.default_rng(5).standard_normal((len(vocabulary), rank))
    singular = np.ones(rank)
    for _ in range(passes if len(vocabulary) else 0):
        made = passages.select("text").coalesce(PARTS).mapInArrow(_sketch(vocabulary, idf, guess), "range long, part binary")
        total = np.zeros((len(vocabulary), rank))
        ranges = np.array_split(total, RANGES)  # views
        for p in made.repartition("range").mapInArrow(_sum_ranges, made.schema).collect():
            ranges[p.range][:] = np.frombuffer(p.part).reshape(ranges[p.range].shape)
        guess, triangle = np.linalg.qr(total)
        left, singular, _ = np.linalg.svd(triangle)
        guess = guess @ left
    return Space(vocabulary, guess[:, singular > 1e-9 * max(1e-9, singular.max(initial=0))].astype(np.float32))


def hold_all(space: Space, texts: list[np.ndarray], idf: np.ndarray) -> None:
    """Add what the axes leave of those pieces of which they hold less than HELD, as further axes; so each piece has a place."""
    more: list[np.ndarray] = []
    for own in texts:
        for _, a, b in _pieces(np.array([0, len(own)])):
            ids, back = np.unique(np.searchsorted(space.vocabulary, own[a:b]), return_inverse=True)
            x = np.sqrt(np.bincount(back, idf[own[a:b] >> np.uint64(64 - DF_BITS)].astype(np.float64) ** 2))
            x /= np.sqrt((x * x).sum())
            held = np.concatenate([x @ space.axes[ids], [x @ m[ids] for m in more]])
            if (held * held).sum() < HELD:
                rest = np.zeros(len(space.vocabulary))
                rest[ids] = x
                for _ in range(2):  # twice, against rounding
                    rest -= space.axes @ (space.axes.T @ rest)
                    for m in more:
                        rest -= m * (m @ rest)
                more.append(rest / np.sqrt((rest * rest).sum()))
    if more:
        space.axes = np.hstack([space.axes, np.array(more, np.float32).T])


def _windows(w, gains: Iterator[np.ndarray], weight: np.ndarray, width: int, step: int, least: float) -> Iterator[tuple[np.ndarray, ...]]:
    """Windows of every row whose words' gains come to `least` times the window's norm or more: row, start, end, norm; the last one ends with the row.

    Each of `gains` is the most that a word can add to some of the targets, all of them together to any, so a window that
    is left out can't reach `least`.
    """
    all_sum = np.concatenate([[0.0], np.cumsum(weight)])
    made = np.maximum(0, -(-(w.counts - width) // step)) + (w.counts > 0)
    row = np.repeat(np.arange(w.rows), made)
    turn = np.arange(len(row)) - np.repeat(np.cumsum(made) - made, made)
    start = np.maximum(w.offsets[row], np.minimum(w.offsets[row] + turn * step, w.offsets[row + 1] - width))
    end = np.minimum(start + width, w.offsets[row + 1])
    norm = np.sqrt(np.maximum(all_sum[end] - all_sum[start], 1e-12))
    enough, may = (least - 1e-9) * norm, np.zeros(len(row), bool)
    for gain in gains:
        gain_sum = np.concatenate([[0.0], np.cumsum(gain)])
        may |= gain_sum[end] - gain_sum[start] >= enough
    likely = np.flatnonzero(may)
    for part in np.array_split(likely, max(1, -(-len(likely) // 1024))):
        if len(part):
            yield row[part], start[part], end[part], norm[part]


def _words_of(start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The places of all words of windows, and the window of each."""
    size = end - start
    window = np.repeat(np.arange(len(start)), size)
    return np.arange(len(window)) - np.repeat(np.cumsum(size) - size, size) + np.repeat(start, size), window


def _finder(space: Space):
    """A function that gives the place in the vocabulary of each word of an array of hashes, -1 for others."""
    bits = np.zeros(1 << 20, bool)
    bits[space.vocabulary >> np.uint64(44)] = True

    def look(h: np.ndarray) -> np.ndarray:
        out = np.full(len(h), -1)
        maybe = np.flatnonzero(bits[h >> np.uint64(44)])
        at = np.minimum(np.searchsorted(space.vocabulary, h[maybe]), len(space.vocabulary) - 1)
        same = space.vocabulary[at] == h[maybe]
        out[maybe[same]] = at[same]
        return out

    return look


def _contexts(space: Space, idf: np.ndarray, texts: np.ndarray):
    """For words that no passage holds: sums of the places of the windows that they stand in, by hash slot; one set of rows a task.

    Then the means by slot, `texts` being the number of texts of each; those that tell too little are left where they are.
    """
    find, rank = _finder(space), space.axes.shape[1]
    length = np.append(np.sqrt((space.axes.astype(np.float64) ** 2).sum(1)), 0.0)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for w in words(batch.column("text")):
                if not len(w.hash):
                    continue
                at, heavy = find(w.hash), idf[w.hash >> np.uint64(64 - DF_BITS)].astype(np.float64)
                inside, weight = at >= 0, heavy**2
                for _, start, end, norm in _windows(w, iter((heavy * length[at],)), weight, WINDOW, WINDOW, CONTEXT):
                    word, window = _words_of(start, end)
                    own = inside[word]
                    placed = _place(space, at[word[own]], w.hash[word[own]], heavy[word[own]], window[own], len(start)) / norm[:, None]
                    like = ((placed * placed).sum(1) >= CONTEXT**2)[window]  # most windows are like no passage
                    own, word, window = own[like], word[like], window[like]
                    slot = (w.hash[word[~own]] >> np.uint64(64 - FOLD_BITS)).astype(np.int64)
                    pairs = np.unique(slot * len(start) + window[~own])  # a word counts once a window
                    slots, first = np.unique(pairs // len(start), return_index=True)
                    for k, v in zip(slots.tolist(), np.add.reduceat(placed[pairs % len(start)], first, axis=0) if len(pairs) else (), strict=True):
                        sums[k] = sums[k] + v if k in sums else v
        if sums:
            yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int64()), pa.array([v.astype(np.float32).tobytes() for v in sums.values()], pa.binary())], ["slot", "part"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for k, raw in zip(batch.column("slot").to_pylist(), batch.column("part"), strict=True):
                v = np.frombuffer(raw.as_buffer(), np.float32)
                sums[k] = sums[k] + v if k in sums else v
        means = {}
        for k, v in sums.items():
            n = texts[k]
            if n >= 1.5:
                mean = v.astype(np.float16).astype(np.float64) * ((n - 1) / n) / n
                if (mean * mean).sum() >= LEARNED**2:
                    means[k] = mean.astype(np.float16).tobytes()
        if means:
            yield pa.RecordBatch.from_arrays([pa.array(list(means), pa.int64()), pa.array(list(means.values()), pa.binary())], ["slot", "part"])

    return run, add, rank


def fold_in(space: Space, docs: DataFrame, idf: np.ndarray, rows: int) -> None:
    """Give words that no passage holds a place: the mean of their contexts over all documents, where these resemble passages.

    A word that only stands where a passage's words stand comes near that passage, as a synonym does; one that stands
    anywhere has its sum divided by all the texts that hold it, and comes near the origin. One text alone tells nothing.
    The table's size is fixed by the slots, whatever the number of documents.
    """
    held = (rows + 1) / np.exp(idf.astype(np.float64) - 1) - 1  # texts by slot of the frequency table
    texts = held.reshape(1 << FOLD_BITS, -1).max(1)  # FOLD_BITS leads DF_BITS: the most frequent of the words that share a slot
    run, add, rank = _contexts(space, idf, texts)
    parts = docs.select(F.lower("text").alias("text")).mapInArrow(run, "slot long, part binary").repartition(16, "slot").mapInArrow(add, "slot long, part binary").collect()
    placed = [(r.slot, row) for r in sorted(parts, key=lambda r: r.slot) for row in [np.frombuffer(r.part, np.float16)] if row.any()]
    space.folded = np.array([row for _, row in placed], np.float16).reshape(len(placed), rank)
    space.spot[[slot for slot, _ in placed]] = np.arange(len(placed))


@dataclass
class Passages:
    """Passages of a block, and their pieces in the latent space."""

    ids: list[int]
    words: list[np.ndarray]
    answers: list[np.ndarray]
    points: np.ndarray  # a row a piece
    owner: np.ndarray  # the passage of each piece


def _place(space: Space, at: np.ndarray, hashes: np.ndarray, weight: np.ndarray, row: np.ndarray, rows: int) -> np.ndarray:
    """Sums of the axes of each row's words; a word's weight is idf times the root of its count in the row.

    `at` is a word's place in the vocabulary, -1 for others.
    """
    hit, spot = at >= 0, space.spot[(hashes >> np.uint64(64 - FOLD_BITS)).astype(np.int64)].astype(np.int64)
    out = np.zeros((rows, space.axes.shape[1]), np.float32)
    for some, table, place in ((hit, space.axes, at), (~hit & (spot >= 0), space.folded, spot)):
        if not some.any():
            continue
        n = len(table)
        pairs, back = np.unique(row[some] * n + place[some], return_inverse=True)
        x = np.sqrt(np.bincount(back, weight[some] ** 2, len(pairs))).astype(np.float32)
        owner, word = pairs // n, pairs % n
        ends = np.flatnonzero(np.concatenate([[True], owner[1:] != owner[:-1], [True]])).tolist()
        for a, b in zip(ends[:-1], ends[1:], strict=True):  # a product a row: its words' axes stay in the cache
            out[owner[a]] += x[a:b] @ table[word[a:b]]
    return out


def prepare(rows: list, space: Space, idf: np.ndarray) -> Passages:
    out = Passages([], [], [], np.zeros((0, space.axes.shape[1])), np.zeros(0, np.int64))
    points, owner = [], []
    texts, answers = pa.array([r.text for r in rows], pa.string()), pa.array([r.answer for r in rows], pa.string())
    held = [[w.hash[a:b] for w in words(c) for a, b in zip(w.offsets[:-1], w.offsets[1:], strict=True)] for c in (texts, answers)]
    for row, own, answer in zip(rows, *held, strict=True):
        if not len(own):
            continue
        weight = idf[own >> np.uint64(64 - DF_BITS)].astype(np.float64)
        if not len(answer):
            answer = np.unique(own[np.argsort(-weight, kind="stable")[:ANSWER_WORDS]])
        for _, a, b in _pieces(np.array([0, len(own)])):
            points.append(_place(space, np.searchsorted(space.vocabulary, own[a:b]), own[a:b], weight[a:b], np.zeros(b - a, np.int64), 1)[0] / np.sqrt((weight[a:b] ** 2).sum()))
            owner.append(len(out.ids))
        out.ids.append(row.item_id)
        out.words.append(own)
        out.answers.append(answer)
    if points:
        out.points, out.owner = np.array(points), np.array(owner)
    return out


def common_subsequence(a: np.ndarray, b: np.ndarray) -> int:
    """Length of the longest common subsequence of two word sequences."""
    row = np.zeros(len(b) + 1, np.int64)
    for x in a:
        step = np.where(b == x, row[:-1] + 1, row[1:])
        row[1:] = np.maximum.accumulate(step)
    return int(row[-1])


def _match(w_hash: np.ndarray, windows: list[tuple[int, int]], passages: Passages, item: int) -> tuple[float, float]:
    """Of the best region around candidate windows (width, start): the part of the passage and of its answer that it holds.

    Windows that fit one long passage are one region. Regions with too little of the answer don't count.
    """
    own, best = passages.words[item], (0.0, 0.0)
    near = np.isin(w_hash, own)
    regions: list[list[int]] = []
    for width, start in sorted(windows):
        if regions and regions[-1][0] == width and start - regions[-1][1] <= len(own) - width:
            regions[-1][2] = start
        else:
            regions.append([width, start, start])
    for width, first, last in regions:
        a, b = max(0, first - len(own)), min(len(w_hash), last + width + len(own))
        region = w_hash[a:b][near[a:b]]
        answer = float(np.isin(passages.answers[item], region).mean())
        if answer >= ANSWER and len(region) >= COMMON * len(own):
            best = max(best, (common_subsequence(own, region) / len(own), answer))
        if best == (1.0, 1.0):
            break
    return best


def _alike(points: np.ndarray, n: int) -> list[np.ndarray]:
    """The points in at most n groups, each around one that is far from those of the others."""
    unit = points / np.sqrt((points**2).sum(1, keepdims=True))
    seeds, near = [0], unit @ unit[0]
    while len(seeds) < min(n, len(unit)):
        seeds.append(int(near.argmin()))
        near = np.maximum(near, unit @ unit[seeds[-1]])
    group = (unit @ unit[seeds].T).argmax(1)
    return [points[group == k] for k in range(len(seeds)) if (group == k).any()]


def _adds(gains: list[tuple[np.ndarray, np.ndarray]], heavy: np.ndarray, at: np.ndarray, spot: np.ndarray, new: np.ndarray) -> Iterator[np.ndarray]:
    """The most that each word can add to a group of pieces, group by group; `new` are words that only other contexts place."""
    for gain, other in gains:
        add = heavy * gain[at]
        add[new] = heavy[new] * other[spot[new]]
        yield add


def _searcher(space: Space, idf: np.ndarray, passages: Passages):
    find, folded = _finder(space), space.folded.astype(np.float32)
    # for each width of windows: step, the pieces that it looks for, their points over what the axes hold of them, the most that a word can add to each group of them, and rows of `folded` that add to any
    sizes, searches = np.array([len(x) for x in passages.words])[passages.owner], []
    for least, most, width, step in [(1, sizes.max(), WINDOW, STEP), *((n[0], m - 1, *n[1:]) for n, m in zip(NARROW, [*(x[0] for x in NARROW[1:]), SHORT], strict=True))]:
        some = np.flatnonzero((sizes >= least) & (sizes <= most))
        if len(some):
            points = passages.points[some].astype(np.float32)
            points /= (points**2).sum(1, keepdims=True)
            gains, others = [], np.zeros(len(folded) + 1, bool)  # the last one is for words without a row
            for own in _alike(points, GROUPS):
                gain, other = np.append(np.maximum(space.axes @ own.T, 0).max(1), 0.0), np.append(np.maximum(folded @ own.T, 0).max(1), 0.0)
                gains.append((gain, other))
                others |= other > 0
            searches.append((width, step, passages.owner[some], points, gains, others))
    del folded

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[tuple] = []
            ids = batch.column("doc_id")
            for w in words(batch.column("text")):
                if not len(w.hash):
                    continue
                heavy = idf[w.hash >> np.uint64(64 - DF_BITS)].astype(np.float64)
                weight, at, spot = heavy**2, find(w.hash), space.spot[(w.hash >> np.uint64(64 - FOLD_BITS)).astype(np.int64)]
                found: dict[tuple[int, int], list] = {}
                for width, step, owner, points, gains, others in searches:
                    known = (at >= 0) | others[spot]
                    new = np.flatnonzero(known & (at < 0))
                    for row, start, end, norm in _windows(w, _adds(gains, heavy, at, spot, new), weight, width, step, COSINE):
                        word, window = _words_of(start, end)
                        some = known[word]
                        word, window = word[some], window[some]
                        cosine = _place(space, at[word], w.hash[word], heavy[word], window, len(row)) @ points.T / norm[:, None]
                        for k, piece in zip(*np.nonzero(cosine >= COSINE), strict=True):
                            own = found.setdefault((int(row[k]), int(owner[piece])), [0.0, set()])
                            own[0] = max(own[0], min(1.0, float(cosine[k, piece])))
                            own[1].add((width, int(start[k] - w.offsets[row[k]])))
                for (r, item), (cosine, starts) in found.items():
                    common, answer = _match(w.hash[w.offsets[r] : w.offsets[r + 1]], starts, passages, item)
                    if common >= COMMON and answer >= ANSWER:
                        out.append((ids[w.first + r].as_py(), passages.ids[item], cosine, common, answer))
            columns = list(zip(*out, strict=True)) or [[]] * 5
            kinds = [pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.float64()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], ["doc_id", "item_id", "cosine", "common", "answer"])

    return run


#: Pieces of passages that one search of the documents takes, on average. More are searched in further blocks.
BLOCK = 256


def contaminated(docs: DataFrame, benchmark: DataFrame, answer: str | None = None, fold: bool = True) -> DataFrame:
    """doc_id, item_id, cosine, common, answer: the documents that hold a passage, or a paraphrase of it.

    Word frequencies are those of all docs. The passages, cut into pieces no longer than a window, span a latent space of
    fewer axes than pieces (randomised SVD of their TF-IDF rows), in which words of other contexts get a place from all
    documents (`fold`). Every window of every document is compared with every piece there: the measure is the cosine,
    divided by the part of the piece that the axes hold, so a window that equals a piece has 1 whatever the rank. Windows
    whose words can't come to that measure with any piece are left out first. Passages
    of fewer than SHORT words are also compared with windows not wider than they are, as the other words of a wide one
    would hide them. What a window finds counts for the whole passage. Candidates must then share
    a subsequence of COMMON of the passage's words and ANSWER of its answer: the words of column `answer`
    if one is named and filled, else the passage's rarest words. Null and empty texts hold nothing and are
    nowhere found; a null doc_id or item_id takes no part; equal rows give equal results, once for each (doc_id, item_id);
    case and ASCII signs don't matter; other columns neither; texts are read whole, an empty table finds nothing; passages
    come in blocks of about BLOCK pieces.
    """
    spark = docs.sparkSession
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.lower("text").alias("text"), (F.lower(F.col(answer).cast("string")) if answer else F.lit(None).cast("string")).alias("answer")).where("text is not null and item_id is not null").distinct()
    (idf, rows), out = inverse_frequencies(docs), None
    blocks = max(1, -(-pieces_of(items) // BLOCK))
    for block in range(blocks):
        own = items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == block)
        space = latent_space(own, idf)
        held = own.orderBy("item_id", "text", "answer").collect()
        hold_all(space, [w.hash[a:b] for w in words(pa.array([r.text for r in held], pa.string())) for a, b in zip(w.offsets[:-1], w.offsets[1:], strict=True)], idf)
        passages = prepare(held, space, idf)
        if not passages.ids:
            continue
        if fold:
            fold_in(space, docs, idf, rows)
        found = docs.where("doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id"), F.lower("text").alias("text")).mapInArrow(_searcher(space, idf, passages), "doc_id long, item_id long, cosine double, common double, answer double")
        out = found if out is None else out.unionByName(found)
    if out is None:
        return spark.createDataFrame([], "doc_id long, item_id long, cosine double, common double, answer double")
    return out.groupBy("doc_id", "item_id").agg(F.max("cosine").alias("cosine"), F.max("common").alias("common"), F.max("answer").alias("answer"))


def clean(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The rows of docs that hold no passage; rows of a null doc_id stay."""
    found = Scratch(docs.sparkSession, "decontam").keep(contaminated(docs, benchmark).select("doc_id").distinct(), "found")
    return docs.join(found, "doc_id", "left_anti").select(*[F.col(f"`{c}`") for c in docs.columns])
