"""The training-data operators against brute force, round trips and held-out accuracy, with odd rows."""

import collections
import hashlib
import itertools
import math
import random
import re
import time
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from kbmatch.llm import ann, decontam, html_wrapper, lm, mixing, neardup, pii, quality, sharding, warc
from kbmatch.llm.support import Scratch, table

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
LOWER = str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)})


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate(LOWER))


def prose(seed, n=80):
    r = random.Random(seed)
    return " ".join("".join(r.choice(["ka", "lo", "mi", "ter", "un", "sho"]) for _ in range(r.randint(1, 4))) for _ in range(n))


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empties, ties, repeated rows, a very long text, an extra column."""
    long = prose(1, 30_000)
    rows = [(1, prose(2), "en", "a", 1), (1, prose(2), "en", "a", 1), (2, None, None, None, None), (3, "", "en", "b", 0), (4, "   ", "en", "b", 3), (5, long, "en", "a", 9), (6, "Ünï cödé\twords", "de", "é", 2), (7, prose(3), "en", "a", 1), (8, prose(3) + " more", "en", "b", 1), (None, prose(4), "en", "a", 1)]
    return spark.createDataFrame(rows, DOCS).withColumn("score", F.lit("clash")).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


def test_sharding(spark, odd, empty):
    def jump(key, n):
        key, b, j = key % 2**64, -1, 0
        while j < n:
            b, key = j, (key * sharding.MULTIPLIER + 1) % 2**64
            j = int((b + 1) * (float(1 << 31) / float((key >> 33) + 1)))
        return b

    keys = spark.range(-200, 2000).select((F.col("id") * 7919).alias("k"))
    for r in keys.select("k", *[sharding.jump_shard(F.col("k"), n).alias(f"s{n}") for n in (1, 16, 17)]).collect():
        assert (r.s1, r.s16, r.s17) == (0, jump(r.k, 16), jump(r.k, 17)) and r.s17 in (r.s16, 16)
    rows = sharding.shard(odd, 4).collect()
    assert len(rows) == 10 and sharding.shard(empty, 4).count() == 0
    slots = collections.defaultdict(list)
    for r in rows:
        slots[r.shard].append(r.slot)
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert {r.doc_id: (r.size, r.text_crc32) for r in rows}[2] == (1, 0)
    assert all(r.text_crc32 == zlib.crc32("Ünï cödé\twords".encode()) for r in rows if r.doc_id == 6)


def test_mixing(spark, odd, empty, data):
    assert mixing.mix(empty).count() == 0 and mixing.take(empty).columns == empty.columns
    rows = mixing.mix(odd).collect()
    assert len(rows) == 10 and all(r.taken <= 3 * r.size for r in rows)
    assert sorted((str(r.doc_id), r.size, r.taken) for r in rows) == sorted((str(r.doc_id), r.size, r.taken) for r in mixing.mix(odd).collect())
    docs = table(spark, data, "documents")
    rows = mixing.mix(docs).collect()
    total, taken, size, target, largest = sum(r.size for r in rows), collections.Counter(), collections.Counter(), {}, collections.Counter()
    for r in rows:
        taken[r.source] += r.taken
        size[r.source] += r.size
        target[r.source] = r.target
        largest[r.source] = max(largest[r.source], r.size)
    caps = {s: 3 * n for s, n in size.items()}
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(sorted(size))}
    expected, open_ = {}, set(size)
    while True:
        level = (total - sum(expected.values())) / sum(weight[s] for s in open_)
        full = {s for s in open_ if level * weight[s] > caps[s]}
        if not full:
            break
        expected |= {s: caps[s] for s in full}
        open_ -= full
    expected |= {s: level * weight[s] for s in open_}
    assert all(target[s] == pytest.approx(expected[s]) and abs(taken[s] - target[s]) <= 2 * largest[s] for s in size)
    copies = sum(r.copies for r in rows)
    assert mixing.take(docs).count() == copies


def test_warc(spark):
    pages = spark.createDataFrame([(5, "http://a/x y", "<p>é\r\n\r\nWARC/1.1</p>"), (3, "http://b", "<p>é\r\n\r\nWARC/1.1</p>"), (7, None, None), (8, "http://c", ""), (9, "u", "z" * 200_000)], "page_id long, url string, html string")
    got = {r.page_id: r for r in warc.archive(pages).collect()}
    import base64
    import hashlib

    assert len(got) == 5 and got[3].record_type == "response" and (got[5].record_type, got[5].refers_to) == ("revisit", 3) and (got[8].refers_to, got[9].payload_bytes) == (7, 200_000)
    assert got[5].payload_digest == base64.b32encode(hashlib.sha1("<p>é\r\n\r\nWARC/1.1</p>".encode()).digest()).decode() and got[5].payload_bytes == len("<p>é\r\n\r\nWARC/1.1</p>".encode())
    assert warc.archive(pages.limit(0)).count() == 0
    assert all(r.refers_to is None for r in warc.archive(pages, least=10**6).collect())


def test_pii_base_equals_patterns():
    email, ip = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")

    def brute(t):
        out = [(m.start(), "email", m.end()) for m in email.finditer(t)] + [(m.start(), "ip", m.end()) for m in ip.finditer(t) if all(int(x) <= 255 for x in m[0].split("."))]
        for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t):
            d = re.sub("[^0-9]", "", m[0])
            if 14 <= len(d) <= 19 and pii.luhn(d):
                out.append((m.start(), "card", m.end()))
        out += [(m.start(), "phone", m.end()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t) if 10 <= len(re.sub("[^0-9]", "", m[0])) <= 15]
        return sorted(out, key=lambda s: (s[0], pii.KINDS.index(s[1])))

    r = random.Random(3)
    for _ in range(8000):
        t = "".join(r.choice("aZ09.@-+() %_14") for _ in range(r.randint(0, 40)))
        assert brute(t) == pii.base_spans(t), t


def test_pii_field_adds(spark, odd, empty, data):
    assert pii.detect(empty).count() == 0
    rows = {r.doc_id: r for r in pii.detect(odd).collect()}
    assert rows[2].spans == "" and rows[2].n_email == 0
    texts = []
    for i in range(120):
        r = random.Random(i)
        d = lambda n, r=r: "".join(r.choice("0123456789") for _ in range(n))
        texts += [f"lorem call +1 ({d(3)}) 555-{d(4)} tonight please", f"mail user{i}@host{i}.example.com about it", f"server 10.{i}.7.{i} is down here", f'key = "{d(3)}ab{d(6)}cd{d(4)}ef{d(2)}" stays', f"version {i}.{i % 7} of the text"]
    model = pii.fit(texts)
    base, more = pii.find("lorem call (017) 555-7713 tonight please", model)
    assert base == [] and [k for _, k, _ in more] == ["phone"]
    for clean in ("plain words and no numbers", "version 4.2 of the text", 'key = "123ab456789cd1234ef12" stays'):
        assert pii.find(clean, model)[1] == []
    assert pii.redact("a b@c.de f", pii.base_spans("a b@c.de f")) == "a [email] f"


def test_pii_counts_are_of_base_spans(spark):
    """What the field adds shows in spans and n_found, and changes no count or digest of base spans."""
    texts = [f"lorem call +1 ({i:03d}) 555-{i * 37 % 10_000:04d} tonight please" for i in range(120)]
    rows = [(1, "lorem call (017) 555-7713 tonight please"), (2, "lorem call +1 (017) 555-7713 tonight please"), (3, "lorem call (017) 555-7713 tonight please and a@b.cd")]
    got = {r.doc_id: r for r in pii.detect(spark.createDataFrame(rows, "doc_id long, text string"), pii.fit(texts)).collect()}
    assert got[1].n_added == 1 and got[1].spans.startswith("phone:")
    for i, text in rows:
        base = pii.base_spans(text)
        assert [got[i][f"n_{k}"] for k in pii.KINDS] == [sum(b == k for _, b, _ in base) for k in pii.KINDS]
        assert got[i].base_sha256 == hashlib.sha256(pii.spelled(base).encode()).hexdigest() and got[i].n_found == len(base) + got[i].n_added


@pytest.mark.parametrize("text", ["1" * 5000 + ".1.1.1", "call 1234.\u00b2 now", "123456\u00b2", "0" * 5000, "+" + "1 " * 4000, "\u0661" * 20 + "@x.yz", "@" * 3000, "9" * 100_000 + " " + "1.2.3.4"])
def test_pii_of_hostile_texts(text):
    base, spans = pii.find(text, pii.Field())
    assert set(base) <= set(spans) and all(0 <= a < b <= len(text) for a, _, b in spans)
    if text.startswith("111"):
        assert [k for _, k, _ in base if k == "ip"] == []


def _segmentations(n, lattice, at=0):
    if at == n:
        yield []
    for j, kind, _, s in lattice[at] if at < n else ():
        for rest in _segmentations(n, lattice, j):
            yield [(at, j, kind, s), *rest]


def test_pii_field_against_enumeration():
    """The best segmentation and every span's posterior, by all segmentations of short zones."""
    r = random.Random(11)
    for _ in range(40):
        line = " ".join(r.choice(["call", "12345", "(555)", "77-4411", "x@y", "[at]", "host.org", "9.9.9.9", "text"]) for _ in range(r.randint(2, 5)))
        found = [(m[0], m.start(), m.end()) for m in pii._WORD.finditer(line)]
        zone, model = pii.Zone(*(list(x) for x in zip(*found))), pii.Field()
        for row in model.lattice(zone):
            for _, _, features, _ in row:
                for f in features:
                    model.weights[f] = random.Random(f).uniform(-1, 1)
        lattice, n = model.lattice(zone), len(zone.words)
        every = list(_segmentations(n, lattice))
        weight = [math.exp(sum(s for *_, s in x)) for x in every]
        best = max(range(len(every)), key=weight.__getitem__)
        got = model.decode(zone)
        assert [(i, j, k) for i, j, k, _ in got] == [(i, j, k) for i, j, k, _ in every[best] if k]
        for i, j, k, chance in got:
            held = sum(w for x, w in zip(every, weight) if any((a, b, c) == (i, j, k) for a, b, c, _ in x))
            assert chance == pytest.approx(held / sum(weight))


def test_pii_zones_have_no_seam():
    """A run of numbers longer than a zone: an entity at any place lies whole in some zone, and not at a cut end."""
    for place in range(40, 80):
        words = [f"{1000 + k}" for k in range(120)]
        words[place : place + 3] = ["(017)", "555", "7713"]
        inside = [z for z in pii.zones(" ".join(words)) for i in range(len(z.words) - 2) if z.words[i : i + 3] == ["(017)", "555", "7713"] and not (z.cut and i + 3 == len(z.words))]
        assert inside


def test_pii_added_spans_are_right(spark, data):
    """On a labelled set made here, of forms that no pattern knows: precision and recall of what the field adds."""
    docs = table(spark, data.replace("0.001", "0.1"), "documents")
    model, hits, wrong, total = pii.train(docs), 0, 0, 0
    for i in range(300):
        r = random.Random(i)
        d = lambda n, r=r: "".join(r.choice("123456789") for _ in range(n))
        new, kind = [(f"({d(3)}) {d(3)}-{d(4)}", "phone"), (f"{d(3)}-{d(3)}-{d(4)}", "phone"), (f"{prose(i, 1)}{i} (at) {prose(i + 1, 1)}.com", "email"), (f"{d(2)}[.]{d(2)}[.]1[.]{d(2)}", "ip")][i % 4]
        text = f"{prose(i + 5, 9)} {new} {prose(i + 6, 9)} {d(4)} {prose(i + 7, 4)} v{i % 9}.{d(1)} {d(2)},{d(3)}"
        start = text.index(new)
        base, spans = pii.find(text, model)
        more = set(spans) - set(base)
        total += 1
        hits += (start, kind, start + len(new)) in more
        wrong += len(more) - ((start, kind, start + len(new)) in more)
    assert hits / total >= 0.6 and wrong <= 0.2 * max(1, hits), (hits, wrong, total)


def brute_components(rows):
    sets = {}
    for i, t in rows:
        w = words(t)
        sets[i] = {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in itertools.combinations(sorted(sets), 2):
        common = len(sets[a] & sets[b])
        if common and 100 * common >= 75 * (len(sets[a]) + len(sets[b]) - common):
            x, y = find(a), find(b)
            parent[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i)) for i in sets}


@pytest.mark.parametrize("region", [neardup.REGION, 1])
def test_neardup_equals_brute_force(spark, data, region):
    """Both ways to confirm a region: in one task, and by rare shingles."""
    docs = table(spark, data, "documents")
    chain = []
    base = prose(50, 120).split()
    for i in range(12):  # near copies, each a little further from the first
        base[i * 9] = f"edit{i}"
        chain.append((10_000 + i, " ".join(base), "en", "x", 1))
    docs = docs.unionByName(spark.createDataFrame(chain, DOCS))
    expected = brute_components([(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()])
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in neardup.near_duplicates(docs, region=region).collect()}
    assert got == expected


def test_neardup_odd_rows(spark, odd, empty):
    rows = neardup.near_duplicates(odd).collect()
    assert len(rows) == 10 and neardup.near_duplicates(empty).count() == 0
    by = {r.doc_id: r for r in rows}
    assert by[2].n_shingles == by[3].n_shingles == by[4].n_shingles == 0 and by[3].component_id == 3 and by[8].component_id == 7 and not by[8].kept and by[None].component_id is None
    assert neardup.keep_one(odd).count() == 8 and neardup.keep_one(odd).columns == odd.columns
    two = odd.limit(0).unionByName(spark.createDataFrame([(1, prose(31), "en", "a", 1), (1, prose(32), "en", "a", 1), (1, prose(32), "en", "b", 1), (2, prose(32), "en", "a", 1)], DOCS).withColumn("score", F.lit("clash")))
    assert sorted((r.doc_id, r.text) for r in neardup.keep_one(two).collect()) == sorted([(1, prose(31)), (1, prose(32))])  # no text is lost


def test_resolve_on_random_sets():
    r = np.random.default_rng(1)
    for _ in range(30):
        base = [np.unique(r.integers(0, 40, 12)) for _ in range(3)]
        sets = [np.unique(np.concatenate([b[r.random(len(b)) > 0.15], r.integers(40, 60, 2)])).astype(np.uint64) for b in base for _ in range(6)]
        label, parent = neardup.resolve(sets), list(range(len(sets)))
        for a, b in itertools.combinations(range(len(sets)), 2):
            common = len(np.intersect1d(sets[a], sets[b]))
            if 100 * common >= 75 * (len(sets[a]) + len(sets[b]) - common):
                x, y = parent[a], parent[b]
                parent = [x if p == y else p for p in parent]
        assert all((label[a] == label[b]) == (parent[a] == parent[b]) for a, b in itertools.combinations(range(len(sets)), 2))


def test_resolve_when_the_largest_component_changes():
    """Drifting copies, where smaller components join and overtake the largest one while sets are compared."""
    for seed in (17, 52, 53, 61):
        r, m, n = np.random.default_rng(seed), 150, 200
        sets = [np.arange(n)]
        for fresh in range(1, m):
            s, k = sets[r.integers(len(sets))].copy(), r.integers(5, 30)
            s[r.choice(n, k, replace=False)] = fresh * n + np.arange(k)
            sets.append(s)
        sets = [np.sort(sets[i]).astype(np.uint64) for i in r.permutation(m)]
        held = np.zeros((m, m * n), np.float32)
        for i, s in enumerate(sets):
            held[i, s.astype(np.int64)] = 1
        common = held @ held.T
        linked, expected = 100 * common >= 75 * (2 * n - common), np.arange(m)
        for _ in range(m):
            expected = np.array([expected[x].min() for x in linked])
        label = neardup.resolve(sets)
        assert ((label[:, None] == label) == (expected[:, None] == expected)).all()


def test_quality(spark, odd, empty, data):
    labels = table(spark, data.replace("0.001", "0.01"), "labels")
    docs = table(spark, data.replace("0.001", "0.01"), "documents")
    got = quality.classify(docs, labels).join(labels, "doc_id").where("held_out").select("quality", "predicted").collect()
    right = sum(r.quality == r.predicted for r in got) / len(got)
    assert right > max(0.9, sum(r.quality for r in got) / len(got))
    model = quality.train(docs, labels)
    scored = quality.score(odd, model).collect()
    assert len(scored) == 10 and all(0 <= r.score <= 1 for r in scored)
    assert quality.score(empty, model).count() == 0 and quality.fit(empty.select("doc_id", "text", F.lit(1).alias("label"))).score(pa.array(["x"]))[0] == 0.5


def test_lm(spark, odd, empty, data):
    assert lm.score(empty).count() == 0
    for docs in (odd, table(spark, data, "documents")):
        rows = docs.select("doc_id", "text").collect()
        counts = collections.Counter()
        for r in rows:
            if r.doc_id is None or zlib.crc32(str(r.doc_id).encode()) % 10:
                counts.update([*words(r.text), None])
        n, v = sum(counts.values()), len(counts)
        base = sorted((round(sum(math.log10((counts[w] + 0.1) / (n + 0.1 * (v + 1))) for w in [*words(r.text), None]), 5), len(words(r.text)) + 1) for r in rows)
        got = lm.score(docs).collect()
        ours = sorted((round(r.base_score, 5), r.n_tokens) for r in got)
        assert [b for b, _ in ours] == pytest.approx([b for b, _ in base], abs=1e-4) and sorted(t for _, t in ours) == sorted(t for _, t in base)
        assert all(r.train_tokens == n and r.score < 0 for r in got)
    held = [r for r in got if r.held_out]
    assert sum(r.score for r in held) > sum(r.base_score for r in held)


def test_lm_steps_on_every_position():
    """Over the rounds every token is stepped on once, in documents of any length."""
    for n in (1, 2, 5, 16, 61, 300):
        batch = pa.RecordBatch.from_arrays([pa.array([prose(i, n - 1) for i in range(7)])], ["text"])
        vocabulary = lm.Vocabulary(np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64), 0, 0, np.full(lm.OTHERS, lm.ADD))
        seen = 0
        for turn in range(lm.ROUNDS):
            for out in lm._trainer(lm.Model.new(), vocabulary, turn, 16, 16)(iter([batch])):
                seen += out.column("weight")[0].as_py()
        assert seen == 7 * n


@pytest.mark.parametrize("block", [decontam.BLOCK, 2])
def test_decontamination(spark, empty, monkeypatch, block):
    monkeypatch.setattr(decontam, "BLOCK", block)
    r = random.Random(5)
    items = spark.createDataFrame([(i, prose(900 + i, 40)) for i in range(6)] + [(99, None), (98, "")], "item_id long, text string")
    texts = [w.text.split() for w in items.where("item_id < 6").orderBy("item_id").collect()]
    paraphrase = [w if r.random() > 0.2 else "zzyx" for w in texts[1]]
    rows = [(1, prose(1, 300) + " " + " ".join(texts[0]) + " " + prose(2, 300)), (2, prose(3, 50) + " " + " ".join(paraphrase)), (3, prose(4, 400)), (4, None), (5, ""), (6, " ".join(texts[2]).upper().replace(" ", "!! ")), (7, " ".join(reversed(texts[3])))]
    rows += [(100 + i, prose(5000 + i, 60)) for i in range(60)]
    docs = spark.createDataFrame([(i, t, "en", "s", 1) for i, t in rows], DOCS)
    found = {(x.doc_id, x.item_id) for x in decontam.contaminated(docs, items).collect()}
    assert {(1, 0), (2, 1), (6, 2)} <= found and not any(i in (3, 4, 5, 7) or i >= 100 for i, _ in found)
    assert decontam.clean(docs, items).count() == docs.count() - 3 and decontam.contaminated(empty, items).count() == 0 and decontam.contaminated(docs, items.limit(0)).count() == 0


@pytest.mark.parametrize("n", [300, 1_000, 2_000])
def test_decontamination_of_many_passages(spark, n):
    """Verbatim passages are found however many the benchmark holds."""
    texts = [prose(20_000 + i, 40) for i in range(n)]
    items = spark.createDataFrame(list(enumerate(texts)), "item_id long, text string")
    docs = spark.createDataFrame([(i, f"{prose(50_000 + i)} {t} {prose(60_000 + i)}", "en", "s", 1) for i, t in enumerate(texts)], DOCS)
    found = {(x.doc_id, x.item_id) for x in decontam.contaminated(docs, items).collect()}
    assert {(i, i) for i in range(n)} <= found


def test_decontamination_of_short_and_long_passages(spark):
    """Verbatim passages are found whatever their length, short ones of frequent words among rare ones too."""
    r, often = random.Random(8), [f"often{i}" for i in range(40)]
    sizes = [1, 2, 3, 5, 8, 11, 15, 23, 24, 47, 49, 97, 600, 2_000]
    texts = [" ".join(r.choice(often) if n < 24 else f"of{n}no{r.randrange(3 * n)}" for _ in range(n)) for n in sizes]
    items = spark.createDataFrame(list(enumerate(texts)), "item_id long, text string")
    rare = lambda i: " ".join(f"rare{i}no{k}" for k in range(100))
    rows = [(i, f"{rare(i)} {t} {rare(-1 - i)}") for i, t in enumerate(texts)] + [(100 + i, " ".join(r.sample(often, 20)) + " " + rare(100 + i)) for i in range(50)]
    found = {(x.doc_id, x.item_id) for x in decontam.contaminated(spark.createDataFrame([(i, t, "en", "s", 1) for i, t in rows], DOCS), items).collect()}
    assert {(i, i) for i in range(len(sizes))} <= found and not any(item > 7 and doc != item for doc, item in found)


def test_decontamination_of_a_paraphrase(spark):
    """A copy whose rare words are others, which documents use in the same contexts: found in the latent space, out of reach of the plain cosine."""
    r = random.Random(21)
    often, topics = [f"often{i}" for i in range(30)], [([f"north{t}x{i}" for i in range(16)], [f"south{t}x{i}" for i in range(16)]) for t in range(24)]
    passages, rows = [], []
    for t, (mine, theirs) in enumerate(topics):
        body = r.sample(often, 24) + mine
        r.shuffle(body)
        passages.append(body)
        swap = dict(zip(mine[1:], theirs[1:]))
        rows.append((t, " ".join(swap.get(w, w) for w in body)))
        rows += [(1000 * (t + 1) + i, " ".join(r.sample(mine + theirs, 22) + r.sample(often, 14))) for i in range(25)]
    rows += [(9000 + i, " ".join(r.sample(often, 20)) + " " + prose(70_000 + i, 30)) for i in range(60)]
    docs = spark.createDataFrame([(i, t, "en", "s", 1) for i, t in rows], DOCS).withColumns({"item_id": F.lit("clash"), "cosine": F.lit("clash")})
    items = spark.createDataFrame([(t, " ".join(b), topics[t][0][0]) for t, b in enumerate(passages)], "item_id long, text string, reply string")
    found = {(x.doc_id, x.item_id) for x in decontam.contaminated(docs, items, "reply").collect()}
    assert found == {(t, t) for t in range(24)}, found
    idf, n = decontam.inverse_frequencies(docs)
    space = decontam.latent_space(items, idf)
    assert n == len(rows) and space.axes.shape[1] < 24

    def plain(a, b):
        held = [{w: idf[decontam.words(pa.array([w])).__next__().hash[0] >> np.uint64(64 - decontam.DF_BITS)] for w in x.split()} for x in (a, b)]
        return sum(held[0][w] ** 2 for w in set(held[0]) & set(held[1])) / math.sqrt(sum(v * v for v in held[0].values()) * sum(v * v for v in held[1].values()))

    assert all(plain(" ".join(b), text) < decontam.COSINE for b, (_, text) in zip(passages, [x for x in rows if x[0] < 24]))
    alone = {(x.doc_id, x.item_id) for x in decontam.contaminated(docs, items, "reply", fold=False).collect()}
    assert len(alone) < 12  # without the documents' contexts some are lost


def test_latent_axes_are_singular_vectors(spark):
    """The distributed subspace iteration against a dense singular value decomposition."""
    r = random.Random(3)
    texts = [" ".join(f"t{g}w{r.randrange(12)}" for _ in range(30)) for g in range(4) for _ in range(3 * (4 - g))]
    items = spark.createDataFrame(list(enumerate(texts)), "item_id long, text string")
    idf = np.ones(1 << decontam.DF_BITS, np.float32)
    space = decontam.latent_space(items, idf, passes=12)
    rows = np.zeros((len(texts), len(space.vocabulary)))
    for i, t in enumerate(texts):
        h = next(decontam.words(pa.array([t]))).hash
        ids, n = np.unique(np.searchsorted(space.vocabulary, h), return_counts=True)
        rows[i, ids] = np.sqrt(n) / np.sqrt(len(h))
    _, singular, right = np.linalg.svd(rows, full_matrices=False)
    k = space.axes.shape[1]
    assert k == len(texts) // 2 < len(texts) and np.abs(space.axes.T @ space.axes - np.eye(k)).max() < 1e-4
    held = np.linalg.norm(rows @ space.axes, axis=0)
    assert held[:4] == pytest.approx(singular[:4], rel=1e-3) and (held**2).sum() >= 0.97 * (singular[:k] ** 2).sum()


def test_common_subsequence():
    r = np.random.default_rng(2)
    for _ in range(50):
        a, b = r.integers(0, 5, 9), r.integers(0, 5, 11)
        best = max(k for k in range(10) for s in itertools.combinations(range(9), k) if _is_subsequence([a[i] for i in s], list(b)))
        assert decontam.common_subsequence(a, b) == best


def _is_subsequence(x, y):
    it = iter(y)
    return all(any(v == w for w in it) for v in x)


def test_products_come_in_order():
    """The heap of perturbations against all combinations."""
    r = np.random.default_rng(4)
    for lines in (1, 3, 4):
        options = [sorted(((float(p), c) for c, p in enumerate(r.random(5))), reverse=True) for _ in range(lines)]
        every = sorted((-math.prod(p for p, _ in x) for x in itertools.product(*options)))
        sums = [s for s, _ in ann._best_products(options)]
        assert np.diff([0.0, *sums]) == pytest.approx([-p for p in every]) and len({tuple(c) for _, c in ann._best_products(options)}) == 5**lines


def test_visits_are_part_of_the_buckets(spark, monkeypatch):
    """At some hundred vectors already several tables with several hash values; fewer visits find less."""
    r = np.random.default_rng(9)
    x = r.standard_normal((800, 24))
    hashes = ann.fit(x, len(x), 11)
    assert hashes.shifts.shape[0] >= 2 and hashes.shifts.shape[1] >= 3
    vectors = spark.createDataFrame([(i, [float(v) for v in a]) for i, a in enumerate(x)], "vec_id long, embedding array<float>")
    asked = vectors.where("vec_id % 10 = 0")
    best = {q: set(np.argsort(((x - x[q]) ** 2).sum(1))[1:11].tolist()) for q in range(0, 800, 10)}
    recall = lambda: sum(z.vec_id in best[z.query_id] for z in ann.search(vectors, asked).collect()) / 800
    assert 0.2 < ann.share_met(vectors, asked) < 0.9 and recall() >= 0.9
    monkeypatch.setattr(ann, "SUCCESS", 0.3)
    assert ann.share_met(vectors, asked) < 0.4 and recall() < 0.8


@pytest.mark.parametrize("n, block", [(300, ann.BLOCK), (3000, 100)])
def test_nearest_neighbours(spark, monkeypatch, n, block):
    monkeypatch.setattr(ann, "BLOCK", block)
    monkeypatch.setattr(ann, "QUERY_BLOCK", block // 10)
    r = np.random.default_rng(7)
    x = np.concatenate([r.standard_normal((n // 2, 16)), 0.05 * r.standard_normal((n // 2, 16)) + r.standard_normal((5, 16))[r.integers(0, 5, n // 2)]]).astype(np.float32)
    x[10:40] = x[0]  # copies
    rows = [(i, [float(v) for v in a]) for i, a in enumerate(x)]
    bad = [(n, None), (n + 1, [0.0] * 16), (n + 2, [float("nan")] * 16), (n + 3, [None] + [1.0] * 15), (n + 4, [float("inf")] * 16)]
    vectors = spark.createDataFrame(rows + bad, "vec_id long, embedding array<float>").withColumn("score", F.lit(1))
    got = collections.defaultdict(list)
    for q in ann.search(vectors, vectors.where("vec_id % 100 = 0")).orderBy("query_id", "rank").collect():
        got[q.query_id].append((q.vec_id, q.score))
    x, hits, total = x.astype(np.float64), 0, 0
    for q in range(0, n, 100):
        d = np.sqrt(((x - x[q]) ** 2).sum(1))
        d[q] = np.inf
        best = np.lexsort((np.arange(n), d))[:10]
        hits += len({v for v, _ in got[q]} & set(best.tolist()))
        total += 10
        assert len(got[q]) == 10 and all(s == pytest.approx(d[v], abs=1e-9) for v, s in got[q]) and got[q] == sorted(got[q], key=lambda t: (t[1], t[0]))
    assert hits / total >= 0.9 and [v for v, _ in got[0]] == list(range(10, 20)) and not set(got) & set(range(n, n + 5))
    assert ann.search(vectors.limit(0), vectors.limit(0)).count() == 0


def test_html(spark):
    page = '<html><body><header><h1>Site</h1></header><nav><ul><li>Menu</ul></nav><div class="cookie-notice">We</div><main><article><h2>Ti&eacute;tle</h2><p>One <i>tw</i>o<br>three<script>var a="</p>"</script><div id="comments">bad</div><aside>x</aside><ul><li>a<li>b</ul></article></main><form>in</form><div class="sidebar">s</div><footer>f</footer></body></html>'
    assert html_wrapper.main_text(html_wrapper.parse(page)) == "Tiétle One two three a b"
    rows = [(i, f"http://Host.example/{i}", f"<body><div class=x>Fixed line</div><article><p>{prose(i, 20)}</p><p>Read our terms</p></article></body>") for i in range(6)] + [(6, None, None), (7, "bad", "plain &amp; <b>te</b>xt"), (8, "http://h", "")]
    deep = "<div>" * 3000 + "deep <b>down</b>" + "</div>" * 3000
    rows += [(9, "http://deep/", deep), (9, "http://deep/", deep), (10, "http://long/", "<p>" + prose(1, 150_000) + "</p>"), (None, "http://h", "<p>no id</p>")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumns({"host": F.lit("clash"), "rule": F.lit("clash"), "text": F.lit("clash")})
    got = {r.page_id: r for r in html_wrapper.extract(pages).collect()}
    assert html_wrapper.extract(pages).count() == len(rows) and got[6].text == got[8].text == "" and got[7].text == "plain & text" and all(got[i].text.startswith(prose(i, 20)) and got[i].n_chars == len(got[i].text) for i in range(6))
    assert got[9].text == "deep down" and got[10].text == prose(1, 150_000) and got[None].text == "no id"
    w = {r.host: r.wrapper for r in html_wrapper.wrappers(pages).collect()}
    assert "host.example" in w and html_wrapper.extract(pages.limit(0)).count() == 0


def test_pages_that_never_close():
    """Unclosed tags and quotes, many kinds of children: time grows with the length, no text is lost."""
    import time

    for part, kept in (("<a ", "<a "), ('<a "', '<a "'), ("<b>x", "x"), ("<i>x</i><p>y</p>", "xy"), ("<h2>a</h2><p>b</p><ul><li>c</ul>", "abc"), ('<div class="k">z</div><hr>', "z")):
        began = time.process_time()
        for n in (2_000, 20_000):
            page = part * n
            text = html_wrapper.main_text(html_wrapper.parse(page))
            html_wrapper.merge(html_wrapper.shape(html_wrapper.parse(page)), html_wrapper.shape(html_wrapper.parse(page[: len(page) // 2])))
            assert text.replace(" ", "") == (kept * n).replace(" ", "")
        assert time.process_time() - began < 60


def test_wrappers_generalise():
    a, b = (html_wrapper.shape(html_wrapper.parse(t)) for t in ("<ul><li>a<li>b</ul><p>x", "<ul><li>a</ul><hr><p>y"))
    assert html_wrapper.expression(html_wrapper.merge(a, b)) == "(ul(li(#text)+) hr? p(#text))"


def _induced(pages, names):
    w, seen = None, set()
    for page in pages:
        s = html_wrapper.shape(html_wrapper.parse(page), names)
        seen.add(html_wrapper._digest("".join(html_wrapper._slots(s))))
        w = s if w is None else html_wrapper.merge(w, s)
    return html_wrapper.locate(w, len(seen) >= html_wrapper.DISTINCT)


def test_wrapper_finds_the_article_without_names():
    """Pages of one template with classes that say nothing: fixed lines, link lists, optional boxes and short varying ones beside the article."""
    for site in range(12):
        r, pages, truth = random.Random(site), [], []
        for i in range(12):
            own = 900 * site + 30 * i
            blocks = [prose(own + 1, 8)] + [prose(own + 2 + k, r.randint(3, 60)) for k in range(r.randint(1, 6))]
            box = f"<div class=q9>{prose(own + 20, 4)}</div>" if r.random() < 0.5 else ""
            links = "".join(f"<li><a href=/{k}>{prose(own + 21 + k, 2)}</a>" for k in range(r.randint(2, 7)))
            fixed = f"<div class=v2><p>{prose(77_000 + site, 200)}</p><p>{prose(78_000 + site, 9)}</p></div>"
            inside = f"<p class=t>{prose(79_000 + site, 6)}</p>"
            article = f"<h1>{blocks[0]}</h1>" + "".join(f"<p>{b}</p>" for b in blocks[1:]) + inside
            middle = [box, f"<ul>{links}</ul>", fixed] if site % 2 else [fixed, f"<ul>{links}</ul>", box]
            pages.append(f"<html><body><div class=a1>{''.join(middle)}<div class=b2>{article}</div></div><div class=z>{prose(80_000 + site, 12)} {i}</div></body></html>")
            truth.append(" ".join(blocks))
        rule = _induced(pages, True)
        got = [html_wrapper.main_text(html_wrapper.parse(p), rule) for p in pages]
        assert got == truth
        alone = [html_wrapper.main_text(html_wrapper.parse(p)) for p in pages]
        assert sum(x == y for x, y in zip(alone, truth, strict=True)) == 0  # without the host's wrapper no page comes out right


def test_wrapper_alone_finds_the_given_articles():
    """All pages of sf0.1 without any look at element names and classes: the host's wrapper gives what the names give; single pages don't."""
    import pyarrow.parquet as pq

    t = pq.read_table("/root/testdata/sf0.1/pages.parquet").to_pandas()
    hosts = collections.defaultdict(list)
    for u, h in zip(t.url, t.html, strict=True):
        hosts[re.sub(r"^\w+://", "", u).split("/")[0]].append(h)
    differ = alone = 0
    for pages in hosts.values():
        rule, plain = _induced(pages, False), _induced(pages, True)
        for p in pages:
            tree = html_wrapper.parse(p)
            brute = re.search(r"<article>(.*)</article>", p, re.S)[1]
            brute = " ".join(html_wrapper.html.unescape(re.sub(r"</?(?:b|i|a)\b[^>]*>", "", re.sub(r"</?(?:p|h1|br)\b[^>]*>", " ", brute))).split())
            assert html_wrapper.main_text(tree, plain) == brute
            differ += html_wrapper.main_text(tree, rule, False) != brute
            alone += html_wrapper.main_text(tree, None, False) != brute
    assert differ == 0 and alone > 50


CLASHES = ("_id", "_source", "_size", "_total", "_rows", "_copies", "_copy", "_quality", "row", "k1", "size", "copies", "label", "id", "h", "slot", "shard", "sha1", "found", "item", "host", "rule", "held_out", "known", "signature")


@pytest.fixture(scope="module")
def strange(odd):
    """The odd rows with columns that operators might use themselves, and a text of a million signs."""
    spark = odd.sparkSession
    long = spark.createDataFrame([(50, prose(77, 150_000), "en", "a", 9), (51, "x" * 1_000_000, "en", "b", 9), (52, "the the\u00b2 1.2.3.4 " * 40_000, "en", "a", 9)], DOCS).withColumn("score", F.lit("clash"))
    return odd.unionByName(long).withColumns({c: F.lit("clash") for c in CLASHES})


def test_odd_rows_through_every_operator_on_documents(spark, strange, data):
    n, none = strange.count(), strange.limit(0)
    items = table(spark, data, "benchmark").withColumns({"doc_id": F.lit("clash"), "answer": F.lit(1), "words": F.lit(2)})
    labels = table(spark, data, "labels").withColumns({"text": F.lit("clash"), "label": F.lit("clash"), "score": F.lit(1)}).unionByName(spark.createDataFrame([(1, 0, 0), (1, 1, 0), (None, 1, 0), (2, None, 1)], "doc_id long, quality int, toxic int"), allowMissingColumns=True)
    operators = {
        "op1": lambda d: sharding.shard(d, 5), "op3": lm.score, "op7": mixing.mix, "op8": lambda d: pii.detect(d, pii.Field()), "op9": neardup.near_duplicates, "op10": lambda d: quality.classify(d, labels),
    }
    for name, run in operators.items():
        assert run(strange).count() == n, name
        assert run(none).count() == 0, name
    assert {r.doc_id for r in decontam.contaminated(strange, items).collect()} <= {50, 51, 52} and decontam.contaminated(none, items).count() == 0


def test_odd_rows_through_every_stage(spark, strange, tmp_path):
    import corpus_pipeline

    folder = str(tmp_path)
    spark.createDataFrame([(7, 1, 0), (8, 1, 0), (3, 0, 0), (1, 1, 0), (1, 0, 0), (None, 1, 0)], "doc_id long, quality int, toxic int").withColumn("label", F.lit("clash")).write.parquet(f"{folder}/labels.parquet")
    spark.createDataFrame([(1, prose(900, 40)), (None, prose(901, 40)), (2, None), (3, "")], "item_id long, text string").withColumn("doc_id", F.lit("clash")).write.parquet(f"{folder}/benchmark.parquet")
    for name, stage in corpus_pipeline.STAGES:
        for docs in (strange, strange.limit(0)):
            out = stage(spark, docs, folder)
            rows = out.count()
            assert name == "sharding" or out.columns == docs.columns, name
            assert rows <= 3 * docs.count(), name


def test_odd_pages_through_archives(spark):
    rows = [(1, "http://a b/\u00e9?x=%20", "<p>1</p>"), (2, None, "<p>1</p>"), (None, "u", "<p>1</p>"), (4, "", None), (4, "", None), (5, "line\nbreak", "\r\n\r\n" * 40_000), (6, "big", "y" * 3_000_000), (7, "big", "y" * 3_000_000)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumns({c: F.lit("clash") for c in ("sha1", "refers_to", "payload_bytes", "_first", "value", "n")})
    got = warc.archive(pages).collect()
    assert sorted((str(r.page_id), str(r.url)) for r in got) == sorted((str(i), str(u)) for i, u, _ in rows)
    kinds = {r.page_id: (r.record_type, r.refers_to, r.payload_bytes) for r in got}
    assert kinds[2] == ("revisit", 1, 8) and kinds[None] == ("response", None, 8) and kinds[4] == ("response", None, 0) and kinds[7] == ("revisit", 6, 3_000_000)


def test_scratch_needs_a_shared_folder(spark):
    assert Scratch(spark, "x").path("y").count("x-") == 1


def test_group_bounds_hold_what_any_window_can_reach():
    rng = np.random.default_rng(11)
    hashes = rng.integers(0, 2**63, 400, dtype=np.int64).astype(np.uint64) * np.uint64(2)
    space = decontam.Space(np.sort(hashes[:300]), np.linalg.qr(rng.standard_normal((300, 20)))[0].astype(np.float32))
    points = rng.standard_normal((60, 20)).astype(np.float32)
    at, heavy = decontam._finder(space)(rng.choice(hashes, 5000)), rng.uniform(1, 5, 5000)
    slot, new = np.zeros(5000, np.int64), np.zeros(0, np.int64)
    best = (np.append(space.axes, np.zeros((1, 20), np.float32), 0)[at] @ points.T) * heavy[:, None]
    for n in (1, 8, 60):
        groups = decontam._alike(points, n)
        assert sorted(map(tuple, np.concatenate(groups))) == sorted(map(tuple, points))
        gains = [(np.append(np.maximum(space.axes @ g.T, 0).max(1), 0.0), np.zeros(1 << decontam.FOLD_BITS)) for g in groups]
        bound = np.array([np.cumsum(a)[48:] - np.cumsum(a)[:-48] for a in decontam._adds(gains, heavy, at, slot, new)]).max(0)
        true = (np.cumsum(best, 0)[48:] - np.cumsum(best, 0)[:-48]).max(1)
        assert (bound >= true - 1e-3).all()


def test_lm_sums_by_slot_and_steps():
    """Against plain loops and the step written out: slots that occur once, often and nowhere else."""
    rng = np.random.default_rng(4)
    for n, high in ((1, 1), (7, 3), (300, 1 << 15), (300, 40)):
        rows, slots = rng.standard_normal((n, 32)).astype(np.float32), rng.integers(0, high, (6, n), dtype=np.int32)
        at, sums = lm._sums_by_slot(rows, slots)
        true = np.zeros((high, 32))
        np.add.at(true, slots.reshape(-1), np.tile(rows, (6, 1)))
        assert at.tolist() == np.unique(slots).tolist() and np.allclose(sums, true[at], atol=1e-3)
        weights, squares, target = rng.standard_normal((high, 32)).astype(np.float32), np.full((high, 32), 1e-3, np.float32), rng.integers(0, 32, n)
        logits = weights[slots].sum(0)
        gradient = np.exp(logits - logits.max(1, keepdims=True))
        gradient = gradient / gradient.sum(1, keepdims=True) - np.eye(32)[target]
        total = np.zeros((high, 32))
        np.add.at(total, slots.reshape(-1), np.tile(gradient, (6, 1)))
        after, sq = weights.copy(), squares.copy()
        lm._step(after, sq, slots, target)
        assert np.allclose(after, weights - lm.RATE * (total / 16) / np.sqrt(1e-3 + (total / 16) ** 2 + 1e-2), atol=1e-3) and np.allclose(sq, 1e-3 + (total / 16) ** 2, atol=1e-3)


def test_lm_small_partitions_share_a_training_task(spark, data, monkeypatch):
    """A model a task is sent: many small partitions may not write more models than cores or shares of tokens."""
    rows = table(spark, data, "documents").select("doc_id", "text").repartition(60).withColumn("held_out", F.lit(False))
    trainer = lm._trainer

    def counted(*a):
        run = trainer(*a)

        def counting(batches):
            for out in run(batches):
                into.add(1)
                yield out

        return counting

    into = spark.sparkContext.accumulator(0)
    monkeypatch.setattr(lm, "_trainer", counted)
    _, vocabulary, counts = lm.train(Scratch(spark, "lm"), rows)
    assert 0 < into.value <= lm.ROUNDS * max(spark.sparkContext.defaultParallelism, -(-vocabulary.total // lm.SHARE))
    assert vocabulary.total == sum(len(words(r.text)) + 1 for r in rows.collect()) == counts.agg(F.sum("c")).first()[0]


def test_decontamination_keeps_the_driver_small(spark, data):
    """Only slots that have a place come to the driver and go out to the search; sums of a pass come together on the workers."""
    from pyspark import cloudpickle

    docs, items = table(spark, data, "documents"), table(spark, data, "benchmark").select("item_id", F.lower("text").alias("text"), F.lit(None).cast("string").alias("answer"))
    idf, rows = decontam.inverse_frequencies(docs)
    space, held = decontam.latent_space(items, idf), items.collect()
    passages = decontam.prepare(held, space, idf)
    decontam.fold_in(space, docs, idf, rows)
    assert len(space.folded) == (space.spot >= 0).sum() and sorted(space.spot[space.spot >= 0]) == list(range(len(space.folded)))
    assert ((space.folded.astype(float) ** 2).sum(1) >= 0.99 * decontam.LEARNED**2).all()
    assert len(cloudpickle.dumps(decontam._searcher(space, idf, passages))) < 6_000_000
    guess = np.random.default_rng(1).standard_normal((len(space.vocabulary), 4))
    run = decontam._sketch(space.vocabulary, idf, guess)
    batches = [pa.RecordBatch.from_arrays([pa.array([r.text for r in held[i::3]])], ["text"]) for i in range(3)]
    whole, parts = list(run(iter(batches))), [x for b in batches for x in run(iter([b]))]
    once = {x.column("range")[i].as_py(): np.frombuffer(x.column("part")[i].as_py()) for x in whole for i in range(x.num_rows)}
    summed = {x.column("range")[0].as_py(): np.frombuffer(x.column("part")[0].as_py()) for x in decontam._sum_ranges(iter(parts))}
    assert once.keys() == summed.keys() and all(np.allclose(once[k], summed[k]) for k in once)


def test_neardup_edges_take_one_python_step_a_stage(spark, data, monkeypatch):
    """Each Python step of a stage has workers of its own, which stay and hold their memory beside the executor's."""
    keep, plans = Scratch.keep, {}

    def kept(self, frame, name):
        plans.setdefault(name, frame._jdf.queryExecution().executedPlan().toString())
        return keep(self, frame, name)

    monkeypatch.setattr(Scratch, "keep", kept)
    assert neardup.near_duplicates(table(spark, data, "documents")).where("component_id <> doc_id").count() > 0
    stages = re.split(r"\n.*Exchange.*", plans["edges"])  # the plan is one line of steps
    assert len(stages) > 2 and [s.count("MapInArrow") for s in stages if "InArrow" in s] == [1] * sum("InArrow" in s for s in stages)


def test_lm_looks_words_up_as_a_table_does():
    """Heads of any size, words that crowd one bucket, the least and the largest hash."""
    rng = np.random.default_rng(6)
    for own in ([], [0], [2**64 - 1], rng.integers(0, 2**63, 5_000), [*range(300), 2**64 - 1, *range(2**63, 2**63 + 50)]):
        hashed = np.unique(np.array(list(own), np.uint64))
        count, rank = rng.integers(1, 99, len(hashed)), rng.permutation(len(hashed))
        known = {h: (r, c) for h, r, c in zip(hashed.tolist(), rank.tolist(), count.tolist(), strict=True)}
        asked = np.concatenate([hashed, hashed + np.uint64(1), rng.integers(0, 2**63, 500).astype(np.uint64), np.array([0, 2**64 - 1], np.uint64)])
        got = lm.Vocabulary(hashed, count, rank, 0, 0, np.zeros(1)).look(asked)
        assert list(zip(*(x.tolist() for x in got), strict=True)) == [known.get(h, (lm.HEAD, 0)) for h in asked.tolist()]


def test_lm_probabilities_of_any_range():
    """Narrow logits, which share a shift, and wide ones: against double precision."""
    rng = np.random.default_rng(8)
    for scale in (0.0, 1.0, 10.0, 1e3, 1e6):
        logits, target = (rng.standard_normal((200, 32)) * scale).astype(np.float32), rng.integers(0, 32, 200)
        true = logits.astype(np.float64) - logits.max(1, keepdims=True)
        true -= np.log(np.exp(true).sum(1, keepdims=True))
        assert np.allclose(lm._log_probabilities(logits.copy(), target), true[np.arange(200), target], rtol=1e-5, atol=1e-5)
        shares = logits.copy()
        shares /= lm._exp(shares)[:, None]
        assert np.allclose(shares, np.exp(true), atol=1e-5)


def test_lm_work_of_a_minibatch():
    """CPU time of sums by slot, gathers and lookups against their plain forms, which took most of a training task."""

    def least(f):
        times = []
        for _ in range(9):
            began = time.thread_time()
            f()
            times.append(time.thread_time() - began)
        return min(times)

    rng, n = np.random.default_rng(9), lm.MINIBATCH
    rows, weights = rng.standard_normal((n, 32)).astype(np.float32), rng.standard_normal((1 << lm.CLASS_BITS, 32)).astype(np.float32)
    slots = np.concatenate([np.full((1, n), 7), rng.zipf(1.3, (3, n)) * 7919 % (1 << lm.CLASS_BITS), rng.integers(0, 1 << lm.CLASS_BITS, (2, n))]).astype(np.int32)

    def plain():
        out = weights[slots[0]]
        for s in slots[1:]:
            out += weights[s]
        flat = slots.astype(np.uint16).reshape(-1)
        order = np.argsort(flat, kind="stable")
        first = np.flatnonzero(np.diff(flat[order], prepend=-1))
        return np.add.reduceat(rows[order % n], first)

    assert least(lambda: (lm._logits(weights, slots), lm._sums_by_slot(rows, slots))) < 0.75 * least(plain)
    hashed = np.unique(rng.integers(0, 2**63, 100_000).astype(np.uint64) * np.uint64(2))
    asked, vocabulary = hashed[rng.integers(0, len(hashed), 200_000)], lm.Vocabulary(hashed, hashed, hashed, 0, 0, np.zeros(1))
    vocabulary.look(asked[:1])
    assert least(lambda: vocabulary.look(asked)) < 0.75 * least(lambda: np.searchsorted(hashed, asked))
