"""Personal data in texts: fixed patterns, and a semi-Markov conditional random field for what they miss."""

from __future__ import annotations

import hashlib
import math
import re
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

KINDS = ("email", "ip", "card", "phone")
# The base patterns. Look-behinds only skip starts that can't be leftmost.
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
_CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_HINT = re.compile(r"[0-9@]|\b(?:at|dot)\b|\[at\]|\(at\)", re.I)

Span = tuple[int, str, int]  # start, kind, end; code points


def luhn(digits: str) -> bool:
    total = 0
    for i, d in enumerate(reversed(digits)):
        n = int(d) * (1 + i % 2)
        total += n - 9 * (n > 9)
    return total % 10 == 0


def _digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def _at_most_255(digits: str) -> bool:
    """Of ASCII digits, however many; leading zeros count for nothing."""
    own = digits.lstrip("0")
    return len(own) < 3 or (len(own) == 3 and own <= "255")


def base_spans(text: str) -> list[Span]:
    """Leftmost non-overlapping matches of each kind that hold; sorted by start, then kind."""
    out: list[Span] = []
    done, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in _LOCAL:
            start -= 1
        m = _DOMAIN.match(text, at + 1) if start < at else None
        if m:
            out.append((start, "email", m.end()))
            done = m.end()
            at = text.find("@", done)
        else:
            at = text.find("@", at + 1)
    for m in _IP.finditer(text):
        if all(_at_most_255(p) for p in m[0].split(".")):
            out.append((m.start(), "ip", m.end()))
    for m in _CARD.finditer(text):
        digits = _digits(m[0])
        if 14 <= len(digits) <= 19 and luhn(digits):
            out.append((m.start(), "card", m.end()))
    for m in _PHONE.finditer(text):
        if 10 <= len(_digits(m[0])) <= 15:
            out.append((m.start(), "phone", m.end()))
    return sorted(out, key=lambda s: (s[0], KINDS.index(s[1])))


# --- the model -------------------------------------------------------------------------------------------------

#: Longest entity in words; words beside a marked one that belong to its zone; words of a zone.
LONGEST, MARGIN, ZONE = 8, 3, 60
#: Zones that the model is fitted on at most, and passes over them.
SAMPLE, EPOCHS = 1_200, 8
#: A span is added from this posterior chance on.
SURE = 0.9
_WORD = re.compile(r"[^\s|]+")
_AT = re.compile(r"^[\[({<]?(?:at|@)[\])}>]?$", re.I)
_DOT = re.compile(r"^[\[({<]?dot[\])}>]?$", re.I)
_OBSCURED = re.compile(r"[\[({<](?:at|dot)[\])}>]", re.I)


@dataclass
class Zone:
    """A run of words around marked ones; offsets are into the text."""

    words: list[str]
    starts: list[int]
    ends: list[int]
    cut: bool = False  # the run goes on; the next zone begins LONGEST words before this one's end


def _marked(word: str) -> bool:
    return any("0" <= c <= "9" for c in word) or "@" in word or bool(_OBSCURED.search(word)) or bool(_AT.match(word)) and not word.isalpha()


def zones(text: str) -> Iterator[Zone]:
    """Word runs that may hold an entity: marked words with MARGIN words on either side.

    A run of more than ZONE words comes in zones that overlap by the longest entity, so none is lost at a seam.
    """
    found = [(m[0], m.start(), m.end()) for m in _WORD.finditer(text)] if _HINT.search(text) else []
    i, n = 0, len(found)
    while i < n:
        if not _marked(found[i][0]):
            i += 1
            continue
        a, last, j = max(0, i - MARGIN), i, i + 1
        while j < n and j <= last + 2 * MARGIN and j - a < ZONE:
            if _marked(found[j][0]):
                last = j
            j += 1
        cut = j < n and j - a >= ZONE and j <= last + 2 * MARGIN
        end = j if cut else min(n, last + MARGIN + 1)
        yield Zone(*(list(x) for x in zip(*found[a:end], strict=True)), cut)
        i = end - LONGEST + MARGIN if cut else last + 1


def trim(zone: Zone, i: int, j: int) -> tuple[int, int, str]:
    """Start, end and text of words i..j-1 without sentence signs around them."""
    body = " ".join(zone.words[i:j])
    left = len(body) - len(body.lstrip("\"'<[{,;:.!?*#$%&=|"))
    right = len(body) - len(body.rstrip("\"'>]},;:.!?*#$%&=|"))
    core = body[left : len(body) - right]
    if core.startswith("(") and ")" not in core:
        left, core = left + 1, core[1:]
    if core.endswith(")") and "(" not in core:
        right, core = right + 1, core[:-1]
    return zone.starts[i] + left, zone.ends[j - 1] - right, core


def _shape(s: str) -> str:
    return re.sub(r"(.)\1+", r"\1+", re.sub(r"[^\W\d_]", "a", re.sub(r"[0-9]", "0", s)))


def segment_features(zone: Zone, i: int, j: int, kind: str) -> list[str]:
    """Features of a whole candidate: its shape, digits, checksum, separators, and the words around it."""
    _, _, core = trim(zone, i, j)
    digits, letters = _digits(core), sum(c.isalpha() for c in core)
    low = core.lower()
    octets = re.split(r"[.\[\]() ]+", low) if letters == 0 else []
    facts = [
        "bias", f"words={j - i}", f"digits={min(len(digits), 21)}", f"letters={min(letters, 8)}", f"shape={_shape(core)[:24]}",
        f"luhn={14 <= len(digits) <= 19 and luhn(digits)}", f"at={'@' in core or bool(re.search(r'[(<{[ ]at[)>}\\] ]', low))}", f"dot={bool(re.search(r'[(<{[ ]dot[)>}\\] ]|[a-z0-9][.][a-z]{2,}$', low))}",
        f"plus={core[:1] == '+' or core[:2] == '00'}", f"round={'(' in core and ')' in core}", f"octets={len([o for o in octets if o and not o.strip('0123456789') and _at_most_255(o)])}of{min(len(octets), 6)}",
        f"groups={'-'.join(str(len(g)) for g in re.split(r'[^0-9]+', core.strip('+() ')) if g)[:24] if letters == 0 else 'x'}",
        f"before={zone.words[i - 1].lower().strip('.,:;()') if i and zone.words[i - 1].lower().strip('.,:;()') in CUES else ''}", f"token={bool(re.search(r'[0-9][a-f]|[a-f][0-9]', low)) and '@' not in core}",
    ]
    return [f"{kind}:{f}" for f in facts]


#: Words whose place before a number says what it is.
CUES = frozenset("call phone tel telephone fax mobile email mail e-mail contact ip address host server card visa account version level no number".split())


def candidates(zone: Zone, i: int) -> list[int]:
    """Ends of the candidate entities that start at word i."""
    out = []
    for j in range(i + 1, min(len(zone.words), i + LONGEST) + 1):
        words = zone.words[i:j]
        digits = sum(len(_digits(w)) for w in words)
        joined = any("@" in w or _OBSCURED.search(w) or _AT.match(w) for w in words)
        if (digits >= 4 or joined) and (j - i == 1 or all(any(c.isdigit() for c in w) or "@" in w or joined for w in (words[0], words[-1]))):
            out.append(j)
    return out


@dataclass
class Field:
    """A semi-Markov field: a segmentation's weight is exp of the sum of its segments' scores."""

    weights: dict[str, float] = field(default_factory=lambda: defaultdict(float))

    def lattice(self, zone: Zone) -> list[list[tuple[int, str, list[str], float]]]:
        """Segments by start word: (end, kind or '', features, score). A single word is always a segment of no kind."""
        out = []
        for i in range(len(zone.words)):
            plain = [f":marked={_marked(zone.words[i])}", f":shape={_shape(zone.words[i])[:16]}"]
            row = [(i + 1, "", plain, self.total(plain))]
            for j in candidates(zone, i):
                row += [(j, k, f, self.total(f)) for k in KINDS for f in [segment_features(zone, i, j, k)]]
            out.append(row)
        return out

    def total(self, features: list[str]) -> float:
        return sum(self.weights[f] if f in self.weights else 0.0 for f in features)

    @staticmethod
    def forward_backward(lattice) -> tuple[list[float], list[float]]:
        n = len(lattice)
        forward, backward = [-math.inf] * (n + 1), [-math.inf] * (n + 1)
        forward[0] = backward[n] = 0.0
        for i in range(n):
            for j, _, _, s in lattice[i]:
                forward[j] = _plus(forward[j], forward[i] + s)
        for i in range(n - 1, -1, -1):
            for j, _, _, s in lattice[i]:
                backward[i] = _plus(backward[i], s + backward[j])
        return forward, backward

    def decode(self, zone: Zone) -> list[tuple[int, int, str, float]]:
        """The best segmentation's entities with their posterior chances."""
        lattice, n = self.lattice(zone), len(zone.words)
        best, back = [-math.inf] * (n + 1), [None] * (n + 1)
        best[0] = 0.0
        for i in range(n):
            for j, kind, _, s in lattice[i]:
                if best[i] + s > best[j]:
                    best[j], back[j] = best[i] + s, (i, kind, s)
        forward, backward = self.forward_backward(lattice)
        out, at = [], n
        while at:
            i, kind, s = back[at]
            if kind:
                out.append((i, at, kind, math.exp(forward[i] + s + backward[at] - forward[n])))
            at = i
        return out[::-1]

    def learn(self, zone: Zone, gold: set[tuple[int, int, str]], rate: float, decay: float = 1e-4) -> None:
        """One gradient step on the log-likelihood of the gold segmentation."""
        lattice, n = self.lattice(zone), len(zone.words)
        forward, backward = self.forward_backward(lattice)
        covered = {w for a, b, _ in gold for w in range(a, b)}
        for i in range(n):
            for j, kind, features, s in lattice[i]:
                expected = math.exp(forward[i] + s + backward[j] - forward[n])
                true = (i, j, kind) in gold if kind else i not in covered
                if abs(true - expected) > 1e-4:
                    for f in features:
                        w = self.weights[f]
                        self.weights[f] = w + rate * ((true - expected) - decay * w)


def _plus(a: float, b: float) -> float:
    if a < b:
        a, b = b, a
    return a if b == -math.inf else a + math.log1p(math.exp(b - a))


def variants(kind: str, s: str, turn: int) -> str:
    """Another way to write an entity, as people do; turn chooses it."""
    digits = _digits(s)
    if kind == "phone":
        ten, ways = digits[-10:], ("({}) {}-{}", "{}-{}-{}", "{}.{}.{}", "001-{}-{}-{}", "({}){}-{}")
        return ways[turn % len(ways)].format(ten[:3], ten[3:6], ten[6:])
    if kind == "email":
        user, _, host = s.partition("@")
        ways = (f"{user} (at) {host}", f"{user}[at]{host}", f"{user} [at] {host.replace('.', ' [dot] ')}", f"{user}(at){host.replace('.', '(dot)')}", f"{user} @ {host}")
        return ways[turn % len(ways)]
    if kind == "ip":
        return (s.replace(".", "[.]"), s.replace(".", "(.)"))[turn % 2]
    four = [digits[i : i + 4] for i in range(0, len(digits), 4)]
    return (".".join(four), " - ".join(four), "/".join(four))[turn % 3]


def _gold(zone: Zone, spans: list[Span]) -> set[tuple[int, int, str]] | None:
    """Base spans as word runs; None if one does not fit the words."""
    out = set()
    for a, kind, b in spans:
        inside = [w for w in range(len(zone.words)) if zone.starts[w] < b and zone.ends[w] > a]
        if not inside or len(inside) > LONGEST:
            return None
        out.add((inside[0], inside[-1] + 1, kind))
    return out if len({w for a, b, _ in out for w in range(a, b)}) == sum(b - a for a, b, _ in out) else None


def fit(texts: list[str], sample: int = SAMPLE, epochs: int = EPOCHS) -> Field:
    """A field fitted on at most `sample` zones of the texts.

    Gold entities are the base spans of a zone. Zones with just one are learned again with
    the entity written another way, so the field finds what the patterns do not; numbers that fail a check are no entity.
    """
    model, cases, turn = Field(), [], 0
    for text in texts:
        spans = base_spans(text)
        for zone in zones(text):
            own = [s for s in spans if s[0] >= zone.starts[0] and s[2] <= zone.ends[-1]]
            gold = _gold(zone, own)
            if gold is None:
                continue
            cases.append((zone, gold))
            for a, b, kind in sorted(gold):
                start, end, core = trim(zone, a, b)
                before, after = " ".join(zone.words[:a]), " ".join(zone.words[b:])
                for _ in range(4 if kind == "email" else 1):  # rarer, and written in more ways
                    turn += 1
                    new = variants(kind, core, turn)
                    line = f"{before} {new} {after}".strip()
                    found = [(m[0], m.start(), m.end()) for m in _WORD.finditer(line)]
                    other = Zone(*(list(x) for x in zip(*found, strict=True)))
                    first, count = len(before.split()), len(new.split())
                    if count <= LONGEST and len(gold) == 1:
                        cases.append((other, {(first, first + count, kind)}))
        if len(cases) >= sample:
            break
    for epoch in range(epochs):
        for zone, gold in cases[:sample]:
            model.learn(zone, gold, 0.3 / (1 + epoch))
    model.weights = dict(model.weights)
    return model


def find(text: str, model: Field) -> tuple[list[Span], list[Span]]:
    """Base spans, and base spans with what the field adds; what it finds must not touch a base span."""
    if not _HINT.search(text):
        return [], []
    base = base_spans(text)
    taken = [(a, b) for a, _, b in base]
    more: list[Span] = []
    for zone in zones(text):
        if sum(1 for i in range(len(zone.words)) for _ in candidates(zone, i)) == 0:
            continue
        for i, j, kind, chance in model.decode(zone):
            if zone.cut and j == len(zone.words):
                continue  # whole in the next zone
            start, end, _ = trim(zone, i, j)
            if chance >= SURE and start < end and all(end <= a or start >= b for a, b in taken):
                more.append((start, kind, end))
                taken.append((start, end))
    return base, sorted([*base, *more], key=lambda s: (s[0], KINDS.index(s[1])))


def spelled(spans: list[Span]) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, k, b in spans)


def redact(text: str, spans: list[Span]) -> str:
    """The text with every span replaced by its kind in brackets."""
    out, at = [], 0
    for a, kind, b in sorted(spans):
        if a >= at:
            out += [text[at:a], f"[{kind}]"]
            at = b
    return "".join([*out, text[at:]])


#: Texts that training zones are taken from at most, out of POOL times as many documents with the smallest hashes.
TEXTS, POOL = 1_500, 6
RESULT = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_found long, n_added long"
#: Texts of so many signs or more are not trained on, which bounds what the driver gets; they are searched whole.
TRAIN_SIGNS = 20_000


def train(docs: DataFrame) -> Field:
    """A field from a bounded sample of texts that hold a digit or an at sign; shorter than TRAIN_SIGNS.

    A hash of doc_id first cuts the documents to about TEXTS * POOL, so what reaches the driver does not grow with them.
    """
    share = max(1, docs.count() // (TEXTS * POOL))
    pool = docs.where(F.pmod(F.xxhash64("doc_id"), F.lit(share)) == 0)
    few = pool.where(F.col("text").rlike("[0-9@]") & (F.length("text") < TRAIN_SIGNS)).orderBy(F.xxhash64("doc_id"), "doc_id").select("text").limit(TEXTS)
    return fit([r.text for r in few.collect()])


def detect(docs: DataFrame, model: Field | None = None) -> DataFrame:
    """doc_id, counts and digest of the base spans, all spans, their number, and how many the field added; one row per row of docs.

    Counts by kind are of base spans, so they do not depend on what was learned; n_found counts all. Null and empty texts have none. Offsets are code points, ends exclusive.
    Texts are searched whole, whatever their length; equal texts get equal spans, repeated rows and a null doc_id keep
    their rows, other columns of docs don't matter, an empty table gives no rows.
    """
    model = model or train(docs)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [x.split()[0] for x in RESULT.split(", ")]
        for batch in batches:
            out: dict[str, list] = {n: [] for n in names[1:]}
            for text in batch.column("text").to_pylist():
                base, spans = find(text or "", model)
                for kind in KINDS:
                    out[f"n_{kind}"].append(sum(k == kind for _, k, _ in base))
                out["base_sha256"].append(hashlib.sha256(spelled(base).encode()).hexdigest())
                out["spans"].append(spelled(spans))
                out["n_found"].append(len(spans))
                out["n_added"].append(len(spans) - len(base))
            kinds = [pa.int64()] * 4 + [pa.string()] * 2 + [pa.int64()] * 2
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array(out[n], k) for n, k in zip(names[1:], kinds, strict=True))], names)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, RESULT)
