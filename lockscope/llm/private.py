"""Personal data: strict patterns, and boosted trees over a wider set of candidate spans.

The strict (base) patterns always count. High-recall generators propose looser spans of the same kinds (spelled-out or
spaced addresses, telephone numbers without a plus, cards with other separators), which may overlap. Trees score each
candidate by its format and context; what passes its kind's calibrated threshold and touches no base span of its kind is
added, best first where candidates overlap.

Labels for the fit come from the corpus: valid base spans of a bounded sample, as they stand and rewritten into looser
forms, against candidates that fail the checks and rewritten failures, of whatever kind they look. Loose candidates in the rest of the text that pass
the check of their kind may well be real, so they have no label and take no part.
"""

from __future__ import annotations

import hashlib
import random
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from lockscope.llm import exchange as X
from lockscope.llm.boosting import Booster, boost, calibrate, threshold_for

KINDS = ("email", "ip", "card", "phone")
#: Rows that the fit may read, taken by a hash of the id among rows with a digit or an at sign.
TRAIN_ROWS = 1500
PRECISION = 0.99

# Characters and forms of the base patterns.
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_DIGIT = re.compile("[0-9]")

_LOOSE = {
    "email": re.compile(r"[\w.+-]{1,64} ?(?:\(at\)|\[at\]|\{at\}|@) ?[\w-]{1,63}(?: ?(?:\.|\(dot\)|\[dot\]|\{dot\}) ?[\w-]{1,63}){1,5}"),
    "ip": re.compile(r"(?<![0-9.])[0-9]{1,3}(?: ?(?:\.|\[\.\]|\(\.\)) ?[0-9]{1,3}){3}(?![0-9.])"),
    "card": re.compile(r"(?<![0-9])[0-9]{4}(?:[./_ -]{1,2}[0-9]{4}){2}[./_ -]{1,2}[0-9]{1,7}(?![0-9])"),
    "phone": re.compile(r"(?<![0-9+])(?:00[0-9]{1,3}[ .-]?)?\(?[0-9]{2,4}\)?[ ./-]{1,2}[0-9]{3,4}[ ./-][0-9]{3,4}(?![0-9])"),
}
_HINTS = {
    "email": ("mail", "contact", "write", "@"),
    "ip": ("ip", "host", "server", "addr"),
    "card": ("card", "visa", "credit", "pay"),
    "phone": ("phone", "tel", "call", "fax"),
}


def luhn(digits: str) -> bool:
    total = 0
    for k, d in enumerate(reversed(digits)):
        v = ord(d) - 48
        total += v if k % 2 == 0 else (2 * v - 9 if v > 4 else 2 * v)
    return total % 10 == 0


def _digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def _emails(text: str) -> Iterator[tuple[int, int]]:
    done, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in _LOCAL:
            start -= 1
        m = _DOMAIN.match(text, at) if start < at else None
        if m:
            done = m.end()
            yield start, done
        at = text.find("@", max(at + 1, done))


def valid(kind: str, s: str) -> bool:
    if kind == "ip":
        return all(len(p) < 4 + p.count("0") and int(p.lstrip("0")[:4] or 0) <= 255 for p in s.split("."))
    n = len(d := _digits(s)) if kind != "email" else 0
    return kind == "email" or (13 <= n <= 19 and luhn(d) if kind == "card" else 9 <= n <= 15)


def plausible(kind: str, s: str) -> bool:
    """Whether a loose span passes the check of its kind once its separators are made strict."""
    if kind == "email":
        return re.search(r"[^\W\d_]{2,}$", s) is not None
    return valid(kind, ".".join(re.findall("[0-9]+", s)) if kind == "ip" else s)


def matches(text: str) -> list[tuple[str, int, int]]:
    """Leftmost matches of each pattern, whether they pass its check or not."""
    out = [("email", s, e) for s, e in _emails(text)]
    if _DIGIT.search(text):
        for kind, pattern in (("ip", _IP), ("card", _CARD), ("phone", _PHONE)):
            out += [(kind, *m.span()) for m in pattern.finditer(text)]
    return out


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """The strict spans, by kind as listed, then start."""
    return [(k, s, e) for k, s, e in matches(text) if valid(k, text[s:e])]


def candidates(text: str) -> list[tuple[str, int, int]]:
    """Loose spans of all kinds; they may overlap."""
    out = []
    if "@" in text or "at" in text and ("(at)" in text or "[at]" in text or "{at}" in text):
        for m in re.finditer(r"\(at\)|\[at\]|\{at\}|@", text):
            lo = max(0, m.start() - 66)
            found = _LOOSE["email"].search(text, lo, m.end() + 400)
            while found and found.end() < m.end():
                found = _LOOSE["email"].search(text, found.end(), m.end() + 400)
            if found and found.start() <= m.start():
                out.append(("email", *found.span()))
    if _DIGIT.search(text):
        for kind in ("ip", "card", "phone"):
            out += [(kind, *m.span()) for m in _LOOSE[kind].finditer(text)]
    return list(dict.fromkeys(out))


def features(text: str, kind: str, start: int, end: int) -> list[float]:
    """Format of the span and its surroundings, as numbers."""
    s = text[start:end]
    d = _digits(s)
    groups = re.findall("[0-9]+", s)
    before, after = text[max(0, start - 24) : start], text[end : end + 12]
    cls = lambda c: 0 if not c else 1 if c.isspace() else 2 if c.isalpha() else 3 if c.isdigit() else 4
    low = before.lower()
    return [
        *(kind == k for k in KINDS), len(s), len(d), len(groups), max(map(len, groups), default=0), min(map(len, groups), default=0),
        len(set(d)), sum(c.isalpha() for c in s), s.count("."), s.count("-"), s.count(" "), s.count("("), "+" in s, "@" in s, "at" in s, "/" in s or "_" in s,
        luhn(d) and len(d) > 1, sum(len(g) <= 3 and int(g[:4]) <= 255 for g in groups), d[:1] == "0", (d[0] in "3456789") if d else 0,
        len(s.rsplit(".", 1)[-1]) if kind == "email" else 0, cls(before[-1:]), cls(after[:1]), "=" in before[-4:] or ":" in before[-3:],
        *(any(h in low for h in _HINTS[k]) for k in KINDS),
    ]


def _loosened(kind: str, s: str, rng: random.Random) -> str:
    if kind == "email":
        at, dot = rng.choice([(" (at) ", " (dot) "), (" [at] ", "."), ("(at)", "."), (" @ ", "."), ("{at}", " {dot} ")])
        name, _, domain = s.partition("@")
        return name + at + domain.replace(".", dot)
    if kind == "ip":
        return s.replace(".", rng.choice([" . ", "[.]", "(.)", ". "]))
    d = _digits(s)
    if kind == "card":
        return rng.choice([".", "/", " - ", "_"]).join([d[:4], d[4:8], d[8:12], d[12:]])
    d = d[-10:].rjust(10, "5")
    return rng.choice(["({}) {}-{}", "{}-{}-{}", "{}.{}.{}", "00{} {} {}"]).format(d[:3], d[3:6], d[6:])


def _spoiled(kind: str, s: str, rng: random.Random) -> str:
    """A string of the loose form of a kind that isn't of the kind."""
    number = lambda n: "".join(rng.choice("0123456789") for _ in range(n))
    if kind == "email":
        return rng.choice(["{} @ {}.{}", "{}@{}.{}"]).format(number(2), number(3), number(1))
    if kind == "ip":
        return ".".join(str(rng.randint(256, 999)) for _ in range(4))
    if kind == "card":
        while luhn(d := number(16)):
            pass
        return rng.choice([".", "/", " - ", "_"]).join([d[:4], d[4:8], d[8:12], d[12:]])
    return rng.choice(["{}/{}/{}", "{} {} {}", "{}-{}-{}"]).format(number(4), number(4), number(4))


@dataclass
class Detector:
    booster: Booster | None
    threshold: dict[str, float]

    def spans(self, text: str) -> tuple[list[tuple[str, int, int]], list[tuple[str, int, int]]]:
        """(base, added) spans, each by kind as listed, then start."""
        base = base_spans(text)
        if not self.booster:
            return base, []
        taken: dict[str, list[tuple[int, int]]] = {k: [] for k in KINDS}
        for k, s, e in base:
            taken[k].append((s, e))
        loose = [c for c in candidates(text) if not any(s < c[2] and c[1] < e for v in taken.values() for s, e in v)]
        if not loose:
            return base, []
        p = self.booster.probability(np.array([features(text, *c) for c in loose], dtype=float))
        added = []
        for i in np.argsort(-p, kind="stable").tolist():
            kind, s, e = loose[i]
            if p[i] >= self.threshold[kind] and not any(a < e and s < b for _, a, b in added):
                added.append(loose[i])
        return base, sorted(added, key=lambda c: (KINDS.index(c[0]), c[1], c[2]))


def fit(texts: list[str], seed: int = 7, precision: float = PRECISION) -> Detector:
    """Trees and thresholds from texts alone; without base spans in them there is nothing to learn, and no trees."""
    rng = random.Random(seed)
    x, y, kinds, fold = [], [], [], []

    def add(text: str, kind: str, start: int, end: int, label: bool, part: int) -> None:
        x.append(features(text, kind, start, end))
        y.append(label)
        kinds.append(kind)
        fold.append(part)

    for n, text in enumerate(texts):
        found = matches(text)
        good = [(k, s, e) for k, s, e in found if valid(k, text[s:e])]
        for k, s, e in found:
            add(text, k, s, e, valid(k, text[s:e]), n % 3)
        for k, s, e in good:
            for make, label in ((_loosened, True), (_spoiled, False)):
                other = make(k, text[s:e], rng)
                lo = max(0, s - 40)
                around = text[lo:s] + other + text[e : e + 40]
                add(around, k, s - lo, s - lo + len(other), label, n % 3)
                if not label:
                    for c, a, b in candidates(around):
                        if c != k and a < s - lo + len(other) and s - lo < b:
                            add(around, c, a, b, False, n % 3)
        for k, s, e in candidates(text):
            if not any(a < e and s < b for _, a, b in good) and not plausible(k, text[s:e]):
                add(text, k, s, e, False, n % 3)
    y_, fold_, kinds_ = np.array(y, dtype=float), np.array(fold), np.array(kinds)
    x_ = np.array(x, dtype=float)
    if not len(y_) or y_.min() == y_.max() or not (fold_ == 0).any() or not (fold_ > 0).any():
        return Detector(None, {})
    rest = fold_ > 0
    model = boost(x_[rest], y_[rest])
    calibrate(model, x_[~rest], y_[~rest])
    p = model.probability(x_[~rest])
    thresholds = {}
    for k in KINDS:
        own = kinds_[~rest] == k
        thresholds[k] = threshold_for(p[own], y_[~rest][own], precision) if own.any() else 1.1
    return Detector(model, thresholds)


def train(docs: DataFrame, train_rows: int = TRAIN_ROWS, id_col: str = "doc_id", text_col: str = "text") -> Detector:
    """Fit on about train_rows rows with a digit or an at sign, chosen by a hash of the id."""
    some = docs.where(F.col(text_col).rlike("[0-9@]")).select(F.pmod(F.xxhash64(F.col(id_col), F.lit(2)), F.lit(1 << 30)).alias("h"), F.col(text_col).cast("string").alias("text"))
    share = min(1.0, train_rows / max(1, some.count()))
    return fit([r["text"] for r in some.where(F.col("h") < int(share * (1 << 30))).collect()])


def _joined(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{s}:{e}" for k, s, e in spans)


def redacted(text: str, spans: list[tuple[str, int, int]]) -> str:
    """Each union of overlapping spans becomes the name of its first kind in brackets."""
    out, at = [], 0
    for kind, s, e in sorted(spans, key=lambda c: (c[1], -c[2])):
        if s >= at:
            out += [text[at:s], f"[{kind.upper()}]"]
        at = max(at, e)
    return "".join([*out, text[at:]])


def detect(docs: DataFrame, detector: Detector, id_col: str = "doc_id", text_col: str = "text", keep: list[str] | None = None, with_text: bool = False) -> DataFrame:
    """A row for each input row: the id, n_email, n_ip, n_card, n_phone (base spans), base_sha256, spans (base and added, by
    kind and start, as kind:start:end in code points), n_added and, if with_text, redacted.

    Null and empty texts have no spans; a null text stays null when redacted. Spans of one kind don't overlap. keep:
    input columns to carry along; others are left out.
    """
    kind = docs.schema[id_col].dataType
    keep = keep or []
    shared = docs.sparkSession.sparkContext.broadcast(detector)
    rows = docs.select(F.col(id_col).alias("_id"), F.col(text_col).cast("string").alias("_text"), *[F.col(c).alias(f"_keep_{c}") for c in keep])
    schema = f"`{id_col}` {kind.simpleString()}, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_added long" + ", redacted string" * with_text + "".join(f", `_keep_{c}` {docs.schema[c].dataType.simpleString()}" for c in keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        detector = shared.value
        nothing = hashlib.sha256(b"").hexdigest()
        for b in batches:
            counts: list[list[int]] = [[] for _ in KINDS]
            digests, spans, extra, clean = [], [], [], []
            for text in b.column("_text").to_pylist():
                base, added = detector.spans(text) if text else ([], [])
                for c, k in zip(counts, KINDS, strict=True):
                    c.append(sum(x[0] == k for x in base))
                digests.append(hashlib.sha256(_joined(base).encode()).hexdigest() if base else nothing)
                both = sorted([*base, *added], key=lambda c: (KINDS.index(c[0]), c[1], c[2])) if added else base
                spans.append(_joined(both))
                extra.append(len(added))
                if with_text:
                    clean.append(redacted(text, both) if both else text)
            columns = [b.column("_id").cast(to_arrow_type(kind)), *(pa.array(c, type=pa.int64()) for c in counts), pa.array(digests, type=pa.string()), pa.array(spans, type=pa.string()), pa.array(extra, type=pa.int64())]
            names = [id_col, *(f"n_{k}" for k in KINDS), "base_sha256", "spans", "n_added"]
            if with_text:
                columns.append(pa.array(clean, type=pa.string()))
                names.append("redacted")
            yield pa.record_batch([*columns, *(b.column(f"_keep_{c}") for c in keep)], names=[*names, *(f"_keep_{c}" for c in keep)])

    return X.mapped(rows, run, schema)


def find(docs: DataFrame, train_rows: int = TRAIN_ROWS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Train and detect on one table; see train and detect."""
    return detect(docs, train(docs, train_rows, id_col, text_col), id_col, text_col)
