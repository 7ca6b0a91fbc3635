"""Personal data: base patterns, and boosted trees over candidates that generous generators propose.

Every kind has a generator that proposes spans, also overlapping ones, in forms that the base patterns miss. Trees see format
(digits, separators, grouping, checksums) and context (what stands on either side). They are fitted on a bounded sample:
base spans as they stand and written in other ways, in their own context, against forms made by rule that only look alike and
against unlabelled candidates; unlabelled ones that a first fit takes for personal data are left out of the second. A
threshold calibrated on documents kept aside decides which further candidates become spans.
"""

from __future__ import annotations

import random
import re
import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import textkit as tk
from .scratch import require
from .spans import Span, digest, merged, written

KINDS = ("email", "ip", "card", "phone", "email_like", "ip_like", "card_like", "phone_like", "iban_like", "id_like")
SAMPLE_DOCS = 20_000
CANDIDATES = 20_000  # most candidates that the trees are fitted on, by hash
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
_CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_DIGITS = re.compile(r"[0-9]")
_DATE = re.compile(r"(?<![0-9])(?:(?:19|20)[0-9]{2}[-/. ][0-9]{1,2}[-/. ][0-9]{1,2}|[0-9]{1,2}[-/. ][0-9]{1,2}[-/. ](?:19|20)[0-9]{2})(?![0-9])")
_DOT = r"\x20?(?:\.|\(dot\)|\[dot\]|\[\.\]|\(\.\)|\x20dot\x20)\x20?"
#: Generators: a kind, characters one of which a text must hold, and a generous pattern.
GENERATORS = (
    ("email_like", "@", re.compile(rf"[A-Za-z0-9._%+-]{{1,64}}(?:\x20@\x20?|@\x20)[A-Za-z0-9-]{{1,63}}(?:{_DOT}[A-Za-z0-9-]{{2,63}}){{1,4}}", re.IGNORECASE)),
    ("email_like", "tT", re.compile(rf"[A-Za-z0-9._%+-]{{1,64}}\x20?(?:\(at\)|\[at\]|\x20at\x20)\x20?[A-Za-z0-9-]{{1,63}}(?:{_DOT}[A-Za-z0-9-]{{2,63}}){{1,4}}", re.IGNORECASE)),
    ("ip_like", ".-_tT", re.compile(r"[0-9]{1,3}(?:(?:\[\.\]|\(\.\)|\x20\.\x20|\x20dot\x20|\(dot\)|\[dot\]|[-_])[0-9]{1,3}){3}(?![0-9])", re.IGNORECASE)),
    ("ip_like", ":", re.compile(r"(?<![0-9A-Za-z:])(?:[0-9A-Fa-f]{1,4}:){2,7}(?::?[0-9A-Fa-f]{1,4}){1,6}(?![0-9A-Za-z:])")),
    ("card_like", "0123456789", re.compile(r"[0-9](?:[._/\x20-]{0,3}[0-9]){12,18}")),
    ("phone_like", "0123456789", re.compile(r"\(?[0-9][0-9().\x20/-]{6,24}[0-9]")),
    ("iban_like", "0123456789", re.compile(r"[A-Z]{2}[0-9]{2}(?:[\x20-]?[A-Z0-9]{2,4}){3,8}")),
    ("id_like", "-", re.compile(r"[0-9]{3}[-\x20][0-9]{2}[-\x20][0-9]{4}(?![0-9])")),
)
_HINT = re.compile(r"(?:(tel|phone|call|mobile|fax|ring)|(mail|contact|write)|(iban|account|konto|bank)|(ssn|social|identity)|(card|visa|pay)|(ip|host|server))\W*\w*\W*$", re.IGNORECASE)


def check97(s: str) -> bool:
    """The remainder that an international account number leaves."""
    s = re.sub("[^A-Z0-9]", "", s)
    return int("".join(str(int(c, 36)) for c in s[4:] + s[:4]) or 0) % 97 == 1


def luhn(digits: str) -> bool:
    odd = sum(map(int, digits[-1::-2]))
    return (odd + sum((2 * int(d)) // 10 + (2 * int(d)) % 10 for d in digits[-2::-2])) % 10 == 0


def base_spans(text: str) -> list[Span]:
    """The base patterns, leftmost and not overlapping within a kind; matches that fail their test are dropped."""
    out: list[Span] = []
    at, free = text.find("@"), 0
    while at >= 0:  # the local part is the longest run before the sign that no earlier match took
        a = at
        while a > free and text[a - 1] in _LOCAL:
            a -= 1
        if a < at and (m := _DOMAIN.match(text, at + 1)):
            out.append(("email", a, m.end()))
            free = m.end()
        at = text.find("@", max(at + 1, free))
    if not _DIGITS.search(text):
        return out
    if "." in text:
        out += [("ip", m.start(), m.end()) for m in _IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p) <= 255 for p in m[0].split("."))]
    for m in _CARD.finditer(text):
        if 13 <= m.end() - m.start() and 13 <= len(d := m[0].replace(" ", "").replace("-", "")) <= 19 and luhn(d):
            out.append(("card", m.start(), m.end()))
    if "+" in text:
        out += [("phone", m.start(), m.end()) for m in _PHONE.finditer(text) if 9 <= sum(c.isdigit() for c in m[0]) <= 15]
    return out


def proposals(text: str) -> list[Span]:
    """Candidates of the generators; they may overlap each other and base spans."""
    out: list[Span] = []
    digits = _DIGITS.search(text) is not None
    for kind, needs, pattern in GENERATORS:
        if kind == "email_like":
            low = text if needs == "@" else text.lower()
            if "@" not in text if needs == "@" else not ("(at)" in low or "[at]" in low or " at " in low and "dot" in low):
                continue
        elif not digits or needs == ":" and text.count(":") < 2:
            continue
        for m in pattern.finditer(text):
            if kind != "phone_like" or 7 <= sum("0" <= c <= "9" for c in m[0]) <= 15:
                out.append((kind, m.start(), m.end()))
    return out


def features(text: str, span: Span) -> list[float]:
    """Format and context of a candidate; nothing in it depends on which document it is."""
    kind, a, b = span
    s = text[a:b]
    groups = re.findall("[0-9]+", s)
    digits = "".join(groups)
    sizes = [len(g) for g in groups] + [0] * 5
    before, after = text[max(0, a - 24) : a], text[b : b + 2]
    hint = _HINT.search(before)
    said = next((i + 1 for i in range(6) if hint[i + 1]), 0) if hint else 0
    return [
        KINDS.index(kind), len(s), len(digits), len(groups), *sizes[:5], len(groups[-1]) if groups else 0, max(sizes), min(sizes[: len(groups)], default=0),
        *(s.count(c) for c in " -./_:(@["), len(digits) >= 13 and luhn(digits), kind == "iban_like" and check97(s), len(set(digits)), max((int(g) for g in groups if len(g) < 6), default=0) <= 255,
        digits[:1] == "0", digits[:2] == "00", s[:1] == "(", s.count("(") == s.count(")"), bool(_DATE.search(s)), sum(c.isalpha() for c in s), s.lower().count("at") + s.lower().count("dot"), s[-4:].isalpha(),
        before[-1:].isalnum(), after[:1].isalnum(), before[-1:] in tuple("\"'=_-+./#$"), before[-2:].strip()[-1:].isdigit(), after[:2].strip()[:1].isdigit(), said,
    ]


class Boosted:
    """Gradient-boosted depth-3 trees on the logistic loss, split at quantiles."""

    def __init__(self, x: np.ndarray, y: np.ndarray, trees: int = 40, rate: float = 0.3):
        self.cuts = [np.unique(np.quantile(c, np.linspace(0.02, 0.98, 33))) for c in x.T]
        p = np.clip(y.mean(), 1e-3, 1 - 1e-3)
        self.base, self.trees = float(np.log(p / (1 - p))), []
        bins = np.stack([np.searchsorted(c, v, "right") for c, v in zip(self.cuts, x.T, strict=True)], 1)
        f = np.full(len(y), self.base)
        for _ in range(trees):
            q = 1 / (1 + np.exp(-f))
            tree = self._grow(bins, q - y, np.maximum(q * (1 - q), 1e-6), np.arange(len(y)), 3)
            self.trees.append(tree)
            f += rate * self._values(tree, bins)
        self.rate = rate

    def _grow(self, bins, g, h, rows, depth):
        gs, hs = g[rows].sum(), h[rows].sum()
        best = (1e-3, None)
        for j in range(bins.shape[1] if depth and len(rows) >= 8 else 0):
            k = len(self.cuts[j]) + 1
            gl = np.cumsum(np.bincount(bins[rows, j], g[rows], k))[:-1]
            hl = np.cumsum(np.bincount(bins[rows, j], h[rows], k))[:-1]
            gain = gl**2 / (hl + 1) + (gs - gl) ** 2 / (hs - hl + 1) - gs**2 / (hs + 1)
            if len(gain) and gain.max() > best[0]:
                best = (gain.max(), (j, int(gain.argmax())))
        if best[1] is None:
            return -gs / (hs + 1)
        j, c = best[1]
        left = bins[rows, j] <= c
        return j, c, self._grow(bins, g, h, rows[left], depth - 1), self._grow(bins, g, h, rows[~left], depth - 1)

    def _values(self, tree, bins) -> np.ndarray:
        if not isinstance(tree, tuple):
            return np.full(len(bins), tree)
        j, c, a, b = tree
        return np.where(bins[:, j] <= c, self._values(a, bins), self._values(b, bins))

    def predict(self, x: np.ndarray) -> np.ndarray:
        bins = np.stack([np.searchsorted(c, v, "right") for c, v in zip(self.cuts, x.T, strict=True)], 1)
        return 1 / (1 + np.exp(-(self.base + self.rate * sum(self._values(t, bins) for t in self.trees))))


@dataclass
class Selector:
    trees: Boosted | None
    threshold: float
    precision: float | None = None  # on documents kept aside, at the threshold
    recall: float | None = None
    n_aside: int = 0

    def select(self, texts: list[str], bases: list[list[Span]]) -> list[tuple[list[Span], int]]:
        """Per text the added spans, likeliest first where they overlap, and how many base spans the trees would select too."""
        spans = [proposals(t) if self.trees else [] for t in texts]
        rows = [features(t, s) for t, found in zip(texts, spans, strict=True) for s in found]
        p = iter(self.trees.predict(np.array(rows, float)) if rows else ())
        out = []
        for found, base in zip(spans, bases, strict=True):
            good = sorted((-q, s[1], s) for s, q in [(s, next(p)) for s in found] if q >= self.threshold)
            kept: list[Span] = []
            for _, _, s in good:
                if not any(a < s[2] and s[1] < b for _, a, b in [*base, *kept]):
                    kept.append(s)
            out.append((kept, sum(any(s[1] < b and a < s[2] for _, _, s in good) for _, a, b in base)))
        return out


def _digits(rng: random.Random, n: int) -> str:
    return "".join(rng.choice("0123456789") for _ in range(n))


def other_forms(kind: str, value: str, rng: random.Random) -> list[str]:
    """The same personal data written in ways that the base patterns miss."""
    if kind == "email":
        local, _, domain = value.partition("@")
        at, dot = rng.choice([(" (at) ", " (dot) "), ("[at]", "[dot]"), (" at ", " dot "), ("(at)", "."), (" [at] ", ".")])
        return [local + at + domain.replace(".", dot), f"{local} @ {domain}"]
    if kind == "ip":
        return [value.replace(".", x) for x in rng.sample(["[.]", "(.)", " dot ", "(dot)", " . ", "[dot]"], 2)]
    digits = re.sub("[^0-9]", "", value)
    if kind == "card":
        parts = [digits[i : i + 4] for i in range(0, len(digits), 4)]
        return [x.join(parts) for x in rng.sample([".", "/", "_", "  ", " - "], 2)]
    own = digits[-10:] if len(digits) > 9 else digits
    a, b, c = own[:-7], own[-7:-4], own[-4:]
    return rng.sample([f"{a}-{b}-{c}", f"({a}) {b}-{c}", f"{a}.{b}.{c}", f"{a} {b} {c}", f"00{digits[: -len(own)]} {a} {b} {c}", f"0{a}/{b}{c}", f"0{a} {b}{c}"], 2)


def made_data(rng: random.Random) -> list[str]:
    """Kinds of which there are no base spans: account numbers, identity numbers, long addresses."""
    country, rest = rng.choice(["DE", "GB", "FR", "ES", "NL"]), _digits(rng, rng.choice([14, 16, 18, 20]))
    check = next(k for k in range(2, 99) if check97(f"{country}{k:02d}{rest}"))
    iban = f"{country}{check:02d}{rest}"
    word = lambda: f"{rng.randrange(1, 1 << 16):x}"
    ident = f"{rng.randint(100, 665)}-{rng.randint(10, 99)}-{rng.randint(1000, 9999)}"
    return [rng.choice([iban, " ".join(iban[i : i + 4] for i in range(0, len(iban), 4))]), ident, rng.choice([":".join(word() for _ in range(8)), f"{word()}:{word()}::{word()}:{word()}"])]


def look_alikes(rng: random.Random) -> list[str]:
    """Forms made by rule that resemble personal data and are none."""
    d = lambda n: _digits(rng, n)
    wrong = next(x for x in iter(lambda: d(16), None) if not luhn(x))
    year, month, day = rng.randint(1900, 2099), rng.randint(1, 12), rng.randint(1, 28)
    forms = [
        wrong, "-".join(wrong[i : i + 4] for i in (0, 4, 8, 12)), ".".join(wrong[i : i + 4] for i in (0, 4, 8, 12)), f"{year}-{month:02d}-{day:02d} {d(2)}:{d(2)}:{d(2)}", f"{day}.{month}.{year} - {day + 1}.{month}.{year}", f"{day:02d}/{month:02d}/{year}",
        f"978-{d(1)}-{d(2)}-{d(6)}-{d(1)}", f"{rng.randint(1, 999)} {d(3)} {d(3)}", f"{rng.randint(1, 9)}.{d(3)}.{d(3)}", f"{year}-{year + 1}", f"{year} - {year + rng.randint(1, 9)}", f"{d(2)}.{d(4)} {d(2)}.{d(4)}", " ".join(d(rng.randint(1, 2)) for _ in range(8)),
        f"{d(4)}-{d(4)}-{d(2)}", d(8), d(9), d(10), d(11), f"{d(5)}-{d(5)}", f"{300 + rng.randint(0, 600)}[.]{d(3)}[.]{d(3)}[.]{300 + rng.randint(0, 600)}", f"{d(2)}:{d(2)}:{d(2)}:{d(2)}", f"DE00{d(18)}", f"{d(3)}.{d(3)}.{d(3)},{d(2)}", f"look at {rng.choice(['this', 'that'])} dot com",
        f"{d(4)}/{d(4)}/{d(4)}", f"{d(1)}.{d(1)}.{d(1)}-{d(1)}.{d(2)}.{d(3)}", f"{d(3)}-{d(3)}", f"{d(4)} {d(4)}",
    ]
    return rng.sample(forms, 4)


def _examples(text: str) -> list[tuple[list[float], int]]:
    """Features and label: 1 base spans and other forms of them in their context, 0 look-alikes there, 2 unlabelled."""
    base = base_spans(text)
    out = []
    for s in proposals(text):
        met = [x for x in base if x[1] < s[2] and s[1] < x[2]]
        share = max((min(s[2], x[2]) - max(s[1], x[1])) / (max(s[2], x[2]) - min(s[1], x[1])) for x in met) if met else 0
        if not met or share >= 0.8:
            out.append((features(text, s), 1 if met else 2))
    for kind, a, b in base:
        rng = random.Random(zlib.crc32(text[max(0, a - 20) : b + 20].encode()))
        left, right = text[max(0, a - 24) : a], text[b : b + 24]
        for label, forms in ((1, other_forms(kind, text[a:b], rng) + made_data(rng)), (0, look_alikes(rng))):
            for form in forms:
                near = left + form + right
                spans = [s for s in proposals(near) if s[1] < len(left) + len(form) and len(left) < s[2]]
                if label:  # the candidate that is the form, or nearly
                    spans = [s for s in spans if s[2] - s[1] <= len(form) + 1 and min(s[2], len(left) + len(form)) - max(s[1], len(left)) >= 0.9 * len(form)]
                out += [(features(near, s), label) for s in spans]
    return out


def learn(docs: DataFrame, rows: int = SAMPLE_DOCS, most: int = CANDIDATES, precision: float = 0.98) -> Selector:
    """A selector from a sample of documents by hash of doc_id. Null and empty texts teach nothing, and repeated rows
    just repeat; with fewer than 40 examples, or of one label, nothing is ever added.
    """
    docs = require(docs, "doc_id", "text")
    n = docs.count()
    part = docs.where(F.pmod(F.xxhash64("doc_id", F.lit(9)), F.lit(1 << 30)) < int(min(1.0, rows / max(n, 1)) * (1 << 30)))
    fields = "x binary, y int, aside boolean"

    def collect(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [(np.asarray(f, np.float64).tobytes(), y, zlib.crc32(t.encode()) % 4 == 3) for t in batch.column("text").to_pylist() if t for f, y in _examples(t)]
            cols = list(zip(*found, strict=True)) or [[], [], []]
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, tk.schema_of(fields), strict=True)], schema=tk.schema_of(fields))

    got = part.select("text").mapInArrow(collect, fields).orderBy(F.xxhash64("x", "y", "aside"), "x", "y").limit(most).collect()
    y, aside = np.array([r.y for r in got], int), np.array([r.aside for r in got], bool)
    if len(y) < 40 or not (y == 1).any() or not (y != 1).any():
        return Selector(None, 1.0)
    x = np.stack([np.frombuffer(r.x) for r in got])
    first = Boosted(x[~aside], (y[~aside] == 1).astype(float))
    clear = (y != 2) | (first.predict(x) < 0.5)  # an unlabelled candidate may be personal data
    trees = Boosted(x[~aside & clear], (y[~aside & clear] == 1).astype(float))
    held = aside & clear
    if not (y[held] == 1).any():
        return Selector(trees, 0.9)
    p, t = trees.predict(x[held]), (y[held] == 1).astype(float)
    order = np.argsort(-p, kind="stable")
    right = np.cumsum(t[order]) / np.arange(1, len(order) + 1)
    good = np.flatnonzero(right >= precision)
    threshold = max(0.5, float(p[order][good[-1]])) if len(good) else 1.1
    taken = p >= threshold
    return Selector(trees, threshold, float(t[taken].mean()) if taken.any() else None, float(taken[t == 1].mean()), int(held.sum()))


OUT = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_added long, n_confirmed long"


def find(docs: DataFrame, selector: Selector) -> DataFrame:
    """Per document the base spans' counts and digest, all spans, the number of added ones, and of base spans that the trees
    select too.

    Null texts are empty; repeated rows repeat; an empty table gives an empty one. Columns other than doc_id and text are
    ignored.
    """
    model = docs.sparkSession.sparkContext.broadcast(selector)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in tk.slices(batch, "text"):
                texts = [t or "" for t in part.column("text").to_pylist()]
                bases = [base_spans(t) for t in texts]
                rows = []
                for doc, base, (extra, same) in zip(part.column("doc_id").to_pylist(), bases, model.value.select(texts, bases), strict=True):
                    n = Counter(k for k, _, _ in base)
                    rows.append((doc, *(n[k] for k in KINDS[:4]), digest(written(base, KINDS, True)), written(base + extra, KINDS, True), len(extra), same))
                cols = list(zip(*rows, strict=True)) or [[]] * 9
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, tk.schema_of(OUT), strict=True)], schema=tk.schema_of(OUT))

    return require(docs, "doc_id", "text").withColumn("doc_id", F.col("doc_id").cast("long")).mapInArrow(run, OUT)


def redact(docs: DataFrame, selector: Selector, column: str = "text") -> DataFrame:
    """The same rows and columns; in the text each span is replaced by its kind in brackets. Null stays null."""
    model = docs.sparkSession.sparkContext.broadcast(selector)

    def covered(text: str, spans: list[Span]) -> str:
        out, at = [], 0
        for a, b, kind in merged(spans):
            out += [text[at:a], f"[{kind.removesuffix('_like')}]"]
            at = b
        return "".join([*out, text[at:]])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in tk.slices(batch, column):
                k = part.schema.get_field_index(column)
                texts = part.column(k).to_pylist()
                bases = [base_spans(t or "") for t in texts]
                found = [base + extra for base, (extra, _) in zip(bases, model.value.select([t or "" for t in texts], bases), strict=True)]
                cols = list(part.columns)
                cols[k] = pa.array([covered(t, s) if s else t for t, s in zip(texts, found, strict=True)], part.schema.field(k).type)
                yield pa.RecordBatch.from_arrays(cols, schema=part.schema)

    return docs.mapInArrow(run, docs.schema)


def op9_pii_boosting(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Personal data in all documents, with trees fitted on them; rows as ``find`` defines them."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return find(docs, learn(docs))
