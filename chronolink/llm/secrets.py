"""Secrets by patterns, and by probabilistic automata inferred from labelled credentials.

Values that the base patterns find label themselves: assigned values, access keys, hex strings; credentials of published
formats, made by rule, are labelled by their format. Values of a label that draw on the same set of characters are a
family. A family's prefix tree, over its fixed beginnings letter by letter and over the set as one symbol behind
them, is folded by merging states whose frequencies are statistically compatible, so that beginnings, lengths and places of
separators survive. Every other token is scored by its likelihood under each automaton against the chain of
characters of ordinary text, a symbol at a time; tokens whose shape is as likely as that of credentials kept aside, and that lead by as much, are added
as spans of kind ``grammar``.

All documents count: a prefix tree is the same as the counts of its words, so that the different values are counted by
shape in the tasks, beginnings by candidates that some batch finds often enough, and thresholds by histograms of leads.
"""

from __future__ import annotations

import math
import random
import re
import zlib
from collections import Counter
from collections.abc import Iterable, Iterator, Mapping

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import textkit as tk
from .scratch import Scratch, require
from .spans import Span, digest, written

KINDS = ("assign", "access", "hex", "grammar")
LONGEST = 128  # characters of a value that an automaton is inferred from; tokens of any length are scored
STEPS = 1024  # steps of a nat in which leads are counted
SHORTEST = 12  # characters of a token that is scored, as of an assigned value
FAMILY = 8  # values that a family needs
FLOOR = 0.25  # least lead over ordinary text, in nats a symbol
SLACK = 2.0  # nats by which a token may fit a format worse than the worst credential kept aside
_ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
_ACCESS = re.compile(r"AKIA[A-Z0-9]+")
_HEX = re.compile(r"[0-9a-f]{16,}")
_RUN = re.compile(r"[A-Za-z0-9+/_.=-]+")
_TOKEN = re.compile(r"[A-Za-z0-9+/_.=-]{12,}")
EDGE = ".=-_/+"  # never the end of a token
SEPARATORS = frozenset("-_.")
#: Sets of characters, smallest first, that credentials draw on.
_LOWER, _UPPER, _DIGITS = "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789"
SETS = (
    ("digits", _DIGITS),
    ("hex", _DIGITS + "abcdef"),
    ("HEX", _DIGITS + "ABCDEF"),
    ("lower", _DIGITS + _LOWER),
    ("upper", _DIGITS + _UPPER),
    ("alnum", _DIGITS + _LOWER + _UPPER),
    ("base64", _DIGITS + _LOWER + _UPPER + "+/="),
)
#: Published formats of credentials, as fixed parts and (set, length).
FORMATS = {
    "aws-key": ("AKIA", ("upper", 16)),
    "aws-secret": (("base64", 40),),
    "github": ("ghp_", ("alnum", 36)),
    "gitlab": ("glpat-", ("alnum", 20)),
    "slack": ("xoxb-", ("digits", 12), "-", ("digits", 12), "-", ("alnum", 24)),
    "stripe": ("sk_live_", ("alnum", 24)),
    "google": ("AIza", ("alnum", 35)),
    "sendgrid": ("SG.", ("alnum", 22), ".", ("alnum", 43)),
    "npm": ("npm_", ("alnum", 36)),
    "twilio": ("SK", ("hex", 32)),
}


def made(label: str, n: int = 120) -> list[str]:
    """Values of a published format, the same ones in every run."""
    rng, sets = random.Random(label), dict(SETS)
    sets["base64"] = sets["base64"].rstrip("=")
    return ["".join(p if isinstance(p, str) else "".join(rng.choice(sets[p[0]]) for _ in range(p[1])) for p in FORMATS[label]) for _ in range(n)]


def base_spans(text: str) -> list[tuple[str, int, int, str]]:
    """(kind, start, end, value) of the base patterns, leftmost and not overlapping within a kind."""
    out = []
    low = text.lower() if not text.isascii() else text.casefold()
    if "pass" in low or "token" in low or "secret" in low or "api" in low:
        out += [("assign", m.start(), m.end(), m[2]) for m in _ASSIGN.finditer(text) if len(m[2]) >= 12]
    if "AKIA" in text:
        out += [("access", m.start(), m.end(), m[0]) for m in _ACCESS.finditer(text) if len(m[0]) >= 18]
    out += [("hex", m.start(), m.end(), m[0]) for m in _HEX.finditer(text)]
    return out


def candidates(text: str) -> Iterator[tuple[int, int, str]]:
    """(start, end, token): runs of a credential's characters, and their parts between = and / where these are long enough."""
    for m in _TOKEN.finditer(text):
        whole = m[0].strip(EDGE)
        parts = [whole] + [p.strip(EDGE) for p in re.split("[=/]", whole)] if "=" in whole or "/" in whole else [whole]
        at = m.start()
        for i, token in enumerate(parts):
            if len(token) >= SHORTEST:
                start = text.index(token, at if i else m.start())
                yield start, start + len(token), token
                if i:
                    at = start + len(token)


class Automaton:
    """A deterministic probabilistic automaton: for each state its visits, ends and moves (symbol -> state, count)."""

    def __init__(self, words: Iterable | Mapping, alpha: float = 0.05, unseen: float = 0.0):
        """``words`` may be a mapping of words to how often each is there."""
        self.visits, self.ends, self.moves, self.unseen = [0], [0], [{}], unseen
        for w, times in words.items() if isinstance(words, Mapping) else ((w, 1) for w in words):
            s = 0
            self.visits[0] += times
            for c in w:
                if c not in self.moves[s]:
                    self.visits.append(0)
                    self.ends.append(0)
                    self.moves.append({})
                    self.moves[s][c] = [len(self.visits) - 1, 0]
                move = self.moves[s][c]
                move[1] += times
                s = move[0]
                self.visits[s] += times
            self.ends[s] += times
        self.bound = math.sqrt(math.log(2 / alpha) / 2)
        self._fold()

    def _differs(self, f1: int, n1: int, f2: int, n2: int) -> bool:
        return n1 > 0 and n2 > 0 and abs(f1 / n1 - f2 / n2) > self.bound * (n1**-0.5 + n2**-0.5)

    def _compatible(self, a: int, b: int) -> bool:
        todo = [(a, b)]
        while todo:
            a, b = todo.pop()
            if self._differs(self.ends[a], self.visits[a], self.ends[b], self.visits[b]):
                return False
            for c in self.moves[a].keys() | self.moves[b].keys():
                x, y = self.moves[a].get(c), self.moves[b].get(c)
                if self._differs(x[1] if x else 0, self.visits[a], y[1] if y else 0, self.visits[b]):
                    return False
                if x and y:
                    todo.append((x[0], y[0]))
        return True

    def _merge(self, a: int, b: int) -> None:
        """Adds the tree below b to the states from a on."""
        todo = [(a, b)]
        while todo:
            a, b = todo.pop()
            self.visits[a] += self.visits[b]
            self.ends[a] += self.ends[b]
            for c, (t, n) in list(self.moves[b].items()):
                if c in self.moves[a]:
                    self.moves[a][c][1] += n
                    todo.append((self.moves[a][c][0], t))
                else:
                    self.moves[a][c] = [t, n]

    def _fold(self) -> None:
        settled = [0]
        while True:
            known = set(settled)
            frontier = [(t, s, c) for s in settled for c, (t, _) in self.moves[s].items() if t not in known]
            if not frontier:
                break
            t, s, c = max(frontier, key=lambda x: (self.visits[x[0]], -x[0]))
            into = next((r for r in settled if self._compatible(r, t)), None)
            if into is None:
                settled.append(t)
            else:
                self.moves[s][c][0] = into
                self._merge(into, t)
        self.size = len(settled)

    def log_likelihood(self, word) -> float:
        """A symbol or end that a state has not seen is impossible, or with ``unseen`` a rare event that keeps the state."""
        s, total, u = 0, 0.0, self.unseen
        log = lambda x, n: math.log(x / n) if x else -math.inf
        for c in word:
            to, n = self.moves[s].get(c, (s, 0))
            total += log(n + u / 8, self.visits[s] + u)
            s = to
        return total + log(self.ends[s] + u / 8, self.visits[s] + u)


def charset(value: str) -> str:
    """The smallest set that a value draws on, separators aside."""
    return next(name for name, chars in SETS if all(c in chars or c in SEPARATORS for c in value))


def is_aside(value: str) -> bool:
    """A quarter of the values of a family that has enough of them is kept aside for its threshold."""
    return zlib.crc32(value.encode()) % 4 == 0


def frequent(values: list[str], least: float) -> set[str]:
    """Beginnings that at least so many of the values have."""
    out, todo = set(), [("", values)]
    while todo:
        begin, those = todo.pop()
        by: dict[str, list[str]] = {}
        for v in those:
            if len(begin) < len(v):
                by.setdefault(v[len(begin)], []).append(v)
        for c, vs in by.items():
            if len(vs) >= least:
                out.add(begin + c)
                todo.append((begin + c, vs))
    return out


class Family:
    """The automaton of one label's values that draw on one set of characters."""

    def __init__(self, chars: str, n: int, patterns: int):
        """``n`` values with so many different ``patterns`` of places of separators."""
        free = frozenset() if patterns * 4 <= n else SEPARATORS  # separators anywhere are characters like others
        self.chars = frozenset(chars) | free
        self.n, self.cost, self.start = n, -math.log(len(self.chars)), {}
        self.often = max(FAMILY, 4 * n / len(self.chars))  # far more than a set drawn at random would have
        self.least, self.shape, self.aside = FLOOR, -math.inf, Counter()

    def begin(self, beginnings: Iterable[str]) -> None:
        for x in sorted(beginnings):
            node = self.start
            for c in x:
                node = node.setdefault(c, {})

    def learn(self, shapes: Mapping, aside: Mapping) -> None:
        """From counts of shapes; the least likely one aside, and some slack, is what a token has to reach."""
        self.automaton = Automaton(shapes, unseen=0.5)
        self.shape = min(map(self.automaton.log_likelihood, aside)) - SLACK

    def symbols(self, value: str) -> list[str]:
        node, out = self.start, []
        for c in value:
            node = node.get(c) if node else None
            out.append("=" + c if node is not None else "a" if c in self.chars else c if c in SEPARATORS else "?")
        return out

    def score(self, value: str) -> tuple[float, float]:
        """Log likelihood of the value's shape, and of the value; letters of a set are alike."""
        symbols = self.symbols(value)
        shape = self.automaton.log_likelihood(symbols)
        return shape, shape + sum(self.cost if s == "a" else -5.0 if s == "?" else 0.0 for s in symbols)

    def may_start(self, value: str) -> bool:
        return "a" in self.automaton.moves[0] or value[0] in self.start


class Grammar:
    """Families by label, the chain of ordinary text, and the lead over it that a credential must have."""

    def __init__(self, chain: Mapping[str, int]):
        pairs, singles = Counter(chain), Counter()
        for x, n in pairs.items():
            singles[x[0]] += n
        self.alphabet = "^$" + SETS[-1][1] + "".join(sorted(SEPARATORS))
        size = len(self.alphabet)
        self.chain = {a: {b: math.log((pairs[a + b] + 0.5) / (singles[a] + 0.5 * size)) for b in self.alphabet} for a in self.alphabet}
        self.families: dict[tuple[str, str], Family] = {}

    def add(self, label: str, values: list[str]) -> None:
        """Families of values that are all at hand."""
        sets: dict[str, list[str]] = {}
        for v in dict.fromkeys(x.strip(EDGE) for x in values):
            if v:
                sets.setdefault(charset(v), []).append(v)
        for name, vs in sorted(sets.items()):
            if len(vs) >= FAMILY:
                aside = [v for v in vs if is_aside(v)] if len(vs) >= 3 * FAMILY else []
                kept = [v for v in vs if not is_aside(v)] if aside else vs
                family = Family(dict(SETS)[name], len(kept), len({tuple(i for i, c in enumerate(v) if c in SEPARATORS) for v in kept}))
                family.begin(frequent(kept, family.often))
                family.learn(Counter(tuple(family.symbols(v)) for v in kept), Counter(tuple(family.symbols(v)) for v in aside or vs))
                family.aside = Counter(self.step(family, v) for v in aside or vs)
                self.families[label, name] = family

    def step(self, family: Family, value: str) -> int:
        """A value's lead in steps, rounded down."""
        return math.floor(self._lead(family, value) * STEPS)

    def part(self, family: Family, others: Mapping[int, int], n: int) -> None:
        """The lead that parts credentials kept aside from the ``n`` ordinary tokens best; ``others``: leads of those of the family's shape. The least
        of equals, a little lower.
        """
        size, above, taken, best = sum(family.aside.values()), 0, 0, None
        for x in sorted(family.aside.keys() | others.keys(), reverse=True):
            above, taken = above + others.get(x, 0), taken + family.aside.get(x, 0)
            if x in family.aside:
                parted = round(taken / size - above / max(1, n), 9)
                best = (parted, x / STEPS) if best is None or parted >= best[0] else best
        family.least = max(FLOOR, best[1] - 0.05 * abs(best[1]))

    def _ordinary(self, value: str) -> float:
        total, before = 0.0, "^"
        for c in value:
            total += self.chain[before][c] if c in self.chain else -9.0
            before = c if c in self.chain else "^"
        return total + self.chain[before]["$"]

    def _lead(self, family: Family, value: str) -> float:
        return (family.score(value)[1] - self._ordinary(value)) / (len(value) + 1)

    def fits(self, token: str) -> bool:
        token = token.strip(EDGE)
        plain = None
        for family in self.families.values():
            if token and family.may_start(token):
                shape, value = family.score(token)
                if shape >= family.shape:
                    plain = self._ordinary(token) if plain is None else plain
                    if (value - plain) / (len(token) + 1) >= family.least:
                        return True
        return False


def _counts(df: DataFrame, fields: str, count, *keys: str) -> DataFrame:
    """Sums by key of what ``count`` gives for each batch's rows: a mapping of keys to numbers."""
    schema = tk.schema_of(fields)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            seen = count(*(c.to_pylist() for c in batch.columns))
            cols = list(zip(*[(*k, n) for k, n in seen.items()], strict=True)) or [[] for _ in schema]
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, schema, strict=True)], schema=schema)

    return df.mapInArrow(run, fields).groupBy(*(keys or [f.name for f in schema][:-1])).agg(F.sum("n").alias("n"))


def _found(texts: list) -> Counter:
    """(label, set, value): credentials by label and set, ordinary tokens, and pairs of characters of ordinary text."""
    seen: Counter = Counter()
    runs: Counter = Counter()
    for text in texts:
        if text:
            base = base_spans(text)
            for k, _, _, v in base:
                if len(v) <= LONGEST and (v := v.strip(EDGE)):
                    seen[k, charset(v), v] += 1
            seen.update(("ordinary", "", t) for a, b, t in candidates(text) if not any(x < b and a < y for _, x, y, _ in base))
            at = 0
            for _, a, b, _ in sorted(base, key=lambda x: x[1:3]):
                runs.update(_RUN.findall(text, at, max(at, a)))
                at = max(at, b)
            runs.update(_RUN.findall(text, at))
    for x, k in runs.items():
        if len(x) >= SHORTEST and not x.isalpha():
            continue  # it may be a credential itself
        run = f"^{x}$"
        for a, b in zip(run, run[1:], strict=False):
            seen["chain", "", a + b] += k
    return seen


def infer(docs: DataFrame, formats: bool = True) -> Grammar:
    """The grammar from all documents, their different values and tokens counted in the tasks.

    Null and empty texts, and rows without doc_id, teach nothing wrong: they are just further documents. Without any
    labelled value (an empty table, say) only the published formats are known, or nothing with ``formats=False``.
    What the driver gets are counts: of pairs of characters, of a family's shapes and frequent beginnings, and of leads by step.
    """
    docs = require(docs, "doc_id", "text")
    put = docs.sparkSession.sparkContext.broadcast
    values = Scratch(docs.sparkSession, "secrets").save(_counts(docs.select("text"), "label string, chars string, value string, n long", _found), "values")
    grammar = Grammar({r.value: r.n for r in values.where("label = 'chain'").collect()})  # at most 70 * 70 pairs
    ordinary = values.where("label = 'ordinary'").select(F.lit("ordinary").alias("label"), F.lit("").alias("chars"), "value")
    credentials = values.where("chars <> ''").select("label", "chars", "value")

    def sizes(labels: list, chars: list, vs: list) -> Counter:
        return Counter((k, c, is_aside(v), "".join("-" if x in SEPARATORS else "a" for x in v).rstrip("a")) for k, c, v in zip(labels, chars, vs, strict=True))

    per = _counts(credentials, "label string, chars string, aside boolean, pattern string, n long", sizes).groupBy("label", "chars", "aside").agg(F.sum("n").alias("n"), F.count("*").alias("patterns"))
    n: dict[tuple, dict] = {}
    for r in per.collect():
        n.setdefault((r.label, r.chars), {})[r.aside] = (r.n, r.patterns)
    large = {k: Family(dict(SETS)[k[1]], *x[False]) for k, x in sorted(n.items()) if sum(m for m, _ in x.values()) >= 3 * FAMILY and len(x) == 2}
    few = [k for k, x in n.items() if k not in large and sum(m for m, _ in x.values()) >= FAMILY]
    if few:  # all of a small family's values are at hand
        at_hand: dict[str, list[str]] = {}
        for r in credentials.where(F.concat_ws(" ", "label", "chars").isin([" ".join(k) for k in few])).collect():
            at_hand.setdefault(r.label, []).append(r.value)
        for label, vs in sorted(at_hand.items()):
            grammar.add(label, sorted(vs))
    if large:
        _learn(credentials, large, put)
        grammar.families |= large
    if formats:
        for label in FORMATS:
            grammar.add(label, made(label))
    grammar.families = dict(sorted(grammar.families.items()))
    keys, known, asides = list(grammar.families), put(grammar), {i for i, k in enumerate(grammar.families) if k in large}
    place = {k: i for i, k in enumerate(keys)}

    def leads(labels: list, chars: list, vs: list) -> Counter:
        g, out = known.value, Counter()
        every = list(g.families.values())
        for k, c, v in zip(labels, chars, vs, strict=True):
            if k != "ordinary":
                if (i := place.get((k, c), -1)) in asides and is_aside(v):
                    out[i, "aside", g.step(every[i], v)] += 1
                continue
            out[-1, "all", 0] += 1
            plain = None
            for i, family in enumerate(every):
                if family.may_start(v):
                    shape, whole = family.score(v)
                    if shape >= family.shape:
                        plain = g._ordinary(v) if plain is None else plain
                        out[i, "other", math.floor((whole - plain) / (len(v) + 1) * STEPS)] += 1
        return out

    others: dict[int, dict] = {}
    grammar.n_ordinary = 0
    for r in _counts(ordinary.unionByName(credentials) if asides else ordinary, "family int, kind string, step long, n long", leads).collect():
        if r.kind == "all":
            grammar.n_ordinary = r.n
        elif r.kind == "aside":
            grammar.families[keys[r.family]].aside[r.step] = r.n
        else:
            others.setdefault(r.family, {})[r.step] = r.n
    for i, family in enumerate(grammar.families.values()):
        grammar.part(family, others.get(i, {}), grammar.n_ordinary)
    return grammar


def _learn(credentials: DataFrame, large: dict[tuple, Family], put) -> None:
    """Beginnings and automata of families from all of their values, those kept aside apart."""
    share = {k: f.often / f.n for k, f in large.items()}

    def of(labels: list, chars: list, vs: list, aside: bool) -> dict[tuple, list[str]]:
        by: dict[tuple, list[str]] = {}
        for k, c, v in zip(labels, chars, vs, strict=True):
            if (k, c) in share and (aside or not is_aside(v)):
                by.setdefault((k, c), []).append(v)
        return by

    def maybe(*cols: list) -> dict:
        """A beginning that is frequent among all is so, by share, in some batch."""
        return {(*k, x): 1 for k, vs in of(*cols, False).items() for x in frequent(vs, share[k] * len(vs) - 1e-6)}

    fields = "label string, chars string, value string, n long"
    some: dict[tuple, set] = {}
    for r in _counts(credentials, fields, maybe).collect():
        some.setdefault((r.label, r.chars), set()).add(r.value)
    asked = put(some)

    def sure(*cols: list) -> Counter:
        out: Counter = Counter()
        for k, vs in of(*cols, False).items():
            begins = asked.value.get(k, ())
            for v in vs:
                for i in range(1, len(v) + 1):
                    if v[:i] not in begins:
                        break
                    out[(*k, v[:i])] += 1
        return out

    begin: dict[tuple, list[str]] = {}
    for r in _counts(credentials, fields, sure).collect():
        if r.n >= large[r.label, r.chars].often:
            begin.setdefault((r.label, r.chars), []).append(r.value)
    for k, xs in begin.items():
        large[k].begin(xs)
    families = put(large)

    def shapes(*cols: list) -> Counter:
        return Counter((*k, is_aside(v), "\n".join(families.value[k].symbols(v))) for k, vs in of(*cols, True).items() for v in vs)

    got: dict[tuple, dict] = {}
    for r in _counts(credentials, "label string, chars string, aside boolean, shape string, n long", shapes).collect():
        got.setdefault((r.label, r.chars), {True: {}, False: {}})[r.aside][tuple(r.shape.split("\n"))] = r.n
    for k, x in got.items():
        large[k].learn(dict(sorted(x[False].items())), x[True])


OUT = "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string, n_grammar long, n_fit long"


def find(docs: DataFrame, grammar: Grammar) -> DataFrame:
    """Per document the base spans' counts and digest, all spans, the number of added ones, and of base ones that fit a format.

    Null texts are empty; repeated rows repeat; an empty table gives an empty one. Columns other than doc_id and text are
    ignored.
    """
    model = docs.sparkSession.sparkContext.broadcast(grammar)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in tk.slices(batch, "text"):
                rows = []
                for doc, text in zip(part.column("doc_id").to_pylist(), part.column("text").to_pylist(), strict=True):
                    valued = base_spans(text or "")
                    base = [(k, a, b) for k, a, b, _ in valued]
                    extra = added(text or "", base, model.value)
                    n = Counter(k for k, _, _ in base)
                    fit = sum(model.value.fits(v) for _, _, _, v in valued)
                    rows.append((doc, n["assign"], n["access"], n["hex"], digest(written(base, KINDS, False)), written(base + extra, KINDS, False), len(extra), fit))
                cols = list(zip(*rows, strict=True)) or [[]] * 8
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, tk.schema_of(OUT), strict=True)], schema=tk.schema_of(OUT))

    return require(docs, "doc_id", "text").withColumn("doc_id", F.col("doc_id").cast("long")).mapInArrow(run, OUT)


def added(text: str, base: list[Span], grammar: Grammar) -> list[Span]:
    """Tokens outside the base spans that fit a credential's format; a part of one that does is not added again."""
    out: list[Span] = []
    for a, b, t in candidates(text):
        if not any(x < b and a < y for _, x, y in base) and not (out and a < out[-1][2]) and grammar.fits(t):
            out.append(("grammar", a, b))
    return out


def op5_secret_grammar(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Secrets in all documents, with automata inferred from them; rows as ``find`` defines them."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return find(docs, infer(docs))
