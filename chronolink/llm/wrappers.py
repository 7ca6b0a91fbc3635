"""Main text of web pages by wrappers inferred from pages of the same host.

A wrapper is a union-free regular expression over tags and texts. Token streams of all different pages of a host are aligned
one after the other, in parts, and the parts' wrappers with each other: differing texts become slots, tandem repeats become repeated groups, tags that some pages lack
become optional groups. The wrapper decides twice. The article or main element that holds most slot text, else the innermost
element around all slot text, is the host's content region; and texts that all of the host's pages have in
common are its template, which is left out of the region. Text in links counts for no region, so menus that differ from
page to page move none. A region that would lose text of a page's article, and a template that would lose most of its text,
are not used. What no comparison of pages can tell, comments or adverts within the region, goes by elements, roles and
the words of class names.
"""

from __future__ import annotations

import hashlib
import html
import pickle
import re
import zlib
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator
from difflib import SequenceMatcher
from functools import reduce
from math import isqrt

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import textkit as tk
from .scratch import Scratch, require

PART = 128  # about as many different pages of a host are aligned in one task, and as many parts' wrappers with each other
WHOLE = 48  # characters of a text beyond which wrappers hold its beginning and a hash
AGREE = 4  # different pages that have to share a text before it counts as template
CELLS = 1 << 18  # size of an alignment between anchors, beyond which matches are those of the longest common sequence
_TOKEN = re.compile(r"""<!--.*?(?:-->|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>"']|"[^"]*"|'[^']*')*)>|<[!?][^>]*>""", re.DOTALL)
_ATTRIBUTE = re.compile(r"""([^\s=/"'>]+)\s*(?:=\s*("[^"]*"|'[^']*'|[^\s"'>]+))?""")
#: Fixed values of HTML: raw text elements, void elements, elements that are no block, elements that never hold the main text.
RAW = frozenset("script style textarea title noscript iframe noembed noframes xmp template".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
INLINE = frozenset("a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
OUTSIDE = frozenset("head nav header footer aside form button select script style textarea title noscript iframe noembed noframes xmp template menu dialog object embed svg canvas audio video map".split())
ROLES = frozenset("navigation banner contentinfo complementary search form dialog alertdialog alert menu menubar toolbar status".split())
WORDS = frozenset("ad ads adv advert adverts advertisement advertising promo promotion sponsor sponsored banner cookie cookies consent notice notices comment comments disqus sidebar menu nav navbar navigation breadcrumb breadcrumbs footer header masthead related recommended share sharing social newsletter subscribe popup modal overlay pagination pager widget toolbar".split())
CONTAINERS = frozenset("div section aside ul ol dl table article main figure p span center td".split())


def tokens(page: str) -> Iterator[tuple[str, str, str]]:
    """(kind, name or text, attributes): kind is open, close or text; comments and declarations are left out."""
    at = 0
    while m := _TOKEN.search(page, at):
        if m.start() > at:
            yield "text", page[at : m.start()], ""
        at = m.end()
        if not m[2]:
            continue
        name = m[2].lower()
        yield ("close" if m[1] else "open"), name, m[3] or ""
        if not m[1] and name in RAW and not (m[3] or "").rstrip().endswith("/"):
            end = re.compile(rf"</{re.escape(name)}(?=[\s/>]|\Z)", re.IGNORECASE).search(page, at)
            stop = end.start() if end else len(page)
            if stop > at:
                yield "text", page[at:stop], ""
            at = stop
    if at < len(page):
        yield "text", page[at:], ""


def _attributes(text: str) -> dict[str, str]:
    return {k.lower(): v.strip("\"'") for k, v in _ATTRIBUTE.findall(text)} if text.strip() else {}


def outside(name: str, text: str, words: bool = True) -> bool:
    """Whether an element holds no main text whatever is in it; by elements and roles, and ``words`` of class names and ids."""
    if name in OUTSIDE:
        return True
    a = _attributes(text)
    if not a:
        return False
    if a.get("role", "").lower() in ROLES or "hidden" in a or a.get("aria-hidden", "").lower() == "true" or re.search(r"display\s*:\s*none", a.get("style", "")):
        return True
    return words and name in CONTAINERS and name not in ("article", "main") and not WORDS.isdisjoint(re.split(r"[-_\s]+", f"{a.get('class', '')} {a.get('id', '')}".lower()))


def _label(name: str, text: str) -> str:
    cls = _attributes(text).get("class", "") if "class" in text.lower() else ""
    return f"{name}.{'.'.join(sorted(cls.split()))}" if cls else name


# --- wrappers -------------------------------------------------------------------------------------------------

#: ("tag", label) | ("text", the text so far or None for a slot, characters, those in links) | ("fix", common text, the same two)
#: | ("any", nodes) | ("many", nodes)
Node = tuple


def short(text: str) -> str:
    """A text as wrappers hold it: equal if the texts are."""
    return text if len(text) <= WHOLE else f"{text[: WHOLE // 2]}...{hashlib.sha256(text.encode('utf-8', 'surrogatepass')).hexdigest()[:16]}"


def _stream(page: str) -> list[Node]:
    """The whole page: tags of blocks, and the texts between them."""
    out, parts, size, linked, links, hidden = [], [], 0, 0, 0, 0

    def flush() -> None:
        nonlocal size, linked
        if parts and (s := " ".join("".join(parts).split())):
            out.append(("text", short(s), size, linked))
        parts.clear()
        size = linked = 0

    for kind, x, attrs in tokens(page):
        if kind == "text":
            if not hidden:
                s = html.unescape(x)
                parts.append(s)
                if s.strip():
                    size += len(s)
                    linked += len(s) if links else 0
        elif x in INLINE:
            links += (x == "a") * (1 if kind == "open" else -1 if links else 0)
            if x == "br":
                parts.append(" ")
        else:
            flush()
            if x in RAW:  # its text is data
                hidden = kind == "open" and not attrs.rstrip().endswith("/")
            elif kind == "open":
                out.append(("tag", _label(x, attrs)))
            else:
                out.append(("tag", "/" + x))
                links = 0
    flush()
    return out


def _shape(n: Node) -> tuple:
    """What has to be equal for two nodes to match: a label, a common text, a group's shape; any other text matches any other."""
    return (n[0],) if n[0] == "text" else (n[0], n[1]) if n[0] in ("tag", "fix") else (n[0], tuple(map(_shape, n[1])))


def _join(a: Node, b: Node) -> Node:
    if a[0] in ("text", "fix"):
        return (a[0], a[1] if a[1] == b[1] else None, a[2] + b[2], a[3] + b[3])
    return a if a[0] == "tag" else (a[0], tuple(map(_join, a[1], b[1])))


def _fold(out: list[Node], longest: int = 12) -> None:
    """Tandem repeats of whole elements at the end become ("many", ...) groups; what differs in them becomes slots."""
    again = True
    while again:
        again = False
        for k in range(2, min(longest, len(out)) + 1):
            unit = out[-k:]
            if unit[0][0] != "tag" or unit[0][1][0] == "/" or unit[-1][0] != "tag" or unit[-1][1] != "/" + unit[0][1].split(".")[0]:
                continue
            prev = out[-k - 1] if len(out) > k else None
            if prev and prev[0] == "many" and tuple(map(_shape, prev[1])) == tuple(map(_shape, unit)):
                out[-k - 1 :] = [("many", tuple(map(_join, prev[1], unit)))]
                again = True
                break
            if len(out) >= 2 * k and tuple(map(_shape, out[-2 * k : -k])) == tuple(map(_shape, unit)):
                out[-2 * k :] = [("many", tuple(map(_join, out[-2 * k : -k], unit)))]
                again = True
                break


def _anchors(a: list, b: list) -> list[tuple[int, int]]:
    """Places of what stands once on either side, in the longest order that both share."""
    once = [{x: i for i, x in enumerate(side) if n[x] == 1} for side in (a, b) if (n := Counter(side))]
    if len(once) < 2:
        return []
    pairs = [(i, once[1][x]) for x, i in once[0].items() if x in once[1]]
    tails: list[int] = []  # the last place in b of chains by length, and the chains as links back
    ends: list[int] = []
    back = [-1] * len(pairs)
    for k, (_, j) in enumerate(pairs):
        at = bisect_left(tails, j)
        back[k] = ends[at - 1] if at else -1
        tails[at : at + 1] = [j]
        ends[at : at + 1] = [k]
    out, k = [], ends[-1] if ends else -1
    while k >= 0:
        out.append(pairs[k])
        k = back[k]
    return out[::-1]


def _common(a: list, b: list) -> Iterator[tuple[int, int]]:
    """Places of a longest common sequence of two sides, the last first.

    A row of the table of lengths is one integer, with a zero bit where the length grows. Some rows are kept and those between them are made
    again on the way back, so that time is sides' product by word and memory that of a few rows.
    """
    ones, at = (1 << len(b)) - 1, {}
    for j, x in enumerate(b):
        at[x] = at.get(x, 0) | 1 << j

    def rows(row: int, xs: list) -> Iterator[int]:
        for x in xs:
            both = row & at.get(x, 0)
            row = (row + both | row - both) & ones
            yield row

    step = isqrt(len(a)) + 1
    kept = [ones]
    for k in range(0, len(a), step):
        *_, last = rows(kept[-1], a[k : k + step])
        kept.append(last)
    j = len(b)
    for k in range((len(a) - 1) // step, -1, -1):
        some = [kept[k], *rows(kept[k], a[k * step : (k + 1) * step])]
        i = len(some) - 1
        while i and j:
            if some[i] >> j - 1 & 1:
                j -= 1
            else:
                i -= 1
                if some[i] >> j - 1 & 1:
                    j -= 1
                    yield k * step + i, j


def _steps(a: list, b: list) -> list[tuple[str, int, int, int, int]]:
    """What is equal on both sides and what is not, as ``SequenceMatcher`` gives it."""
    if len(a) * len(b) <= CELLS:
        return SequenceMatcher(None, a, b, autojunk=False).get_opcodes()
    out, p, r = [], 0, 0
    for i, j in [*[*_common(a, b)][::-1], (len(a), len(b))]:
        if p < i or r < j:
            out.append(("replace", p, i, r, j))
        if i < len(a):
            out.append(("equal", i, i + 1, j, j + 1))
        p, r = i + 1, j + 1
    return out


def _met(a: Node, b: Node) -> Node:
    """Two nodes that match, optional if one of them is."""
    if "any" not in (a[0], b[0]):
        return _join(a, b)
    return ("any", (_join(*(n[1][0] if n[0] == "any" else n for n in (a, b))),))


def align(wrapper: list[Node], page: list[Node]) -> list[Node]:
    """The wrapper that matches what it matched before and the page, or other wrapper, too; between anchors the longest matches count.

    All of both sides is aligned, however long they are; what is optional on one side matches the same on the other.
    """
    a, b = [[_shape(n[1][0] if n[0] == "any" else n) for n in side] for side in (wrapper, page)]
    out: list[Node] = []
    i = k = 0
    for j, m in [*_anchors(a, b), (len(a), len(b))]:
        for op, p, q, r, t in _steps(a[i:j], b[k:m]):
            if op == "equal":
                out += map(_met, wrapper[i + p : i + q], page[k + r : k + t])
            else:  # what one side lacks is optional; groups that are optional already stay as they are
                out += [n if n[0] == "any" else ("any", (n,)) for n in wrapper[i + p : i + q]]
                out += [n if n[0] == "any" else ("any", (n,)) for n in page[k + r : k + t]]
        if j < len(a):
            out.append(_met(wrapper[j], page[m]))
        i, k = j + 1, m + 1
    return out


def shared_texts(raw: list[list[Node]]) -> set[str]:
    return set.intersection(*({n[1] for n in s if n[0] == "text"} for s in raw)) if raw else set()


def streams(raw: list[list[Node]], common: set[str]) -> list[list[Node]]:
    """Repeats folded, and streams of one shape joined. ``common`` texts are told apart from others, so that no repeat swallows them."""
    out: dict[tuple, list[Node]] = {}
    for s in raw:
        folded: list[Node] = []
        for n in s:
            folded.append(("fix", *n[1:]) if n[0] == "text" and n[1] in common else n)
            if n[0] == "tag" and n[1][0] == "/":
                _fold(folded)
        shape = tuple(map(_shape, folded))
        out[shape] = list(map(_join, out[shape], folded)) if shape in out else folded
    return list(out.values()) or [[]]


def infer(pages: list[str]) -> list[Node]:
    """The wrapper of the different pages; the same page twice says nothing about its host."""
    raw = list({tuple(s): s for s in map(_stream, pages) if any(n[0] == "text" for n in s)}.values())
    return reduce(align, streams(raw, shared_texts(raw) if len(raw) >= AGREE else set()))


def _walk(nodes, words: bool, stack: list, sure: bool = True) -> Iterator[tuple[Node, list, bool]]:
    """Texts with the elements around them (label, outside), and whether every page has them."""
    for n in nodes:
        if n[0] in ("any", "many"):
            yield from _walk(n[1], words, stack, sure and n[0] == "many")
        elif n[0] != "tag":
            yield n, stack, sure
        elif n[1][0] != "/":
            name, _, cls = n[1].partition(".")
            if name not in VOID:
                stack.append((n[1], outside(name, f'class="{cls.replace(".", " ")}"' if cls else "", words)))
        else:
            k = next((i for i in range(len(stack) - 1, -1, -1) if stack[i][0].split(".")[0] == n[1][1:]), None)
            if k is not None:
                del stack[k:]


def copies(wrapper: list[Node]) -> bool:
    """Whether the pages hardly differ: they are copies of one text then, and not a template with different ones."""
    slots = fixed = 0
    for n, stack, _ in _walk(wrapper, True, []):
        if not any(out for _, out in stack):
            slots, fixed = (slots + n[2] - n[3], fixed) if n[1] is None else (slots, fixed + n[2] - n[3])
    return slots * 9 < fixed


def template(wrapper: list[Node]) -> list[str]:
    """Texts that all of enough different pages have at the same place."""
    return [] if copies(wrapper) else sorted({n[1] for n, _, sure in _walk(wrapper, True, []) if n[0] == "fix" and sure})


def region(wrapper: list[Node], words: bool = True) -> str | None:
    """Label of the article or main elements with most of the slot text, else of the innermost element around all of it."""
    gain: dict[str, int] = {}
    depth: dict[str, int] = {}
    total = 0
    for n, stack, _ in _walk(wrapper, words, []):
        if n[1] is None and n[2] > n[3] and not any(out for _, out in stack):
            total += n[2] - n[3]
            for label in {x for x, _ in stack}:
                gain[label] = gain.get(label, 0) + n[2] - n[3]
            for i, (label, _) in enumerate(stack):
                depth[label] = max(depth.get(label, 0), i)
    if not total or copies(wrapper):
        return None
    best = [x for x, g in gain.items() if x.split(".")[0] in ("article", "main") and 2 * g > total]
    best = [x for x in best if gain[x] == max(gain[y] for y in best)]
    best = best or [x for x, g in gain.items() if g == total and x.split(".")[0] in ("section", "div", "td", "body")]
    return max(best, key=lambda x: (depth[x], x), default=None)


# --- extraction -----------------------------------------------------------------------------------------------


def extract(page: str | None, label: str | None = None, constants: frozenset[str] = frozenset(), words: bool = True) -> str:
    """Main text: the wrapper's region if the page has it, else article or main elements, else the body; without ``constants``.

    A region that leaves out text of an article or main element is not used. Constants that make up half of the text or
    more stay, as the host's pages are likely copies of one. Blocks are joined by one line break; within one, all white space
    is one space. Null and empty pages, and pages of which everything is left out, give an empty text.
    """
    if not page:
        return ""
    found: dict[str, list[str]] = {"region": [], "article": [], "main": [], "body": []}
    open_blocks: dict[str, list[str]] = {k: [] for k in found}
    stack: list[tuple[str, bool, str | None]] = []  # name, outside, what it opens
    hidden, inside, lost = 0, {k: 0 for k in found}, False

    def flush() -> None:
        for k, parts in open_blocks.items():
            if parts and (s := " ".join("".join(parts).split())):
                found[k].append(s)
            parts.clear()

    for kind, x, attrs in tokens(page):
        if kind == "text":
            if not hidden:
                s = html.unescape(x)
                lost = lost or not inside["region"] and (inside["article"] or inside["main"]) and bool(s.strip())
                for k in found:
                    if k == "body" or inside[k]:
                        open_blocks[k].append(s)
            continue
        if x not in INLINE:
            flush()
        elif x in ("br", "wbr") and not hidden:
            for k in found:
                if x == "br" and (k == "body" or inside[k]):
                    open_blocks[k].append(" ")
        if kind == "open":
            if x in VOID or attrs.rstrip().endswith("/") and x in ("svg", "path", "use"):
                continue
            opens = [k for k, yes in (("region", label is not None and _label(x, attrs) == label), ("article", x == "article"), ("main", x == "main")) if yes]
            out = outside(x, attrs, words)
            if out or opens or x not in INLINE and x not in ("p", "li"):
                stack.append((x, out, tuple(opens)))
                hidden += out
                for k in opens:
                    inside[k] += 1
        else:
            k = next((i for i in range(len(stack) - 1, -1, -1) if stack[i][0] == x), None)
            if k is not None:
                for name, out, opens in stack[k:]:
                    hidden -= out
                    for o in opens:
                        inside[o] -= 1
                del stack[k:]
    flush()
    blocks = next((found[k] for k in ("region", "article", "main", "body") if found[k] and not (lost and k == "region")), [])
    own = [s for s in blocks if short(s) not in constants] if constants else blocks
    return "\n".join(own if 2 * sum(map(len, own)) > sum(map(len, blocks)) else blocks)


def host(url) -> F.Column:
    """Host of a URL, lower-cased; null where there is none."""
    h = F.lower(F.regexp_extract(url, r"^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)", 1))
    return F.when(h != "", h)


def _packed(nodes: list[Node] | list[str]) -> bytes:
    return zlib.compress(pickle.dumps(nodes))


def _unpacked(packed: bytes) -> list:
    return pickle.loads(zlib.decompress(packed))


def _by_group(df: DataFrame, keys: tuple[str, ...], fields: str, make) -> DataFrame:
    """A row for each group: its keys, and what ``make`` gives for its nodes in order of ``at`` and its common texts."""
    schema = tk.schema_of(fields)

    def run(key: tuple, tables: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows, common = [], None
        for t in tables:
            rows += zip(t.column("at").to_pylist(), t.column("nodes").to_pylist(), strict=True)
            common = common or next((x for x in t.column("common").to_pylist() if x), None)
        made = make([_unpacked(x) for _, x in sorted(rows)], set(_unpacked(common)) if common else set())
        yield pa.RecordBatch.from_arrays([pa.array([x], f.type) for x, f in zip([*(k.as_py() for k in key), *made], schema, strict=True)], schema=schema)

    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))  # small in bytes, but not in work: not to be put into fewer tasks
    return df.select(*keys, "at", "nodes", "common").repartition(n, *keys).groupBy(*keys).applyInArrow(run, fields)


def regions(pages: DataFrame, scratch: Scratch, part: int = PART) -> DataFrame:
    """(host, region, constants, wrapper): each host's content region, template texts and wrapper, from all of its pages, written out.

    Pages move as token streams, long texts as hashes, each different one once. A host's streams are dealt to parts of about
    ``part`` by their hash; the texts that all have in common, then the wrappers, are found by part and for ``part`` parts at a
    time, until one is left. So no task sees many pages of a host, however many it has or rows repeat.
    """
    named = require(pages, "page_id", "url", "html").where("html <> ''").select(host("url").alias("host"), "html").where("host is not null")
    schema = tk.schema_of("host string, at string, nodes binary")

    def parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for piece in tk.slices(batch, "html"):
                seen: dict[tuple, bytes] = {}
                for h, page in zip(piece.column("host").to_pylist(), piece.column("html").to_pylist(), strict=True):
                    stream = _stream(page)
                    if any(n[0] == "text" for n in stream):
                        seen.setdefault((h, hashlib.sha256(repr(stream).encode("utf-8", "surrogatepass")).hexdigest()[:32]), _packed(stream))
                cols = list(zip(*[(*k, x) for k, x in seen.items()], strict=True)) or [[], [], []]
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, schema, strict=True)], schema=schema)

    none = F.lit(None).cast("binary").alias("common")
    every = scratch.save(named.mapInArrow(parse, "host string, at string, nodes binary").dropDuplicates(["host", "at"]), "streams")
    scratch.tidy()
    sizes = scratch.save(every.groupBy("host").agg(F.count("*").alias("n")), "sizes")
    of = lambda df: df.withColumn("slot", F.pmod(F.xxhash64("at"), F.ceil(F.col("n") / part)))
    parts, levels = -(-(sizes.agg(F.max("n")).first()[0] or 0) // part), 0
    while parts > 1:
        parts, levels = -(-parts // part), levels + 1
    fields = "host string, slot long, nodes binary"

    def united(df: DataFrame, make, what: str) -> DataFrame:
        """(host, nodes) of what is found by part."""
        for i in range(levels):
            up = df.select("host", F.floor(F.col("slot") / part).alias("slot"), F.lpad(F.col("slot").cast("string"), 20, "0").alias("at"), "nodes", none)
            df = scratch.save(_by_group(up, ("host", "slot"), fields, make), f"{what}{i}")
        return df.select("host", "nodes")

    own = of(every.join(sizes.where(F.col("n") >= AGREE), "host")).withColumn("common", none)
    texts = scratch.save(_by_group(own, ("host", "slot"), fields, lambda raw, _: [_packed(sorted(shared_texts(raw)))]), "texts")
    scratch.tidy()
    common = united(texts, lambda sets, _: [_packed(sorted(set.intersection(*map(set, sets))))], "common").withColumnRenamed("nodes", "common")
    own = of(every.join(sizes, "host").join(common, "host", "left"))
    first = scratch.save(_by_group(own, ("host", "slot"), fields, lambda raw, common: [_packed(reduce(align, streams(raw, common)))]), "parts")
    scratch.drop("streams")
    scratch.tidy()
    whole = united(first, lambda wrappers, _: [_packed(reduce(align, wrappers))], "wrapper")

    def cells(nodes: list, _: set) -> list:
        wrapper = nodes[0]
        return [region(wrapper), template(wrapper), written(wrapper)]

    return _by_group(whole.select("host", F.lit("").alias("at"), "nodes", none), ("host",), "host string, region string, constants array<string>, wrapper string", cells)


def written(wrapper) -> str:
    """The wrapper as an expression: tags, quoted constants, #slots, (optional)?, (repeated)+."""
    out = []
    for n in wrapper:
        out.append(f"<{n[1]}>" if n[0] == "tag" else ("#" if n[1] is None else f'"{n[1]}"') if n[0] in ("text", "fix") else f"({written(n[1])}){'?' if n[0] == 'any' else '+'}")
    return "".join(out)


def main_text(pages: DataFrame, scratch: Scratch | None = None) -> DataFrame:
    """(page_id, url, text, n_chars): main text of each page; null or empty html gives an empty text.

    Pages without a host, and null urls, are read without a wrapper. Repeated rows repeat, an empty table gives an empty one.
    Columns other than page_id, url and html are ignored.
    """
    scratch = scratch or Scratch(pages.sparkSession, "wrappers")
    pages = require(pages, "page_id", "url", "html").withColumn("page_id", F.col("page_id").cast("long"))
    # without the wrappers themselves it is small enough to be broadcast, so that no page's html moves
    known = scratch.save(regions(pages, scratch).select(F.col("host").alias("h"), "region", "constants"), "regions")
    fields = "page_id long, url string, text string, n_chars long"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in tk.slices(batch, "html"):
                texts = [extract(h, r, frozenset(c or ())) for h, r, c in zip(*(part.column(k).to_pylist() for k in ("html", "region", "constants")), strict=True)]
                yield pa.RecordBatch.from_arrays([part.column("page_id"), part.column("url"), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], schema=tk.schema_of(fields))

    joined = pages.withColumn("host", host("url")).join(known, F.col("host") == F.col("h"), "left")
    return joined.select("page_id", "url", "html", "region", "constants").mapInArrow(run, fields)


def op10_html_wrappers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Main text of all pages; rows as ``main_text`` defines them."""
    return main_text(spark.read.parquet(f"{sf_dir}/pages.parquet"))
