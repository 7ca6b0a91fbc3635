"""Benchmark decontamination on templates: numbers, names and units become typed placeholders.

Windows of canonical words of the benchmark and of the documents meet in a hash join. The values behind the placeholders
then have to correspond: one value of the item always stands for one value of the document. So a question that was
re-parameterised still matches its template, and unrelated text of the same shape doesn't.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import textkit as tk
from .scratch import Scratch, require

WIDTH = 8  # canonical words of a window
SHORT = 4  # items of fewer words are compared literally
LITERAL = 3  # words besides placeholders that a window needs; one with fewer is compared literally
SHARE = 0.5  # of an item's windows that a document must have
DRIFT = 4  # words by which the windows of one occurrence may be shifted against its middle
FILTER_BITS = 24  # the prefilter's size, 2 MB; it grows with nothing
SLOTS = 16  # parts in which the tasks' prefilters are put together
#: Words that are units where they follow a number.
UNITS = "mm cm m km in ft mi mg g kg t lb oz ml l s sec min h hr ms second seconds minute minutes hour hours day days week weeks month months year years meter meters metre metres mile miles gram grams liter liters litre litres dollar dollars usd eur euro euros gbp pound pounds cent cents percent degrees kmh mph".split()
_BREAK = np.array([b < 128 and not chr(b).isalnum() for b in range(256)])
_STOP = np.isin(np.arange(256), np.frombuffer(b".!?:\n\"(|*#$&%", np.uint8))
_UNIT_HASHES = tk.spans_hash(tk.prefix(np.frombuffer(" ".join(UNITS).encode(), np.uint8)), np.cumsum([0, *[len(u) + 1 for u in UNITS[:-1]]]), np.cumsum([0, *[len(u) + 1 for u in UNITS[:-1]]]) + [len(u) for u in UNITS])
NUMBER, NAME, UNIT = (tk.U(x) for x in (0xA1, 0xA2, 0xA3))


def canonical(texts: pa.Array) -> dict[str, np.ndarray]:
    """Start, end, canonical hash and placeholder flag of each word, with the lower-cased bytes and the texts' bounds.

    Words are runs of letters and digits (bytes over 127 count as letters), and single characters of the scripts written
    without spaces (kana, Han, Hangul, Thai, Lao); A-Z and the Latin-1 capitals are lower-cased. A name is a capitalised word
    amid a sentence of words that are not in capitals. ``maybe`` marks the words that would be names but for standing first;
    ``plain`` is the hash of the word itself.
    """
    data, at = tk.raw(texts)
    low = tk.LOWER[data]
    if len(data) > 1:
        wide = np.append(False, data[:-1] == 0xC3) & (data >= 0x80) & (data <= 0x9E) & (data != 0x97)
        low = np.where(wide, low + 32, low).astype(np.uint8)
    lead = np.flatnonzero(((data >= 0xE3) & (data <= 0xED)) | (data == 0xE0))
    lead = lead[(data[lead] != 0xE0) | ((data[lead + 1] >= 0xB8) & (data[lead + 1] <= 0xBB))]
    start, end, first = tk.words(data, at, _BREAK, lead)
    if not len(start):
        none = np.zeros(0, bool)
        return {"start": start, "end": end, "hash": np.zeros(0, tk.U), "plain": np.zeros(0, tk.U), "slot": none, "maybe": none, "first": first, "low": low, "at": at}
    h = plain = tk.spans_hash(tk.prefix(low), start, end)
    capital = data != low
    caps = np.append(0, np.cumsum(capital))
    digit = np.append(0, np.cumsum((data >= 48) & (data <= 57)))
    stops = np.append(0, np.cumsum(_STOP[data]))
    head = np.zeros(len(start), bool)
    head[first[:-1][first[:-1] < len(start)]] = True
    prev = np.maximum(np.arange(len(start)) - 1, 0)
    number = digit[end] - digit[start] == end - start
    upper = caps[end] - caps[start]
    first_up = (capital[start] | ((data[start] == 0xC3) & capital[np.minimum(start + 1, len(data) - 1)]))
    like_name = first_up & (upper == 1) & (end - start > 1)
    name = ~head & like_name & (stops[start] == stops[end[prev]]) & (upper[prev] <= 1)
    unit = ~head & number[prev] & np.isin(h, _UNIT_HASHES)
    for mask, code in ((number, NUMBER), (name, NAME), (unit, UNIT)):
        h = np.where(mask, code, h)
    return {"start": start, "end": end, "hash": h, "plain": plain, "slot": number | name | unit, "maybe": head & like_name, "first": first, "low": low, "at": at}


def _windows(words: dict[str, np.ndarray], width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """First word, hash and literalness of each window of ``width`` words within a text.

    Windows of too few words, or of hardly any besides placeholders, are literal: those of a table of numbers say nothing.
    """
    n = len(words["hash"])
    begin = np.arange(max(0, n - width + 1))
    if len(begin):
        doc = np.searchsorted(words["first"], begin, "right") - 1
        begin = begin[begin + width <= words["first"][doc + 1]]
    slots = np.append(0, np.cumsum(words["slot"]))
    literal = (width - (slots[begin + width] - slots[begin]) < min(LITERAL, width)) | (width < SHORT)
    out = np.where(literal, tk.U(0x51ED270B0A1F39C1), tk.U(0)) + tk.U(width)
    for k in range(width):
        word = np.where(literal, words["plain"][begin + k], words["hash"][begin + k]) if len(begin) else out
        out = out * tk.U(0xE7037ED1A0B428DB) + tk.mix(word)
    return begin, tk.mix(out), literal


def _values(words: dict[str, np.ndarray], begin: int, width: int) -> str:
    return "\x1f".join(bytes(words["low"][words["start"][i] : words["end"][i]]).decode("utf-8", "replace") for i in range(begin, begin + width) if words["slot"][i])


def _rows(table: DataFrame, key: str, widths: list[int] | None, bits) -> DataFrame:
    """(key, window, place, slots, n_words): all windows, or those that the prefilter lets through.

    Without ``widths`` a text is an item and has one width: the usual one, or its number of words if that is less. A name that
    stands first is read both ways then, as nothing but its place tells whether it is one.
    """
    fields = "id long, window long, place long, slots string, n_words long"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in tk.slices(batch, "text"):
                words = canonical(part.column("text"))
                n = np.diff(words["first"])
                ids = part.column("id").to_pylist()
                cols: list[list] = [[], [], [], [], []]
                readings = [words]
                if not widths and words["maybe"].any():
                    both = {"hash": np.where(words["maybe"], NAME, words["hash"]), "slot": words["slot"] | words["maybe"]}
                    readings.append(words | both)
                for width in widths or sorted({min(WIDTH, k) for k in n.tolist() if k}):
                    for r, reading in enumerate(readings):
                        begin, h, literal = _windows(reading, width)
                        if r:  # only what the other reading changes
                            other = words["maybe"][begin] & ~literal
                            begin, h, literal = begin[other], h[other], literal[other]
                        if bits is not None:
                            cell = (h >> tk.U(64 - FILTER_BITS)).astype(np.int64)
                            hit = (bits.value[cell >> 3] >> (cell & 7).astype(np.uint8)) & 1 == 1
                            begin, h, literal = begin[hit], h[hit], literal[hit]
                        doc = np.searchsorted(words["first"], begin, "right") - 1
                        if not widths:
                            own = np.minimum(n[doc], WIDTH) == width
                            begin, h, literal, doc = begin[own], h[own], literal[own], doc[own]
                        cols[0] += [ids[d] for d in doc.tolist()]
                        cols[1] += h.view(np.int64).tolist()
                        cols[2] += (begin - words["first"][doc]).tolist()
                        cols[3] += ["" if x else _values(reading, b, width) for b, x in zip(begin.tolist(), literal.tolist(), strict=True)]
                        cols[4] += n[doc].tolist()
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, tk.schema_of(fields), strict=True)], schema=tk.schema_of(fields))

    named = require(table, key, "text").select(F.col(key).cast("long").alias("id"), F.coalesce("text", F.lit("")).alias("text"))
    return named.mapInArrow(run, fields)


def _prefilter(items: DataFrame) -> np.ndarray:
    """Bits of the cells that the items' windows fall into, put together from the tasks' own; 2 MB whatever the benchmark holds."""
    size = (1 << FILTER_BITS) // 8
    fields = "slot int, bits binary"

    def mark(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = np.zeros(1 << FILTER_BITS, bool)
        for batch in batches:
            seen[(np.asarray(batch.column(0), np.int64).view(tk.U) >> tk.U(64 - FILTER_BITS)).astype(np.int64)] = True
        parts = np.packbits(seen, bitorder="little").reshape(SLOTS, -1)
        yield pa.RecordBatch.from_arrays([pa.array(range(SLOTS), pa.int32()), pa.array([x.tobytes() for x in parts], pa.binary())], schema=tk.schema_of(fields))

    def unite(key: tuple, tables: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = np.zeros(size // SLOTS, np.uint8)
        for t in tables:
            for x in t.column("bits"):
                out |= np.frombuffer(x.as_buffer(), np.uint8)
        yield pa.RecordBatch.from_arrays([pa.array([key[0].as_py()], pa.int32()), pa.array([out.tobytes()], pa.binary())], schema=tk.schema_of(fields))

    out = np.zeros((SLOTS, size // SLOTS), np.uint8)
    for r in items.select("window").mapInArrow(mark, fields).groupBy("slot").applyInArrow(unite, fields).collect():
        out[r.slot] = np.frombuffer(r.bits, np.uint8)
    return out.reshape(-1)


def leaks(docs: DataFrame, benchmark: DataFrame, share: float = SHARE, scratch: Scratch | None = None) -> DataFrame:
    """One row for each document and benchmark item that it contains.

    An item counts as contained if the document has at least ``share`` of its windows, counted by place, with
    placeholder values that correspond one to one, within one occurrence or over the whole document. Items of fewer than 8
    words match as a whole, those of fewer than 4 words by the words themselves, wherever these stand next to each other.
    Null and empty texts match nothing; an item or a document given twice counts once; rows without id are left out. Columns
    other than doc_id or item_id and text are ignored. Without documents or items there are no rows.

    Returns doc_id, item_id, n_windows (of the item), n_found, share, changed (placeholders with other values).
    """
    spark = docs.sparkSession
    scratch = scratch or Scratch(spark, "decontaminate")
    items = scratch.save(_rows(benchmark, "item_id", None, None).where("id is not null").distinct(), "items")
    widths = sorted(r.w for r in items.select(F.least(F.col("n_words"), F.lit(WIDTH)).alias("w")).distinct().collect())
    found = _rows(docs, "doc_id", widths or [WIDTH], spark.sparkContext.broadcast(_prefilter(items))).where("id is not null")
    hits = found.select(F.col("id").alias("doc_id"), "window", F.col("place").alias("at"), F.col("slots").alias("doc_slots"))
    hits = hits.join(items.withColumnRenamed("id", "item_id"), "window").distinct()
    total = F.greatest(F.lit(1), F.col("n_words") - WIDTH + 1)
    # each occurrence is tested by itself, and the document as a whole as for passages torn apart
    offset = F.col("at") - F.col("place")
    anchors = F.concat(F.array(F.lit(None).cast("long")), F.sequence(offset - DRIFT, offset + DRIFT))
    hits = hits.withColumn("offset", offset).withColumn("anchor", F.explode(anchors))
    differ = F.col("slots") != F.col("doc_slots")
    order = F.when(F.col("anchor").isNull(), F.struct(differ.cast("long").alias("x"), F.col("at").alias("y"))).otherwise(F.struct(F.abs(F.col("offset") - F.col("anchor")).alias("x"), F.col("at").alias("y")))
    seen = hits.groupBy("doc_id", "item_id", "anchor", F.col("place")).agg(F.max(total).alias("n_windows"), F.min_by(F.struct("slots", "doc_slots"), order).alias("s"))
    pairs = F.arrays_zip(F.split("s.slots", "\x1f").alias("item"), F.split("s.doc_slots", "\x1f").alias("doc"))
    both = seen.groupBy("doc_id", "item_id", "anchor").agg(F.max("n_windows").alias("n_windows"), F.count("*").alias("n_found"), F.array_distinct(F.flatten(F.collect_list(F.when(F.col("s.slots") != "", pairs)))).alias("pairs"))
    one = lambda side: F.size(F.array_distinct(F.transform("pairs", lambda p: p[side])))
    fits = (one("item") == F.size("pairs")) & (one("doc") == F.size("pairs"))
    changed = F.size(F.filter("pairs", lambda p: p["item"] != p["doc"]))
    fit = both.where(fits & (F.col("n_found") >= F.col("n_windows") * share))
    best = fit.groupBy("doc_id", "item_id").agg(F.max("n_windows").alias("n_windows"), F.max(F.struct("n_found", (-changed).alias("same"))).alias("b"))
    return best.select("doc_id", "item_id", "n_windows", F.col("b.n_found").alias("n_found"), (F.col("b.n_found") / F.col("n_windows")).alias("share"), (-F.col("b.same")).alias("changed"))


def op7_template_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Benchmark items that all documents contain; rows as ``leaks`` defines them."""
    docs, benchmark = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "benchmark"))
    return leaks(docs, benchmark)
