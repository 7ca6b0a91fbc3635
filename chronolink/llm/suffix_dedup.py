"""Exact removal of long repeated byte strings with a logarithmic family of sparse suffix arrays.

A string of ``length`` bytes always contains the same smallest K-byte gram, wherever it occurs. Only suffixes that begin
at such an anchor are indexed. An entry is the anchor's gram (as a 64-bit hash, which is the order of the
array), the hash of the run, i.e. of all strings that this anchor is the smallest gram of, and where the run stands. New
batches, in order of doc_id, get their own array, which is merge-scanned with the levels that earlier batches
left: equal runs are repeats as a whole; equal anchors with different runs are *open*, they share some
of their strings at most. Levels of equal rank merge into one of the next rank. Open runs, the edges of matches,
are cut at fixed places before the anchor into pieces whose strings share all but a few bytes, and scanned once more; what is
still open is settled string by string.

One array holds one entry for each gram. A gram that has open runs is a mark only, however many documents
share it, and every task hands on one entry for each gram it has seen, so a passage in a third of all documents is
a handful of rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import textkit as tk
from .scratch import Scratch, require

K = 32
SLICE = 2 << 20
PIECE = 8  # strings of a piece of an open run
RUN, OPEN, REPEAT, MARK, OLD_RUN, OLD_MARK = range(6)
ROW = "kind int, key long, run long, doc long, s0 long, s1 long"
PIECES = ROW + ", piece long, ahead long, free binary"


def _runs(data: np.ndarray, at: np.ndarray, length: int) -> tuple[np.ndarray, ...]:
    """Text, first and last start, anchor hash, content hash and anchor of each run of strings with one anchor."""
    n, wide = len(data), length - K + 1
    if n < length:
        return tuple(np.zeros(0, t) for t in (np.int64, np.int64, np.int64, tk.U, tk.U, np.int64))
    sums = tk.prefix(data)
    begin = np.arange(n - K + 1)
    gram = tk.spans_hash(sums, begin, begin + K)
    low = (gram & tk.U(0xFFFFFFFF00000000)) | begin.astype(tk.U)
    have = 1
    while have * 2 <= wide:
        low = np.minimum(low[:-have], low[have:])
        have *= 2
    if have < wide:
        low = np.minimum(low[: len(low) - (wide - have)], low[wide - have :])
    owner = (low & tk.U(0xFFFFFFFF)).astype(np.int64)  # for each start of a string
    doc = np.searchsorted(at, np.arange(len(owner)), "right") - 1
    valid = np.arange(len(owner)) + length <= at[doc + 1]
    starts = np.flatnonzero(valid)
    if not len(starts):
        return _runs(data[:0], at, length)
    new = np.ones(len(starts), bool)
    new[1:] = (owner[starts[1:]] != owner[starts[:-1]]) | (np.diff(starts) > 1) | (doc[starts[1:]] != doc[starts[:-1]])
    s0 = starts[new]
    s1 = starts[np.append(np.flatnonzero(new)[1:] - 1, len(starts) - 1)]
    anchor = owner[s0]
    content = tk.mix(tk.spans_hash(sums, s0, s1 + length) + (anchor - s0).astype(tk.U) * tk.U(0x9FB21C651E98DF25))
    return doc[s0], s0, s1, gram[anchor], content, anchor


def _ids(column: pa.Array) -> np.ndarray:
    return np.asarray(column.fill_null(np.iinfo(np.int64).min), np.int64)


def _settle(doc: np.ndarray, s0: np.ndarray, s1: np.ndarray, key: np.ndarray, run: np.ndarray) -> tuple[np.ndarray, list[np.ndarray], np.ndarray]:
    """What a slice knows about its own runs: kinds, the other columns of ROW, and which run each row is."""
    o = np.lexsort((s0, doc, run, key))
    if not len(o):
        return np.zeros(0, np.int32), [], o
    doc, s0, s1, key, run = doc[o], s0[o], s1[o], key[o], run[o]
    new_key = np.append(True, key[1:] != key[:-1])
    new_run = new_key | np.append(True, run[1:] != run[:-1])
    lead = np.flatnonzero(new_run)[np.cumsum(new_run) - 1]
    repeat = (doc != doc[lead]) | (s0 != s0[lead])
    group = np.cumsum(new_key) - 1
    several = np.bincount(group, new_run)[group] > 1
    keep = np.flatnonzero(new_run | repeat)  # the same row given twice is one occurrence
    kind = np.where(repeat, REPEAT, np.where(several, OPEN, RUN))[keep]
    alone = tk.mix(doc.astype(tk.U) * tk.U(31) + s0.astype(tk.U))  # such rows need no company
    own = np.where(repeat | several, alone, key)[keep]
    mark = np.flatnonzero(new_key & several)
    both = np.concatenate([keep, mark])
    cols = [np.concatenate([own, key[mark]]).view(np.int64), run[both].view(np.int64), doc[both], s0[both], s1[both]]
    return np.concatenate([kind, np.full(len(mark), MARK)]).astype(np.int32), cols, o[both]


class _Hot:
    """Grams that a task met several times in one slice: it hands on one entry for each, not one a slice.

    A later occurrence of the run that was handed on is a repeat at once; one of a gram whose mark was handed on is open.
    """

    def __init__(self):
        self.key = np.zeros(0, np.int64)
        self.facts = np.zeros((0, 4), np.int64)  # run, doc, s0, marked

    def sift(self, kind: np.ndarray, cols: list[np.ndarray], which: np.ndarray, key: np.ndarray) -> tuple[np.ndarray, list[np.ndarray], np.ndarray]:
        """``key`` is the gram of each row, also of those that have another key for themselves."""
        own, run, doc, s0, s1 = cols
        if len(self.key):
            at = np.minimum(np.searchsorted(self.key, key), len(self.key) - 1)
            known, fact = self.key[at] == key, self.facts[at]
            marked = known & (fact[:, 3] == 1)
            opened = marked & (kind == RUN)
            later = (doc > fact[:, 1]) | (doc == fact[:, 1]) & (s0 > fact[:, 2])
            repeat = known & (kind == RUN) & ~opened & (run == fact[:, 0]) & later
            kind = np.where(opened, OPEN, np.where(repeat, REPEAT, kind)).astype(np.int32)
            alone = tk.mix(doc.astype(tk.U) * tk.U(31) + s0.astype(tk.U)).view(np.int64)
            own = np.where(opened | repeat, alone, own)
            keep = ~(marked & (kind == MARK))
            kind, own, run, doc, s0, s1, which, key = (x[keep] for x in (kind, own, run, doc, s0, s1, which, key))
        several = np.unique(key[(kind == REPEAT) | (kind == MARK)])
        new = np.isin(key, several) & ((kind == RUN) | (kind == MARK)) & ~np.isin(key, self.key[self.facts[:, 3] == 1])
        if new.any():
            keys = np.concatenate([self.key, key[new]])
            facts = np.concatenate([self.facts, np.stack([run[new], doc[new], s0[new], (kind[new] == MARK).astype(np.int64)], 1)])
            order = np.lexsort((-facts[:, 3], keys))  # a gram's mark before its run
            first = np.append(True, keys[order][1:] != keys[order][:-1])
            self.key, self.facts = keys[order][first], facts[order][first]
        return kind, [own, run, doc, s0, s1], which


def _scanner(length: int, size: int):
    """Entries of a batch's array; what one task settles by itself leaves as REPEAT or OPEN."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hot = _Hot()
        for batch in batches:
            for part in tk.slices(batch, "text", size):
                data, at = tk.raw(part.column("text"))
                doc, s0, s1, key, run, _ = _runs(data, at, length)
                s0, s1 = s0 - at[doc], s1 - at[doc]
                kind, cols, which = _settle(_ids(part.column("doc_id"))[doc], s0, s1, key, run)
                if len(kind):
                    kind, cols, _ = hot.sift(kind, cols, which, key[which].view(np.int64))
                    yield pa.RecordBatch.from_arrays([pa.array(kind), *map(pa.array, cols)], schema=tk.schema_of(ROW))

    return scan


class Levels:
    """The index family: at most one sorted array of each rank; arrays of equal rank merge into the next."""

    def __init__(self, scratch: Scratch):
        self.scratch, self.tables, self.made = scratch, {}, 0

    def entries(self) -> DataFrame | None:
        out = None
        for df, _ in self.tables.values():
            out = df if out is None else out.unionByName(df)
        return out

    def insert(self, df: DataFrame, name: str) -> None:
        """``df`` has the entries and marks of a new batch, already written as ``name``."""
        rank = 0
        while rank in self.tables:
            other, other_name = self.tables.pop(rank)
            both = df.unionByName(other).repartition("key").sortWithinPartitions("key", "kind")
            self.made += 1
            df = self.scratch.save(both, f"level{self.made}")
            self.scratch.drop(name, other_name)
            rank, name = rank + 1, f"level{self.made}"
        self.tables[rank] = (df, name)


def _merge_scan(entries: DataFrame, levels: Levels) -> DataFrame:
    """The batch's array against the levels: adds the verdict, and whether the gram gets a mark now."""
    old = levels.entries()
    rows = entries if old is None else entries.unionByName(old)
    w = Window.partitionBy("key")
    is_run, is_old = F.col("kind").isin(RUN, OLD_RUN), F.col("kind") >= OLD_RUN
    ordered = w.orderBy(is_old.desc(), "doc", "s0", "kind")
    of_run = F.when(is_run, F.col("run"))
    rows = rows.select(
        *entries.columns,
        F.min(of_run).over(w).alias("low"),
        F.max(of_run).over(w).alias("high"),
        F.max(F.col("kind") == MARK).over(w).alias("marked"),
        F.max(F.col("kind") == OLD_MARK).over(w).alias("was_marked"),
        F.min(F.when(is_run, F.struct((~is_old).alias("late"), "doc", "s0"))).over(w).alias("first"),
        F.row_number().over(ordered).alias("n"),
    )
    several = F.col("marked") | F.col("was_marked") | (F.coalesce(F.col("low") != F.col("high"), F.lit(False)))
    later = (F.col("first.doc") != F.col("doc")) | (F.col("first.s0") != F.col("s0"))
    verdict = (
        F.when(F.col("kind").isin(OPEN, REPEAT), F.col("kind"))
        .when((F.col("kind") == RUN) & several, OPEN)
        .when((F.col("kind") == RUN) & later, REPEAT)
        .when(F.col("kind") == RUN, RUN)
        .when((F.col("kind") == OLD_RUN) & several & ~F.col("was_marked"), OPEN)
    )
    mark = several & ~F.col("was_marked") & (F.col("n") == 1) & ~F.col("kind").isin(OPEN, REPEAT)
    return rows.select("key", "run", "doc", "s0", "s1", verdict.alias("verdict"), mark.alias("mark")).where("verdict is not null or mark")


def remove_repeats(docs: DataFrame, length: int = 100, batches: int = 3, scratch: Scratch | None = None, slice_bytes: int = SLICE) -> DataFrame:
    """Drops every byte covered by a ``length``-byte string that starts earlier too.

    Earlier is a smaller doc_id, or the same text further left; strings are judged on the input as UTF-8, and never
    cross documents. Null texts are empty, texts shorter than ``length`` are left whole. A null doc_id
    comes before all others. The same doc_id twice is one document given twice. Columns other than doc_id and text
    are ignored. The batches of the index are ranges of doc_id with about as many documents each; a task takes texts of
    about ``slice_bytes`` at a time. An empty table gives an empty one.

    Returns doc_id, n_bytes, n_removed, n_spans, kept_sha256, and the kept bytes as ``kept`` (binary).
    """
    if length <= K:
        raise ValueError(f"length must be over {K}")
    docs = require(docs, "doc_id", "text").withColumn("doc_id", F.col("doc_id").cast("long"))
    scratch = scratch or Scratch(docs.sparkSession, "suffix-dedup")
    cuts = docs.agg(F.percentile_approx("doc_id", [k / batches for k in range(1, batches)], 1000)).first()[0] or [] if batches > 1 else []
    cuts = sorted(set(cuts))
    levels, done = Levels(scratch), []
    for k in range(len(cuts) + 1):
        mine = F.lit(True)
        if k:
            mine = mine & (F.col("doc_id") > cuts[k - 1])
        if k < len(cuts):
            within = F.col("doc_id") <= cuts[k]
            mine = mine & (within if k else F.coalesce(within, F.lit(True)))
        found, settled = _merge_scan(docs.where(mine).mapInArrow(_scanner(length, slice_bytes), ROW), levels), F.col("verdict").isin(OPEN, REPEAT)
        if k < len(cuts):
            found = scratch.save(found, f"batch{k}")
            done.append(scratch.save(found.where(settled).select("verdict", "doc", "s0", "s1"), f"verdicts{k}"))
            own = found.where(F.col("verdict") == RUN).select(F.lit(OLD_RUN).alias("kind"), "key", "run", "doc", "s0", "s1")
            marks = found.where("mark").select(F.lit(OLD_MARK).alias("kind"), "key", "run", "doc", "s0", "s1")
            scratch.tidy()
            levels.insert(own.unionByName(marks), f"batch{k}")
        else:
            done.append(scratch.save(found.where(settled).select("verdict", "doc", "s0", "s1"), f"verdicts{k}"))
        del found
        scratch.tidy()
    scratch.drop(*[n for _, n in levels.tables.values()])
    verdicts = done[0]
    for x in done[1:]:
        verdicts = verdicts.unionByName(x)

    keyed = docs.select(F.coalesce("doc_id", F.lit(-(2**63))).alias("doc"), "doc_id", "text")
    again = scratch.save(_open_pieces(keyed, verdicts, length, slice_bytes), "pieces")
    scratch.tidy()
    gone = verdicts.where(F.col("verdict") == REPEAT).select("doc", "s0", "s1").unionByName(again.where(F.col("verdict") == REPEAT).select("doc", "s0", "s1"))
    gone = scratch.save(gone.unionByName(_open_strings(again.where(F.col("verdict") == OPEN))), "gone")
    scratch.drop("pieces")
    scratch.tidy()
    spans = gone.groupBy("doc").agg(F.collect_list(F.struct("s0", "s1")).alias("spans"))
    return keyed.join(spans, "doc", "left").select("doc_id", "text", F.col("spans.s0").alias("s0"), F.col("spans.s1").alias("s1")).mapInArrow(_cutter(length), "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary")


def _open_pieces(keyed: DataFrame, verdicts: DataFrame, length: int, slice_bytes: int) -> DataFrame:
    """Verdicts on the pieces of open runs."""
    opened = verdicts.where(F.col("verdict") == OPEN).groupBy("doc").agg(F.collect_set(F.struct("s0", "s1")).alias("spans"))
    texts = keyed.join(opened, "doc").select("doc", "text", F.col("spans.s0").alias("s0"), F.col("spans.s1").alias("s1"))
    pieces = texts.mapInArrow(_pieces(length, slice_bytes), PIECES)
    w = Window.partitionBy("key")
    of_run = F.when(F.col("kind") == RUN, F.col("run"))
    several = F.coalesce(F.min(of_run).over(w) != F.max(of_run).over(w), F.lit(False)) | F.max(F.col("kind") == MARK).over(w)
    rows = pieces.withColumn("several", several).withColumn("first", F.min(F.when(F.col("kind") == RUN, F.struct("doc", "s0"))).over(w))
    later = (F.col("first.doc") != F.col("doc")) | (F.col("first.s0") != F.col("s0"))
    verdict = F.when(F.col("kind").isin(REPEAT, OPEN), F.col("kind")).when(F.col("kind") == MARK, None).when(F.col("several"), OPEN).when(later, REPEAT)
    return rows.select("piece", "doc", "s0", "s1", "ahead", "free", verdict.alias("verdict")).where("verdict is not null")


def _open_strings(pieces: DataFrame) -> DataFrame:
    """The strings of open pieces that stand earlier too: same piece, same distance to the anchor, same free bytes.

    All strings of a piece share its core; what a string has besides, to its left and right, is compared byte by byte.
    """
    by = ["piece", "ahead", "string"]
    each = pieces.select("piece", "doc", "s0", "ahead", "free", F.explode(F.sequence(F.lit(0), (F.col("s1") - F.col("s0")).cast("int"))).alias("k"))
    string = F.substring("free", F.col("k") + 1, F.lit(PIECE - 1))
    strings = each.select("piece", (F.col("ahead") - F.col("k")).alias("ahead"), string.alias("string"), "doc", (F.col("s0") + F.col("k")).alias("s0"))
    first = strings.groupBy(*by).agg(F.min(F.struct("doc", "s0")).alias("first"))
    later = (F.col("first.doc") != F.col("doc")) | (F.col("first.s0") != F.col("s0"))
    return strings.join(first, by).where(later).select("doc", "s0", F.col("s0").alias("s1"))


def _spans(part: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row, first and last start of each span given with the texts."""
    a = part.column("s0")
    rows = np.repeat(np.arange(len(a)), np.asarray(a.value_lengths().fill_null(0), np.int64))
    return rows, np.asarray(a.flatten(), np.int64), np.asarray(part.column("s1").flatten(), np.int64)


def _pieces(length: int, size: int):
    """Open runs in pieces: an array of the common bytes of each piece's strings, with the bytes around them."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hot = _Hot()
        for batch in batches:
            for part in tk.slices(batch, "text", size):
                data, at = tk.raw(part.column("text"))
                doc, s0, s1, _, _, anchor = _runs(data, at, length)
                rows, first, _ = _spans(part)
                o = np.isin(s0, at[rows] + first)  # first starts tell runs apart
                doc, s0, s1, anchor = doc[o], s0[o], s1[o], anchor[o]
                if not len(doc):
                    continue
                far, near = (anchor - s0) // PIECE, (anchor - s1) // PIECE  # a piece's number counts back from the anchor
                n = far - near + 1
                run = np.repeat(np.arange(len(n)), n)
                number = np.repeat(far, n) - (np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n))
                p0 = np.maximum(s0[run], anchor[run] - number * PIECE - PIECE + 1)
                p1 = np.minimum(s1[run], anchor[run] - number * PIECE)
                sums = tk.prefix(data)
                core = anchor[run] - number * PIECE
                key = tk.mix(tk.spans_hash(sums, core, core - PIECE + 1 + length) + number.astype(tk.U) * tk.U(0xD1B54A32D192ED03))
                ahead = anchor[run] - p0
                content = tk.mix(tk.spans_hash(sums, p0, p1 + length) + ahead.astype(tk.U) * tk.U(0x9FB21C651E98DF25))
                d = doc[run]
                kind, cols, which = _settle(_ids(part.column("doc"))[d], p0 - at[d], p1 - at[d], key, content)
                kind, cols, which = hot.sift(kind, cols, which, key[which].view(np.int64))
                left = ahead[which] - number[which] * PIECE  # bytes before the core
                count = np.where(kind == REPEAT, 0, p1[which] - p0[which] + PIECE - 1)
                bounds = np.append(0, np.cumsum(count))
                row = np.repeat(np.arange(len(count)), count)
                place = np.arange(bounds[-1]) - bounds[:-1][row]
                place += p0[which][row] + np.where(place < left[row], 0, length - PIECE + 1)
                free = pa.Array.from_buffers(pa.binary(), len(count), [None, pa.py_buffer(bounds.astype(np.int32)), pa.py_buffer(np.ascontiguousarray(data[place]))])
                piece = pa.array(key[which].view(np.int64), mask=kind == REPEAT)
                yield pa.RecordBatch.from_arrays([pa.array(kind), *map(pa.array, cols), piece, pa.array(ahead[which]), free], schema=tk.schema_of(PIECES))

    return scan


def _cutter(length: int):
    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = tk.schema_of("doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary")
        for batch in batches:
            for part in tk.slices(batch, "text", SLICE):
                data, at = tk.raw(part.column("text"))
                rows, s0, s1 = _spans(part)
                change = np.zeros(len(data) + 1, np.int64)
                np.add.at(change, at[rows] + s0, 1)
                np.add.at(change, at[rows] + s1 + length, -1)
                removed = np.cumsum(change[:-1]) > 0
                count = np.append(0, np.cumsum(removed))
                head = removed.copy()
                head[1:] &= ~removed[:-1]
                inner = at[(at > 0) & (at < len(data))]
                head[inner] = removed[inner]
                heads = np.append(0, np.cumsum(head))
                kept, left = data[~removed].tobytes(), at - count[at]
                texts = [kept[a:b] for a, b in zip(left[:-1], left[1:], strict=True)]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(np.diff(at)), pa.array(np.diff(count[at])), pa.array(np.diff(heads[at])), pa.array([hashlib.sha256(t).hexdigest() for t in texts]), pa.array(texts, pa.binary())], schema=schema)

    return each


def op1_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Repeats of 100 bytes in all documents; rows as ``remove_repeats`` defines them, without the kept bytes."""
    return remove_repeats(spark.read.parquet(f"{sf_dir}/documents.parquet")).drop("kept")
