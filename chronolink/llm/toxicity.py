"""Toxicity by a factorisation machine over hashed terms.

Terms are the distinct lower-cased words of a text and their beginnings. Over the training rows, each hash
bucket's documents and toxic documents are counted; buckets whose share departs from the base rate become the model's
inputs, and so do those that depart together: of terms that tell little alone, all pairs are counted, and pairs whose share
departs from what their two shares add up to bring both terms in. Besides a weight, each has a short vector; products of vectors are the pairwise interactions, so two terms
that are harmless alone can add up. Scoring is one pass over the text with the broadcast model.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import textkit as tk
from .scratch import Scratch, require

BITS = 18
SLOTS = 16
BEGINNINGS = (4, 5, 6, 7, 8)  # bytes
INPUTS = 4096  # most inputs of a model that are chosen for their own share
PAIR_TERMS = 1024  # terms whose pairs are counted, those in most toxic documents
LEAD, PAIR_LEAD = 3.5, 6.0  # standard errors by which a term's and a pair's share have to depart
TRAIN_ROWS = 20_000  # about as many labelled rows, by hash of doc_id, are learnt from at most
#: ASCII other than letters ends a word.
BREAK = np.array([b < 128 and not chr(b).isalpha() for b in range(256)])


def terms(texts: pa.Array, keep: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (row, bucket) pairs, by row; ``keep`` marks the buckets of interest."""
    data, at = tk.raw(pc.utf8_lower(texts.cast(pa.large_string())))
    start, end, first = tk.words(data, at, BREAK)
    if not len(start):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    row = np.repeat(np.arange(len(at) - 1), np.diff(first))
    sums = tk.prefix(data)
    whole = tk.spans_hash(sums, start, end)
    _, one = np.unique(tk.mix(whole + row.astype(tk.U) * tk.U(0x8CB92BA72F3D8DD7)), return_index=True)
    row, start, end, whole = row[one], start[one], end[one], whole[one]
    rows, buckets = [row], [(whole >> tk.U(64 - BITS)).astype(np.int64)]
    for n in BEGINNINGS:
        long = end - start > n
        h = tk.mix(tk.spans_hash(sums, start[long], start[long] + n) + tk.U(n))
        rows.append(row[long])
        buckets.append((h >> tk.U(64 - BITS)).astype(np.int64))
    r, b = np.concatenate(rows), np.concatenate(buckets)
    if keep is not None:
        hit = keep[b]
        r, b = r[hit], b[hit]
    pair = np.unique(r << BITS | b)
    return pair >> BITS, pair & ((1 << BITS) - 1)


@dataclass
class Machine:
    slot: np.ndarray  # bucket -> input, -1 for none
    bias: float
    weight: np.ndarray
    vector: np.ndarray

    def scores(self, texts: pa.Array) -> np.ndarray:
        row, bucket = terms(texts, self.slot >= 0)
        x = self.slot[bucket]
        n = len(texts)
        lin = np.bincount(row, self.weight[x], minlength=n)[:n]
        pair = np.zeros(n)
        for k in range(self.vector.shape[1]):
            v = self.vector[x, k].astype(float)
            pair += np.bincount(row, v, minlength=n)[:n] ** 2 - np.bincount(row, v * v, minlength=n)[:n]
        return 1 / (1 + np.exp(-np.clip(self.bias + lin + pair / 2, -30, 30)))


def evidence(train: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Documents and toxic documents of each bucket, over all rows; bounded by the number of buckets."""
    per = (1 << BITS) // SLOTS

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((2, 1 << BITS), np.int64)
        for batch in batches:
            for part in tk.slices(batch, "text"):
                row, bucket = terms(part.column("text"))
                y = np.asarray(part.column("toxic"), np.int64)
                total[0] += np.bincount(bucket, minlength=1 << BITS)
                total[1] += np.bincount(bucket[y[row] == 1], minlength=1 << BITS)
        yield pa.RecordBatch.from_arrays([pa.array(range(SLOTS), pa.int32()), pa.array([total[:, k * per : (k + 1) * per].tobytes() for k in range(SLOTS)], pa.binary())], schema=tk.schema_of("slot int, counts binary"))

    def add(key: tuple, tables: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = sum(np.frombuffer(x.as_buffer(), np.int64) for t in tables for x in t.column("counts"))
        yield pa.RecordBatch.from_arrays([pa.array([key[0].as_py()], pa.int32()), pa.array([total.tobytes()], pa.binary())], schema=tk.schema_of("slot int, counts binary"))

    out = np.zeros((2, 1 << BITS), np.int64)
    for r in train.mapInArrow(count, "slot int, counts binary").groupBy("slot").applyInArrow(add, "slot int, counts binary").collect():
        out[:, r.slot * per : (r.slot + 1) * per] = np.frombuffer(r.counts, np.int64).reshape(2, per)
    return out[0], out[1]


def pairs(train: DataFrame, buckets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Documents and toxic documents that hold each two of the buckets, over all rows; bounded by the number of buckets squared."""
    k = len(buckets)
    place = np.full(1 << BITS, -1, np.int64)
    place[buckets] = np.arange(k)
    known = train.sparkSession.sparkContext.broadcast(place)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((2, k, k), np.int64)
        for batch in batches:
            for part in tk.slices(batch, "text"):
                row, bucket = terms(part.column("text"), known.value >= 0)
                toxic = np.asarray(part.column("toxic"), np.int64)
                for s in range(0, part.num_rows, 512):
                    mine = (row >= s) & (row < s + 512)
                    x = np.zeros((min(512, part.num_rows - s), k), np.float32)
                    x[row[mine] - s, known.value[bucket[mine]]] = 1
                    y = toxic[s : s + 512] == 1
                    total[0] += np.rint(x.T @ x).astype(np.int64)
                    total[1] += np.rint(x[y].T @ x[y]).astype(np.int64)
        cuts = np.array_split(np.arange(k), SLOTS)
        yield pa.RecordBatch.from_arrays([pa.array(range(SLOTS), pa.int32()), pa.array([total[:, c].astype(np.int32).tobytes() for c in cuts], pa.binary())], schema=tk.schema_of("slot int, counts binary"))

    def add(key: tuple, tables: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = sum(np.frombuffer(x.as_buffer(), np.int32) for t in tables for x in t.column("counts"))
        yield pa.RecordBatch.from_arrays([pa.array([key[0].as_py()], pa.int32()), pa.array([total.astype(np.int32).tobytes()], pa.binary())], schema=tk.schema_of("slot int, counts binary"))

    out = np.zeros((2, k, k), np.int64)
    cuts = np.array_split(np.arange(k), SLOTS)
    for r in train.coalesce(8).mapInArrow(count, "slot int, counts binary").groupBy("slot").applyInArrow(add, "slot int, counts binary").collect():
        out[:, cuts[r.slot]] = np.frombuffer(r.counts, np.int32).reshape(2, -1, k)
    return out[0], out[1]


def _joint(train: DataFrame, df: np.ndarray, hit: np.ndarray, p: float, n: int, chosen: np.ndarray) -> np.ndarray:
    """Buckets that tell in pairs: their common share departs from what the two shares alone add up to."""
    able = (df >= 8) & (df <= 0.9 * n)
    able[chosen] = False
    rest = np.argsort(-np.where(able, hit, -1), kind="stable")[:PAIR_TERMS]
    rest = rest[able[rest]]
    if not len(rest):
        return rest
    buckets = np.concatenate([rest, chosen[: PAIR_TERMS // 4]])
    both, toxic = pairs(train, buckets)
    logit = np.log((hit[buckets] + p) / (df[buckets] - hit[buckets] + 1 - p))
    expected = 1 / (1 + np.exp(-(logit[:, None] + logit[None, :] - np.log(p / (1 - p)))))
    z = (toxic - both * expected) / np.sqrt(np.maximum(both * expected * (1 - expected), 1e-9))
    z[both < 8] = 0
    np.fill_diagonal(z, 0)
    return buckets[(np.abs(z) >= PAIR_LEAD).any(1)]


def train_machine(train: DataFrame, rank: int = 4, epochs: int = 30, seed: int = 7) -> Machine:
    """Fits on (doc_id, text, toxic); without rows of both labels the score is the base rate (0.05 without any)."""
    n, pos = train.agg(F.count("*"), F.coalesce(F.sum("toxic"), F.lit(0))).first()
    rate = (pos + 0.05) / (n + 1)
    slot = np.full(1 << BITS, -1, np.int64)
    base = Machine(slot, float(np.log(rate / (1 - rate))), np.zeros(0), np.zeros((0, rank)))
    if not 0 < pos < n:
        return base
    df, hit = evidence(train)
    p = pos / n
    z = (hit - df * p) / np.sqrt(np.maximum(df * p * (1 - p), 1e-9))
    z[(df < 3) | (np.abs(z) < LEAD)] = 0
    best = np.argsort(-np.abs(z), kind="stable")[:INPUTS]
    best = best[z[best] != 0]
    best = np.concatenate([best, np.setdiff1d(_joint(train, df, hit, p, n, best), best)])
    if not len(best):
        return base
    slot[best] = np.arange(len(best))
    keep = train.sparkSession.sparkContext.broadcast(slot)

    def inputs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in tk.slices(batch, "text"):
                row, bucket = terms(part.column("text"), keep.value >= 0)
                at = np.searchsorted(row, np.arange(part.num_rows + 1)).astype(np.int32)
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("toxic"), pa.ListArray.from_arrays(at, pa.array(keep.value[bucket]))], schema=tk.schema_of("doc_id long, toxic int, x array<long>"))

    got = train.select("doc_id", "text", F.col("toxic").cast("int")).mapInArrow(inputs, "doc_id long, toxic int, x array<long>").toArrow().sort_by([("doc_id", "ascending")]).combine_chunks()
    y = np.asarray(got.column("toxic"), float)
    lists = got.column("x").combine_chunks()
    owner = np.repeat(np.arange(len(y)), np.asarray(lists.value_lengths(), np.int64))
    index = np.asarray(lists.flatten(), np.int64)
    return _fit(base, owner, index, y, len(best), rank, epochs, seed)


def _fit(base: Machine, owner: np.ndarray, index: np.ndarray, y: np.ndarray, k: int, rank: int, epochs: int, seed: int) -> Machine:
    """Adaptive gradient steps on the logistic loss with ridge penalties."""
    rng = np.random.default_rng(seed)
    w, v, b = np.zeros(k), rng.normal(0, 0.05, (k, rank)), base.bias
    sw, sv, sb = np.full(k, 1e-6), np.full((k, rank), 1e-6), 1e-6
    bounds = np.searchsorted(owner, np.arange(len(y) + 1))
    for epoch in range(epochs):
        order = rng.permutation(len(y))
        for s in range(0, len(y), 256):
            rows = order[s : s + 256]
            x = np.zeros((len(rows), k), np.float32)
            for i, r in enumerate(rows):
                x[i, index[bounds[r] : bounds[r + 1]]] = 1
            xv = x @ v
            f = b + x @ w + ((xv**2).sum(1) - x @ (v**2).sum(1)) / 2
            e = (1 / (1 + np.exp(-np.clip(f, -30, 30))) - y[rows]) / len(rows)
            gw = x.T @ e + 1e-4 * w
            gv = x.T @ (e[:, None] * xv) - v * (x.T @ e)[:, None] + 1e-3 * v
            sw += gw**2
            sv += gv**2
            sb += e.sum() ** 2
            rate = 0.15 if epoch < epochs * 2 // 3 else 0.05
            w -= rate * gw / np.sqrt(sw)
            v -= rate / 4 * gv / np.sqrt(sv)
            b -= rate * e.sum() / np.sqrt(sb)
    return Machine(base.slot, float(b), w, v)


def score(docs: DataFrame, machine: Machine, threshold: float = 0.3) -> DataFrame:
    """(doc_id, score, predicted) of each row; null and empty texts score as a text without terms, repeated rows repeat.

    An empty table gives an empty one. Columns other than doc_id and text are ignored.
    """
    model = docs.sparkSession.sparkContext.broadcast(machine)
    fields = "doc_id long, score double, predicted int"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in tk.slices(batch, "text"):
                s = model.value.scores(part.column("text").fill_null(""))
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(s), pa.array((s >= threshold).astype(np.int32))], schema=tk.schema_of(fields))

    return require(docs, "doc_id", "text").withColumn("doc_id", F.col("doc_id").cast("long")).mapInArrow(run, fields)


def held_out(doc_id) -> F.Column:
    return F.coalesce(F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % 4 == 2, F.lit(False))


def learn(docs: DataFrame, labels: DataFrame, rows: int = TRAIN_ROWS, scratch: Scratch | None = None) -> Machine:
    """A machine from at most about ``rows`` labelled documents that are not held out, by hash of doc_id.

    The chosen labels are few, so they go to the texts, and no text is shuffled. Rows without a label of 0 or 1 are left
    out. A doc_id labelled both ways counts once with each label. Null texts count as empty. Without documents, labels, or
    rows of both labels the machine is the base rate alone.
    """
    scratch = scratch or Scratch(docs.sparkSession, "toxicity")
    marks = require(labels, "doc_id", "toxic").where("toxic in (0, 1) and doc_id is not null").where(~held_out(F.col("doc_id"))).select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic")).distinct()
    n = marks.count()
    chosen = marks.where(F.pmod(F.xxhash64("doc_id", F.lit(13)), F.lit(1 << 30)) < int(min(1.0, rows / max(n, 1)) * (1 << 30)))
    texts = require(docs, "doc_id", "text").select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    return train_machine(scratch.save(texts.join(F.broadcast(chosen), "doc_id"), "train"))


def op3_toxicity_fm(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Toxicity of all documents, learnt from the labels that are not held out; rows as ``score`` defines them."""
    docs, labels = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "labels"))
    return score(docs, learn(docs, labels)).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", "predicted")
