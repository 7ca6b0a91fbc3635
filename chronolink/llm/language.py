"""Language identification with error-correcting output codes.

Each language has a codeword; for each of its bits a linear classifier on hashed byte n-grams predicts which side a
text is on. A text's language is the one whose codeword has the least loss, bits that were learnt better
weighing more; a narrow lead over the second flags the text as ambiguous.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from itertools import product

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import textkit as tk
from .scratch import require
from .toxicity import BREAK, held_out

BITS = 12
TRAIN_ROWS = 4_000  # texts in all, and at most this share of them each language, that the bits are fitted on
MARGIN = 0.2
_PLAIN = np.where(BREAK, 0x20, np.arange(256)).astype(np.uint8)


def codewords(n: int) -> np.ndarray:
    """(n, bits) of -1 and 1: all splits up to five languages, then spread-out random ones."""
    if n <= 1:
        return np.ones((n, 1))
    if n <= 5:
        return np.array([(1, *x) for x in product((1, -1), repeat=n - 1) if -1 in x]).T.astype(float)
    rng, bits = np.random.default_rng(n), 4 * int(np.ceil(np.log2(n))) + 7
    best = max((rng.choice([-1.0, 1.0], (n, bits)) for _ in range(200)), key=lambda c: min((c[i] != c[j]).sum() for i in range(n) for j in range(max(0, i - 20), i)))
    best[0, np.abs(best.sum(0)) == n] *= -1  # a bit that splits nothing
    return best


def grams(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row and bucket of each n-gram of 3 and 4 bytes (blanks for anything but letters), and each row's number of them."""
    data, at = tk.raw(pc.utf8_lower(texts.cast(pa.large_string())))
    n = len(at) - 1
    if len(data) < 4:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(n, np.int64)
    x = _PLAIN[data].astype(np.int64)
    doc = np.repeat(np.arange(n), np.diff(at))
    three = (x[:-2] * 0x9E3779B1 + x[1:-1] * 0x85EBCA77 + x[2:] * 0xC2B2AE3D) & 0xFFFFFFFF
    ok3 = (doc[2:] == doc[:-2]) & ((x[:-2] != 32) | (x[1:-1] != 32)) & ((x[1:-1] != 32) | (x[2:] != 32))
    four = (three[:-1] * 0x27D4EB2F + x[3:] * 0x165667B1) & 0xFFFFFFFF
    ok4 = ok3[:-1] & (doc[3:] == doc[:-3]) & ok3[1:]
    fold = lambda h: (h ^ h >> 15) * 0x2C1B3C6D >> 13 & ((1 << BITS) - 1)
    row = np.concatenate([doc[2:][ok3], doc[3:][ok4]])
    return row, np.concatenate([fold(three[ok3]), fold(four[ok4])]), np.bincount(row, minlength=n)


@dataclass
class Decoder:
    languages: list[str]
    code: np.ndarray
    weight: np.ndarray  # (buckets, bits)
    bias: np.ndarray
    trust: np.ndarray

    def predict(self, texts: pa.Array) -> tuple[list[str], np.ndarray, np.ndarray]:
        row, bucket, n = grams(texts)
        margin = np.stack([np.bincount(row, self.weight[bucket, k], minlength=len(n))[: len(n)] for k in range(len(self.bias))], 1) / np.maximum(n, 1)[:, None] + self.bias
        loss = np.logaddexp(0, -margin[:, None, :] * self.code[None]) @ self.trust
        p = np.exp(-(loss - loss.min(1, keepdims=True)))
        p /= p.sum(1, keepdims=True)
        best = p.argmax(1)
        top = np.sort(p, 1)
        lead = top[:, -1] - (top[:, -2] if p.shape[1] > 1 else 0)
        letter = np.asarray(pc.match_substring_regex(texts, r"\pL"))
        return [self.languages[b] if ok else "und" for b, ok in zip(best, letter, strict=True)], np.where(letter, top[:, -1], 0.0), (lead < MARGIN) & letter


def train_decoder(train: DataFrame, rows: int = TRAIN_ROWS, seed: int = 11) -> Decoder | None:
    """Fits on (doc_id, text, lang); None without rows."""
    counts = {r.lang: r["count"] for r in train.groupBy("lang").count().orderBy("lang").collect()}
    if not counts:
        return None
    each = max(1, rows // len(counts))
    share = F.lit(0)
    for lang, n in counts.items():
        share = F.when(F.col("lang") == lang, int(min(1.0, each / n) * (1 << 30))).otherwise(share)
    sample = train.where(F.pmod(F.xxhash64("doc_id", F.lit(seed)), F.lit(1 << 30)) < share)

    def inputs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in tk.slices(batch, "text"):
                row, bucket, n = grams(part.column("text"))
                x = np.bincount(row << BITS | bucket, minlength=part.num_rows << BITS).reshape(part.num_rows, -1)
                x = (x / np.maximum(n, 1)[:, None]).astype(np.float32)
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("lang"), pa.array([r.tobytes() for r in x], pa.binary())], schema=tk.schema_of("doc_id long, lang string, x binary"))

    got = sample.select("doc_id", "text", "lang").mapInArrow(inputs, "doc_id long, lang string, x binary").toArrow().sort_by([("doc_id", "ascending")])
    langs = sorted(set(got.column("lang").to_pylist()))
    if not langs:
        return None
    y = np.array([langs.index(x) for x in got.column("lang").to_pylist()])
    x = np.stack([np.frombuffer(r.as_buffer(), np.float32) for r in got.column("x")])
    code = codewords(len(langs))
    target = code[y]
    scale = 1 / np.maximum(x.std(0), 1e-5)
    x = (x - x.mean(0)) * scale
    mean = np.stack([np.frombuffer(r.as_buffer(), np.float32) for r in got.column("x")]).mean(0)
    share = np.array([1 / (y == k).sum() for k in range(len(langs))])[y]
    share /= share.sum()
    w, b, mw, mb = np.zeros((x.shape[1], code.shape[1])), np.zeros(code.shape[1]), 0.0, 0.0
    for _ in range(80):  # accelerated descent on the logistic loss, each language with the same weight
        e = -target / (1 + np.exp(np.clip(target * (x @ w + b), -30, 30))) * share[:, None]
        mw, mb = 0.9 * mw - 0.02 * (x.T @ e + 1e-3 * w), 0.9 * mb - 0.02 * e.sum(0)
        w, b = w + mw, b + mb
    right = ((np.sign(x @ w + b) == target) * share[:, None]).sum(0)
    trust = np.log(np.clip(right, 0.55, 0.999) / (1 - np.clip(right, 0.55, 0.999)))
    weight = w * scale[:, None]
    return Decoder(langs, code, weight, b - mean @ weight, trust / trust.sum() * 4)


def identify(docs: DataFrame, decoder: Decoder | None) -> DataFrame:
    """doc_id, lang_pred, score (0 to 1; 0 for und), ambiguous. Null texts and texts without a letter are und.

    Without a decoder (no training rows) every text is und.
    """
    model = docs.sparkSession.sparkContext.broadcast(decoder)
    fields = "doc_id long, lang_pred string, score double, ambiguous boolean"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in tk.slices(batch, "text"):
                n = part.num_rows
                lang, s, unsure = model.value.predict(part.column("text").fill_null("")) if model.value else (["und"] * n, [0.0] * n, [False] * n)
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(lang), pa.array(s, pa.float64()), pa.array(unsure, pa.bool_())], schema=tk.schema_of(fields))

    return require(docs, "doc_id", "text").withColumn("doc_id", F.col("doc_id").cast("long")).mapInArrow(run, fields)


def op4_language_ecoc(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    train = require(docs, "doc_id", "text", "lang").where("lang is not null").where(~held_out(F.col("doc_id")))
    decoder = train_decoder(train.select(F.col("doc_id").cast("long"), F.coalesce("text", F.lit("")).alias("text"), "lang"))
    return identify(docs, decoder).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score", "ambiguous")
