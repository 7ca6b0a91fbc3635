"""Vectorised text work on Arrow buffers: slices of bounded size, words, rolling hashes.

Everything here is a function of the bytes alone, so every task on every machine agrees.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

U = np.uint64
_M = U(0x9E3779B97F4A7C15)
_INV = U(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
_POW: dict[str, np.ndarray] = {}

#: White space of the word contracts: the space and the bytes 9 to 13.
SEPARATOR = np.zeros(256, bool)
SEPARATOR[[0x20, *range(0x09, 0x0E)]] = True
#: A-Z to a-z, other bytes as they are.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[ord("A") : ord("Z") + 1] += 32


def slices(batch: pa.RecordBatch, column: str, limit: int = 1 << 20) -> Iterator[pa.RecordBatch]:
    """Parts of a batch whose text holds about ``limit`` bytes; a longer text is a part of its own."""
    size = np.asarray(pc.fill_null(pc.binary_length(batch.column(column)), 0), dtype=np.int64)
    start = 0
    while start < len(size):
        total = np.cumsum(size[start:])
        n = max(1, int(np.searchsorted(total, limit, "right")))
        yield batch.slice(start, n)
        start += n


def raw(array: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The UTF-8 bytes of all texts in a row, and where each begins (and the last ends); null is empty."""
    if isinstance(array, pa.ChunkedArray):
        array = array.combine_chunks()
    array = pc.fill_null(array.cast(pa.large_string()) if not pa.types.is_large_string(array.type) else array, "")
    n = len(array)
    if not n:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = array.buffers()
    at = np.frombuffer(offsets, np.int64)[array.offset : array.offset + n + 1]
    all_bytes = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return all_bytes[at[0] : at[-1]], at - at[0]


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers 0..n of the hash's multiplier and of its inverse modulo 2**64."""
    if len(_POW.get("m", ())) <= n:
        size = max(n + 1, 1 << 21)
        for name, base in (("m", _M), ("i", _INV)):
            p = np.full(size, base, U)
            p[0] = 1
            _POW[name] = np.multiply.accumulate(p)
    return _POW["m"], _POW["i"]


def mix(h: np.ndarray) -> np.ndarray:
    """A bijection of 64 bits that spreads every bit."""
    h = h ^ (h >> U(30))
    h = h * U(0xBF58476D1CE4E5B9)
    h ^= h >> U(27)
    h *= U(0x94D049BB133111EB)
    h ^= h >> U(31)
    return h


def prefix(data: np.ndarray) -> np.ndarray:
    """Weighted running sums, from which any substring's hash is a difference."""
    m, _ = powers(len(data) + 1)
    out = np.zeros(len(data) + 1, U)
    np.cumsum((data.astype(U) + U(1)) * m[: len(data)], out=out[1:])
    return out


def spans_hash(sums: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hashes of the substrings [start, end)."""
    _, inv = powers(len(sums))
    return mix((sums[end] - sums[start]) * inv[start] + (end - start).astype(U) * U(0xD6E8FEB86659FD93))


def words(data: np.ndarray, at: np.ndarray, separator: np.ndarray = SEPARATOR, alone: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end of each word, and the number of words before each text's first (and after the last).

    ``alone`` has the places of three-byte characters that are a word each.
    """
    if not len(data):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(at), np.int64)
    inside = ~separator[data]
    first = inside.copy()
    first[1:] &= ~inside[:-1]
    last = inside.copy()
    last[:-1] &= ~inside[1:]
    edge = at[(at > 0) & (at < len(data))]
    first[edge] |= inside[edge]
    last[edge - 1] |= inside[edge - 1]
    if alone is not None and len(alone):
        first[alone] = last[alone + 2] = True
        before, after = alone[alone > 0], alone[alone + 3 < len(data)]
        last[before - 1] |= inside[before - 1]
        first[after + 3] |= inside[after + 3]
    start, end = np.flatnonzero(first), np.flatnonzero(last) + 1
    return start, end, np.searchsorted(start, at)


def word_hashes(data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hash of every lower-cased word, and the texts' bounds among them."""
    low = LOWER[data]
    start, end, first = words(low, at)
    return spans_hash(prefix(low), start, end), first


def shingles(data: np.ndarray, at: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all runs of ``width`` words, texts with fewer words giving one of all; and the texts' bounds."""
    h, first = word_hashes(data, at)
    n = np.diff(first)
    count = np.where(n >= width, n - width + 1, np.minimum(n, 1))
    bounds = np.concatenate([[0], np.cumsum(count)])
    doc = np.repeat(np.arange(len(n)), count)
    begin = first[:-1][doc] + np.arange(bounds[-1]) - bounds[:-1][doc]
    length = np.minimum(n[doc], width)
    out = length.astype(U) * U(0xA0761D6478BD642F)
    padded = np.concatenate([h, np.zeros(width, U)])
    for k in range(width):
        out = out * U(0xE7037ED1A0B428DB) + np.where(k < length, padded[begin + k], U(0))
    return mix(out), bounds


def schema_of(spec: str) -> pa.Schema:
    """An Arrow schema from "name type, name type"; the types are the few that the operators return."""
    kinds = {"long": pa.int64(), "int": pa.int32(), "double": pa.float64(), "string": pa.string(), "binary": pa.binary(), "boolean": pa.bool_(), "array<long>": pa.list_(pa.int64()), "array<int>": pa.list_(pa.int32()), "array<string>": pa.list_(pa.string())}
    return pa.schema([(x.split()[0], kinds[x.split()[1]]) for x in spec.split(", ")])
