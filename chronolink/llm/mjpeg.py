"""AVI motion-JPEG as a column: payloads in and out of intra frames without loss, shots, timed clips.

Frames are 24 x 24 grey images of 8-bit samples in the lossless process of JPEG (predictor 1), each with its own Huffman
table, in a RIFF file with an index. Reading follows that index and the frames' own tables. Frames of
one slice are decoded in step: the k-th symbol of all of them at once.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import textkit as tk
from .scratch import require

SIDE = 24
SAMPLES = SIDE * SIDE
FPS = 25
# Code length of each difference category 0..8, for text; the codes follow from the lengths.
LENGTHS = {5: 2, 4: 2, 3: 3, 6: 3, 2: 4, 7: 4, 1: 5, 0: 5, 8: 6}


def _codes(lengths: dict[int, int]) -> dict[int, int]:
    """Canonical codes: by length, within a length in the given order."""
    code, last, out = 0, 0, {}
    for symbol, n in sorted(lengths.items(), key=lambda x: x[1]):
        code <<= n - last
        out[symbol], last = code, n
        code += 1
    return out


def _head() -> bytes:
    by_length = [[s for s, n in LENGTHS.items() if n == k] for k in range(1, 17)]
    table = bytes(map(len, by_length)) + bytes(s for x in by_length for s in x)
    dht = b"\xff\xc4" + struct.pack(">HB", 3 + len(table), 0) + table
    sof = b"\xff\xc3" + struct.pack(">HBHHBBBB", 11, 8, SIDE, SIDE, 1, 1, 0x11, 0)
    sos = b"\xff\xda" + struct.pack(">HBBBBBB", 8, 1, 1, 0, 1, 0, 0)
    return b"\xff\xd8" + dht + sof + sos


HEAD = _head()


def _symbol_tables() -> tuple[np.ndarray, np.ndarray]:
    """Bits and their number for each difference -255..255."""
    codes, bits, size = _codes(LENGTHS), np.zeros(511, np.int64), np.zeros(511, np.int64)
    for d in range(-255, 256):
        c = abs(d).bit_length()
        bits[d + 255] = codes[c] << c | (d if d >= 0 else d + (1 << c) - 1)
        size[d + 255] = LENGTHS[c] + c
    return bits, size


BITS, SIZE = _symbol_tables()


def _lookup(lengths: dict[int, int]) -> np.ndarray:
    """For each 16 bits that may come next: difference * 32 + bits used."""
    out = np.zeros(1 << 16, np.int64)
    for c, code in _codes(lengths).items():
        n = lengths[c]
        extra = np.arange(1 << c)
        diff = np.where(extra >> max(c - 1, 0) == 1, extra, extra - (1 << c) + 1) if c else extra
        room = 16 - n - c
        if room < 0:
            raise ValueError("a symbol of over 16 bits")
        begin = (code << c | extra) << room
        for b, d in zip(begin.tolist(), diff.tolist(), strict=True):
            out[b : b + (1 << room)] = d * 32 + n + c
    return out


_LOOKUPS: dict[bytes, tuple[int, np.ndarray]] = {}


def _parse_head(frame: memoryview) -> tuple[int, np.ndarray]:
    """Length of the frame's headers and the symbol lookup of its table; headers seen before are known."""
    for head, known in _LOOKUPS.items():
        if frame[: len(head)] == head:
            return known
    at, lengths = 2, None
    if bytes(frame[:2]) != b"\xff\xd8":
        raise ValueError("no JPEG frame")
    while True:
        marker, size = struct.unpack_from(">HH", frame, at)
        body = frame[at + 4 : at + 2 + size]
        at += 2 + size
        if marker == 0xFFC4:
            counts, symbols = body[1:17], list(body[17:])
            lengths = {}
            for n, k in enumerate(counts, 1):
                lengths |= {s: n for s in symbols[:k]}
                symbols = symbols[k:]
        elif marker == 0xFFC3:
            if struct.unpack_from(">BHHB", body) != (8, SIDE, SIDE, 1):
                raise ValueError("not a grey frame of the size that this column holds")
        elif marker == 0xFFDA:
            if body[3] != 1:
                raise ValueError("predictor 1 is the one that is read")
            _LOOKUPS[bytes(frame[:at])] = out = (at, _lookup(lengths))
            return out


def encode_frames(samples: np.ndarray) -> list[bytes]:
    """JPEG frames of (n, SAMPLES) bytes."""
    x = samples.reshape(-1, SIDE, SIDE).astype(np.int64)
    d = np.empty_like(x)
    d[:, :, 1:] = x[:, :, 1:] - x[:, :, :-1]
    d[:, 1:, 0] = x[:, 1:, 0] - x[:, :-1, 0]
    d[:, 0, 0] = x[:, 0, 0] - 128
    d = d.reshape(len(x), -1) + 255
    size = SIZE[d]
    ends = np.cumsum(size, axis=1)
    n_bytes = (ends[:, -1] + 7) // 8
    base = np.append(0, np.cumsum(n_bytes))
    pos = (ends - size + base[:-1, None] * 8).ravel()
    size = size.ravel()
    word = BITS[d].ravel() << (24 - size - (pos & 7))
    at = pos >> 3
    out = np.zeros(base[-1] + 3)
    for k, shift in enumerate((16, 8, 0)):
        out += np.bincount(at + k, (word >> shift) & 255, minlength=len(out))
    out = out[: base[-1]].astype(np.uint8)
    fill = (-ends[:, -1]) % 8
    out[base[1:] - 1] |= ((1 << fill) - 1).astype(np.uint8)
    twice = out == 255
    stuffed = np.repeat(out, 1 + twice)
    stuffed[np.flatnonzero(twice) + np.cumsum(twice)[twice]] = 0
    cut = base + np.append(0, np.cumsum(twice))[base]
    data = stuffed.tobytes()
    return [HEAD + data[a:b] + b"\xff\xd9" for a, b in zip(cut[:-1], cut[1:], strict=True)]


def decode_frames(frames: list[memoryview]) -> np.ndarray:
    """(n, SAMPLES) bytes of frames that may have different tables."""
    out = np.empty((len(frames), SAMPLES), np.uint8)
    heads = [_parse_head(f) for f in frames]
    for table in {id(t): t for _, t in heads}.values():
        which = [i for i, (_, t) in enumerate(heads) if t is table]
        parts = [frames[i][heads[i][0] : -2] for i in which]
        size = np.array([len(p) for p in parts])
        data = np.frombuffer(b"".join(parts), np.uint8)
        start = np.append(0, np.cumsum(size))
        stuffing = np.zeros(len(data), bool)
        stuffing[1:] = (data[1:] == 0) & (data[:-1] == 255)
        pos = (start - np.append(0, np.cumsum(stuffing))[start])[:-1] * 8
        clean = np.concatenate([data[~stuffing], np.zeros(4, np.uint8)]).astype(np.int64)
        words = clean[:-3] << 24 | clean[1:-2] << 16 | clean[2:-1] << 8 | clean[3:]
        words = np.append(words, [0] * 4)
        d = np.empty((SAMPLES, len(which)), np.int64)
        for k in range(SAMPLES):
            got = table[(words[pos >> 3] >> (16 - (pos & 7))) & 0xFFFF]
            d[k] = got >> 5
            pos = pos + (got & 31)
        x = d.T.reshape(-1, SIDE, SIDE).copy()
        x[:, 0, 0] += 128
        x[:, :, 0] = np.cumsum(x[:, :, 0], axis=1)
        out[which] = (np.cumsum(x, axis=2) & 255).reshape(len(which), -1).astype(np.uint8)
    return out


def write_avi(frames: list[bytes]) -> bytes:
    """A RIFF AVI file with one video stream and an index."""
    n, most = len(frames), max(map(len, frames))
    chunk = lambda tag, body: tag + struct.pack("<I", len(body)) + body + b"\0" * (len(body) % 2)
    movi, index, at = [], [], 4
    for f in frames:
        index.append(struct.pack("<4sIII", b"00dc", 0x10, at, len(f)))
        movi.append(chunk(b"00dc", f))
        at += len(movi[-1])
    main = struct.pack("<14I", 1_000_000 // FPS, most * FPS, 0, 0x10, n, 0, 1, most, SIDE, SIDE, 0, 0, 0, 0)
    stream = struct.pack("<4s4sIHHIIIIIIII4H", b"vids", b"MJPG", 0, 0, 0, 0, 1, FPS, 0, n, most, 0xFFFFFFFF, 0, 0, 0, SIDE, SIDE)
    kind = struct.pack("<IiiHH4sIiiII", 40, SIDE, SIDE, 1, 8, b"MJPG", SAMPLES, 0, 0, 0, 0)
    strl = chunk(b"LIST", b"strl" + chunk(b"strh", stream) + chunk(b"strf", kind))
    hdrl = chunk(b"LIST", b"hdrl" + chunk(b"avih", main) + strl)
    return chunk(b"RIFF", b"AVI " + hdrl + chunk(b"LIST", b"movi" + b"".join(movi)) + chunk(b"idx1", b"".join(index)))


def frames_of(media: bytes) -> list[memoryview]:
    """The intra frames that the index of an AVI file lists, in order."""
    if media[:4] != b"RIFF" or media[8:12] != b"AVI ":
        raise ValueError("no AVI file")
    at, movi, index, view = 12, None, None, memoryview(media)
    while at + 8 <= len(media):
        tag, size = struct.unpack_from("<4sI", media, at)
        if tag == b"LIST" and media[at + 8 : at + 12] == b"movi":
            movi = at + 8
        elif tag == b"idx1":
            index = np.frombuffer(media, np.dtype([("id", "S4"), ("flags", "<u4"), ("at", "<u4"), ("size", "<u4")]), size // 16, at + 8)
        at += 8 + size + size % 2
    if movi is None or index is None:
        raise ValueError("no movie list or no index")
    return [view[movi + a + 8 : movi + a + 8 + n] for a, n in zip(index["at"].tolist(), index["size"].tolist(), strict=True)]


def shots(samples: np.ndarray, window: int = 8, factor: float = 3.0, floor: float = 0.12) -> list[int]:
    """First frames of the shots: where the histogram changes more than usual around that place."""
    n = len(samples)
    if n < 2:
        return [0] if n else []
    h = np.bincount((np.arange(n)[:, None] * 32 + (samples >> 3)).ravel(), minlength=32 * n).reshape(n, 32)
    change = np.abs(np.diff(h, axis=0)).sum(1) / (2 * SAMPLES)
    pad = np.pad(change, window, mode="edge")
    near = np.lib.stride_tricks.sliding_window_view(pad, 2 * window + 1)
    usual = np.median(near, axis=1)
    spread = np.median(np.abs(near - usual[:, None]), axis=1)
    return [0, *(np.flatnonzero(change > np.maximum(usual + factor * 1.4826 * spread, floor)) + 1).tolist()]


OUT = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, n_shots long, cuts array<long>, media binary"


def as_media(docs: DataFrame, keep_media: bool = True) -> DataFrame:
    """Stores each text as an AVI motion-JPEG file, reads it back and describes it.

    The payload is the text's UTF-8 bytes, followed by bytes 255 up to a positive multiple of 576 (null: as empty).
    A payload read back that differs is an error, not a row. Long texts are many frames of one file. Equal texts give
    equal values; repeated rows give repeated rows. Columns other than doc_id and text are ignored.

    Returns the digests, ``cuts`` (first frame of each shot) and the file itself (null unless ``keep_media``).
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = tk.schema_of(OUT)
        for batch in batches:
            for part in tk.slices(batch, "text"):
                data, at = tk.raw(part.column("text"))
                n = np.diff(at)
                padded = np.maximum(-(-n // SAMPLES), 1) * SAMPLES
                begin = np.append(0, np.cumsum(padded))
                samples = np.full(begin[-1], 255, np.uint8)
                samples[np.arange(len(data)) + np.repeat(begin[:-1] - at[:-1], n)] = data
                count = (begin // SAMPLES).tolist()
                frames = encode_frames(samples.reshape(-1, SAMPLES))
                files = [write_avi(frames[a:b]) for a, b in zip(count[:-1], count[1:], strict=True)]
                back = decode_frames([f for x in files for f in frames_of(x)])
                rows = [back[a:b] for a, b in zip(count[:-1], count[1:], strict=True)]
                if not np.array_equal(back.ravel(), samples):
                    raise ValueError("the stored samples differ from the payload")
                cuts = [shots(r) for r in rows]
                feature = [f"frames={len(r)};shots={len(c)};mean={r.mean():.3f};spread={r.std():.3f}" for r, c in zip(rows, cuts, strict=True)]
                payloads = [r.tobytes() for r in rows]
                cols = [part.column("doc_id"), pa.array(n), pa.array(padded), pa.array([hashlib.sha256(p).hexdigest() for p in payloads]), pa.array([zlib.crc32(p[-32:]) for p in payloads], pa.int64()), pa.array([len(x) for x in files], pa.int64()), pa.array([hashlib.sha256(x).hexdigest() for x in files]), pa.array(feature), pa.array([len(c) for c in cuts], pa.int64()), pa.array(cuts, pa.list_(pa.int64())), pa.array(files if keep_media else [None] * len(files), pa.binary())]
                yield pa.RecordBatch.from_arrays(cols, schema=schema)

    return require(docs, "doc_id", "text").withColumn("doc_id", F.col("doc_id").cast("long")).mapInArrow(run, OUT)


def clips(media: DataFrame) -> DataFrame:
    """Timed clip rows (doc_id, clip, first_frame, n_frames, start_s, end_s) from a column ``media`` of AVI files."""
    fields = "doc_id long, clip long, first_frame long, n_frames long, start_s double, end_s double"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for doc, x in zip(batch.column("doc_id").to_pylist(), batch.column("media"), strict=True):
                if not x.is_valid:
                    continue
                samples = decode_frames(frames_of(x.as_buffer().to_pybytes()))
                cut = [*shots(samples), len(samples)]
                rows += [(doc, k, a, b - a, a / FPS, b / FPS) for k, (a, b) in enumerate(zip(cut[:-1], cut[1:], strict=True))]
            cols = list(zip(*rows, strict=True)) or [[]] * 6
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, tk.schema_of(fields), strict=True)], schema=tk.schema_of(fields))

    return require(media, "doc_id", "media").mapInArrow(run, fields)


def op2_avi_mjpeg(spark: SparkSession, sf_dir: str) -> DataFrame:
    return as_media(spark.read.parquet(f"{sf_dir}/documents.parquet"), keep_media=False).drop("media", "cuts")
