"""Operator 10: media columns of AVI files with motion-JPEG frames.

A file is a RIFF tree: stream headers, the frames as chunks of the ``movi`` list,
and an index of their places and lengths.  Frames are intra-coded, here by
lossless JPEG, so each decodes alone and the samples return exactly.  Shots are
found from histogram differences of successive frames against the mean of their
neighbourhood, which adapts the threshold to the motion around; each shot is a
clip row with its times.

A payload becomes samples of 24 by 24 pictures: 576 bytes a frame, the last one
filled up with bytes 255, one frame at least.

Defined cases: a null or empty text is one frame of fill bytes; equal texts give
equal files; whole texts are stored, of any length; repeated rows each get their
row; an empty table gives an empty result; other columns are not read.  A null
media value gives no clip rows.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from . import lossless_jpeg
from .common import documents, map_texts

SIDE = 24
UNIT = SIDE * SIDE
#: Microseconds a frame.
FRAME_US = 40_000
#: Histogram bins, neighbours on either side for the local mean, and least difference of a cut (of 2 * UNIT).
BINS, AROUND, LEAST = 16, 8, 160
_INDEXED, _KEY = 0x10, 0x10


def _chunk(name: bytes, data: bytes) -> bytes:
    return name + struct.pack("<I", len(data)) + data + b"\0" * (len(data) & 1)


def write_avi(frames: list[bytes], side: int = SIDE, frame_us: int = FRAME_US) -> bytes:
    """An AVI file of motion-JPEG frames with its index."""
    sizes = np.array([len(f) for f in frames], np.int64)
    padded = sizes + (sizes & 1)
    largest = int(sizes.max())
    avih = struct.pack("<14I", frame_us, largest * 1_000_000 // frame_us, 0, _INDEXED, len(frames), 0, 1, largest, side, side, 0, 0, 0, 0)
    strh = struct.pack("<4s4sIHHIIIIIIII4H", b"vids", b"MJPG", 0, 0, 0, 0, frame_us, 1_000_000, 0, len(frames), largest, 0xFFFFFFFF, 0, 0, 0, side, side)
    strf = struct.pack("<IiiHH4sIiiII", 40, side, side, 1, 8, b"MJPG", side * side, 0, 0, 0, 0)
    heads = b"hdrl" + _chunk(b"avih", avih) + _chunk(b"LIST", b"strl" + _chunk(b"strh", strh) + _chunk(b"strf", strf))
    parts = [b"movi"]
    for frame, size in zip(frames, sizes.tolist(), strict=True):
        parts += (b"00dc", size.to_bytes(4, "little"), frame)
        if size & 1:
            parts.append(b"\0")
    index = np.zeros((len(frames), 4), "<u4")
    index[:, 0], index[:, 1], index[:, 3] = int.from_bytes(b"00dc", "little"), _KEY, sizes
    index[1:, 2] = np.cumsum(padded + 8)[:-1]
    index[:, 2] += 4
    body = b"AVI " + _chunk(b"LIST", heads) + _chunk(b"LIST", b"".join(parts)) + _chunk(b"idx1", index.tobytes())
    return b"RIFF" + struct.pack("<I", len(body)) + body


def read_avi(data: bytes) -> tuple[list[bytes], int]:
    """Frames, by the index, and microseconds a frame."""
    if data[:4] != b"RIFF" or data[8:12] != b"AVI ":
        raise ValueError("not an AVI file")
    at, end, movi, index, frame_us = 12, 8 + int.from_bytes(data[4:8], "little"), -1, None, FRAME_US
    while at + 8 <= min(end, len(data)):
        name, size = data[at : at + 4], int.from_bytes(data[at + 4 : at + 8], "little")
        if name == b"LIST" and data[at + 8 : at + 12] == b"movi":
            movi = at + 8
        elif name == b"LIST" and data[at + 8 : at + 12] == b"hdrl":
            frame_us = int.from_bytes(data[at + 20 : at + 24], "little")
        elif name == b"idx1":
            index = np.frombuffer(data, "<u4", size // 4, at + 8).reshape(-1, 4)
        at += 8 + size + (size & 1)
    if movi < 0 or index is None:
        raise ValueError("an AVI file needs a movi list and an index")
    video = index[(index[:, 0] >> 16) == int.from_bytes(b"dc", "little")]
    starts = movi + 8 + video[:, 2].astype(np.int64)
    if len(video) and data[starts[0] - 8 : starts[0] - 4] != video[0, 0].tobytes():
        starts -= movi  # some writers count from the start of the file
    return [data[s : s + n] for s, n in zip(starts.tolist(), video[:, 3].tolist(), strict=True)], frame_us


def shots(samples: np.ndarray) -> list[tuple[int, int]]:
    """First and last frame of each shot."""
    n = len(samples)
    if n < 2:
        return [(0, n - 1)] if n else []
    bins = (samples.reshape(n, -1) >> 4).astype(np.int64) + np.arange(n)[:, None] * BINS
    histograms = np.bincount(bins.ravel(), minlength=n * BINS).reshape(n, BINS)
    d = np.abs(np.diff(histograms, axis=0)).sum(axis=1)
    total = np.concatenate([[0], np.cumsum(d)])
    i = np.arange(n - 1)
    low, high = np.maximum(0, i - AROUND), np.minimum(n - 1, i + AROUND + 1)
    count, around = high - low - 1, total[high] - total[low] - d
    cuts = np.flatnonzero((d >= LEAST) & (2 * d * np.maximum(count, 1) > 3 * around)) + 1
    bounds = [0, *cuts.tolist(), n]
    return [(a, b - 1) for a, b in zip(bounds, bounds[1:], strict=False)]


def pad(text: str) -> tuple[bytes, int]:
    """A text's bytes filled up to a positive multiple of a frame, and their number before that."""
    data = text.encode()
    full = max(1, -(-len(data) // UNIT)) * UNIT
    return data + b"\xff" * (full - len(data)), len(data)


def store(texts: list[str]) -> list[tuple[bytes, int]]:
    """The AVI file and unpadded length of each text."""
    padded = [pad(t) for t in texts]
    frames = lossless_jpeg.encode(np.frombuffer(b"".join(p for p, _ in padded), np.uint8).reshape(-1, SIDE, SIDE))
    out, at = [], 0
    for payload, n in padded:
        k = len(payload) // UNIT
        out.append((write_avi(frames[at : at + k]), n))
        at += k
    return out


def encode_texts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(id, media, n_bytes)``: each text as an AVI file."""
    return map_texts(docs, "media binary, n_bytes long", lambda t: [list(x) for x in zip(*store(t), strict=True)], id_col, text_col)


def clips(media: DataFrame, id_col: str = "doc_id", media_col: str = "media") -> DataFrame:
    """One row a shot: ``clip_no, first_frame, last_frame, start_ms, end_ms, mean_level``."""
    kind = media.schema[id_col].dataType.simpleString()
    fields = "clip_no int, first_frame int, last_frame int, start_ms long, end_ms long, mean_level double"

    def run(batches):
        for batch in batches:
            rows = []
            for key, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if data is None:
                    continue
                frames, us = read_avi(data)
                x = lossless_jpeg.decode(frames) if frames else np.zeros((0, SIDE, SIDE), np.uint8)
                rows += [
                    (key, i, a, b, a * us // 1000, (b + 1) * us // 1000, float(x[a : b + 1].mean()))
                    for i, (a, b) in enumerate(shots(x))
                ]
            columns = list(zip(*rows, strict=True)) or [()] * 7
            kinds = [batch.schema.field(0).type, *[pa.int32()] * 3, *[pa.int64()] * 2, pa.float64()]
            names = [id_col, *[f.split()[0] for f in fields.split(", ")]]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names=names)

    return media.select(id_col, media_col).mapInArrow(run, f"`{id_col}` {kind}, {fields}")


def digest(texts: list[str]) -> list[list]:
    """Columns of the digest: every value but the length is taken from the stored bytes, read back."""
    files = store(texts)
    read = [read_avi(data)[0] for data, _ in files]
    samples = lossless_jpeg.decode([f for frames in read for f in frames])
    rows, at = [], 0
    for (data, n), frames in zip(files, read, strict=True):
        x = samples[at : at + len(frames)]
        at += len(frames)
        payload = x.tobytes()
        feature = ";".join(f"{a}-{b}" for a, b in shots(x))
        rows.append((n, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]), len(data), hashlib.sha256(data).hexdigest(), feature))
    return [list(c) for c in zip(*rows, strict=True)]


def media_digest(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Store every text, read it back, and return lengths, digests and the shots as ``first-last;...``."""
    fields = "n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"

    def kernel(texts: list[str]) -> list:
        parts = [digest(texts[a:b]) for a, b in _groups(texts)]
        return [[v for p in parts for v in p[i]] for i in range(7)]

    return map_texts(docs, fields, kernel, id_col, text_col)


def _groups(texts: list[str], limit: int = 2 << 20):
    """Runs of texts of about ``limit`` characters, so that a worker's arrays stay small."""
    start = held = 0
    for i, t in enumerate(texts):
        held += len(t) + UNIT
        if held >= limit or i == len(texts) - 1:
            yield start, i + 1
            start, held = i + 1, 0


def op10_avi_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media_digest(documents(spark, sf_dir))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {"op10_avi_media": op10_avi_media}
ORACLE_SQL: dict[str, str] = {}
