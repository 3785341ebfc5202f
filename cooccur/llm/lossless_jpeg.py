"""Lossless (predictive, Huffman-coded) JPEG frames of 8-bit samples, many frames at a time.

Every frame is a picture of one component coded by process 14 of the public JPEG
standard: each sample's difference from its left neighbour (from the sample above
in the first column, from 128 at the start) is stored as a Huffman-coded size
followed by that many bits.  All frames of a block are decoded in lockstep, one
sample of each frame a step, so the work is array work and memory is bounded by
the block.
"""

from __future__ import annotations

import struct

import numpy as np

#: Frames coded or decoded at a time.
BLOCK = 2048
#: Huffman code length of each difference size 0..8; short for sizes usual between letters and spaces.
LENGTHS = (4, 5, 4, 3, 3, 3, 3, 2, 6)


def canonical(lengths: dict[int, int]) -> dict[int, tuple[int, int]]:
    """Size to (code, length) by the standard's rule: codes count up in order of length, then value."""
    code = last = 0
    out = {}
    for value, length in sorted(lengths.items(), key=lambda x: (x[1], x[0])):
        code <<= length - last
        out[value] = code, length
        code, last = code + 1, length
    return out


def header(width: int, height: int, lengths: tuple[int, ...] = LENGTHS) -> bytes:
    """SOI, SOF3, DHT and SOS of a one-component lossless frame, predictor 1."""
    order = sorted(range(len(lengths)), key=lambda v: (lengths[v], v))
    counts = bytes(sum(x == n for x in lengths) for n in range(1, 17))
    sof = struct.pack(">BHHBBBB", 8, height, width, 1, 1, 0x11, 0)
    dht = b"\x00" + counts + bytes(order)
    sos = bytes([1, 1, 0, 1, 0, 0])
    segments = ((0xC3, sof), (0xC4, dht), (0xDA, sos))
    return b"\xff\xd8" + b"".join(b"\xff" + bytes([m]) + struct.pack(">H", len(s) + 2) + s for m, s in segments)


def parse(frame: bytes) -> tuple[int, int, dict[int, int], int]:
    """Width, height, code lengths and the place of the entropy-coded bytes."""
    if frame[:2] != b"\xff\xd8":
        raise ValueError("not a JPEG frame")
    at, size, lengths = 2, None, {}
    while True:
        marker, length = frame[at + 1], struct.unpack_from(">H", frame, at + 2)[0]
        body = frame[at + 4 : at + 2 + length]
        at += 2 + length
        if marker == 0xC3:
            precision, height, width, parts = struct.unpack_from(">BHHB", body)
            if precision != 8 or parts != 1:
                raise ValueError("frames of one 8-bit component are supported")
            size = width, height
        elif marker == 0xC4:
            sizes = [n for n, c in enumerate(body[1:17], 1) for _ in range(c)]
            lengths = dict(zip(body[17:], sizes, strict=False))
        elif marker == 0xDA:
            if size is None or body[3] != 1 or body[5] & 15:
                raise ValueError("lossless frames with predictor 1 and no point transform are supported")
            return *size, lengths, at
        elif 0xC0 <= marker <= 0xCF:
            raise ValueError("only lossless sequential frames are supported")


def encode(samples: np.ndarray) -> list[bytes]:
    """Frames of ``samples`` (n, height, width) of unsigned bytes."""
    n, height, width = samples.shape
    head = header(width, height)
    table = canonical(dict(enumerate(LENGTHS)))
    codes = np.array([table[s][0] for s in range(9)], np.int32)
    sizes = np.zeros(512, np.int32)
    sizes[1:] = np.floor(np.log2(np.arange(1, 512))).astype(np.int32) + 1
    lens = np.array(LENGTHS, np.int32)
    out: list[bytes] = []
    for at in range(0, n, BLOCK):
        x = samples[at : at + BLOCK].astype(np.int32)
        k = len(x)
        d = x.copy()
        d[:, :, 1:] -= x[:, :, :-1]
        d[:, 1:, 0] -= x[:, :-1, 0]
        d[:, 0, 0] -= 128
        d = d.reshape(k, -1)
        s = sizes[np.abs(d)]
        word = (codes[s] << s) | ((d - (d < 0)) & ((1 << s) - 1))
        length = lens[s] + s
        ends = np.cumsum(length, axis=1)
        row = int(ends[:, -1].max() + 7) // 8 + 3
        first = ends - length
        word <<= 24 - (first & 7) - length
        place = (np.arange(k)[:, None] * row + (first >> 3)).ravel()
        word = word.ravel()
        coded = np.bincount(place, word >> 16, k * row)
        coded += np.bincount(place + 1, (word >> 8) & 255, k * row)
        coded += np.bincount(place + 2, word & 255, k * row)
        bits = ends[:, -1]
        last, pad = (bits + 7) // 8, (-bits) % 8
        coded = coded.astype(np.uint8).reshape(k, row)
        coded[np.arange(k), last - 1] |= ((1 << pad) - 1).astype(np.uint8)
        flat = coded.tobytes()
        for i, m in enumerate(last.tolist()):
            scan = flat[i * row : i * row + m]
            out.append(head + scan.replace(b"\xff", b"\xff\x00") + b"\xff\xd9")
    return out


class _Reader:
    """Decodes frames that share one header."""

    def __init__(self, frame: bytes):
        self.width, self.height, lengths, self.start = parse(frame)
        self.head = frame[: self.start]
        table = canonical(lengths)
        longest = max(length + value for value, (_, length) in table.items())
        if longest > 24:
            raise ValueError("codes of up to 24 bits with their value are supported")
        self.bits = longest
        self.difference = np.zeros(1 << longest, np.int16)
        self.length = np.zeros(1 << longest, np.uint8)
        for value, (code, length) in table.items():
            extra = np.arange(1 << value)
            real = np.where(extra >= (1 << value) >> 1, extra, extra - (1 << value) + 1) if value else extra
            spare = longest - length - value
            span = 1 << (value + spare)
            at = code << (longest - length)
            self.difference[at : at + span] = np.repeat(real, 1 << spare)
            self.length[at : at + span] = length + value

    def decode(self, frames: list[bytes]) -> np.ndarray:
        scans = [f[self.start : -2].replace(b"\xff\x00", b"\xff") for f in frames]
        base = np.zeros(len(scans), np.int64)
        np.cumsum([len(s) for s in scans[:-1]], out=base[1:])
        raw = np.frombuffer(b"".join(scans) + bytes(8), np.uint8).astype(np.uint32)
        words = raw[:-3] << 24 | raw[1:-2] << 16 | raw[2:-1] << 8 | raw[3:]
        at, d = base << 3, np.empty((self.width * self.height, len(scans)), np.int16)
        shift, spare = np.uint32(32 - self.bits), 7
        wide = self.bits + spare > 32
        if wide:
            raise ValueError("codes are too long for this reader")
        for step in d:
            key = (words[at >> 3] << (at & 7).astype(np.uint32)) >> shift
            step[:] = self.difference[key]
            at += self.length[key]
        x = d.T.reshape(len(scans), self.height, self.width).astype(np.int32)
        x[:, 0, 0] += 128
        x[:, :, 0] = np.cumsum(x[:, :, 0], axis=1)
        return (np.cumsum(x, axis=2) & 255).astype(np.uint8)


def decode(frames: list[bytes]) -> np.ndarray:
    """Samples (n, height, width) of frames that share one header."""
    reader = _Reader(frames[0])
    if any(not f.startswith(reader.head) for f in frames):
        raise ValueError("the frames of one stream must share their header")
    return np.concatenate([reader.decode(frames[i : i + BLOCK]) for i in range(0, len(frames), BLOCK)])
