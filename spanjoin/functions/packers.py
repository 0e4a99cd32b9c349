"""Lossless packers for container bitmaps: none, bzip2, a fast gap-and-pattern packer of our own, and zlib for contrast."""

from __future__ import annotations

import bz2
import zlib

import numpy as np

SHORTEST_MATCH = 4
SHORTEST_ZEROS = 4
WINDOW = 1 << 16


def _number(out: bytearray, n: int) -> None:
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    out.append(n)


def gaplz_pack(raw: bytes) -> bytes:
    """One pass, no entropy stage. A token is a number n: n % 3 = 0 a run of zeros, 1 literal bytes, 2 a copy from at most
    ``WINDOW`` bytes back, which may reach into itself and so also spells out repeated patterns. What doesn't shrink stays raw."""
    data = np.frombuffer(raw, np.uint8)
    zero = np.diff(np.concatenate([[0], (data == 0).view(np.int8), [0]]))
    starts, stops = np.flatnonzero(zero == 1), np.flatnonzero(zero == -1)
    long_ = stops - starts >= SHORTEST_ZEROS
    out, seen, at = bytearray(), {}, 0
    for a, b in [*zip(starts[long_].tolist(), stops[long_].tolist(), strict=True), (len(raw), len(raw))]:
        plain, i = at, at
        while i < a:
            key = raw[i : i + SHORTEST_MATCH]
            j = seen.get(key, -1) if len(key) == SHORTEST_MATCH else -1
            seen[key] = i
            if j < 0 or i - j > WINDOW or i + SHORTEST_MATCH > a:
                i += 1
                continue
            n = SHORTEST_MATCH
            while i + n < a and raw[j + n] == raw[i + n]:
                n += 1
            if i > plain:
                _number(out, (i - plain) * 3 + 1)
                out += raw[plain:i]
            _number(out, n * 3 + 2)
            _number(out, i - j)
            i += n
            plain = i
        if a > plain:
            _number(out, (a - plain) * 3 + 1)
            out += raw[plain:a]
        if b > a:
            _number(out, (b - a) * 3)
        at = b
    return bytes(out) if len(out) < len(raw) else raw


def gaplz_unpack(packed: bytes, raw_len: int) -> bytes:
    if len(packed) == raw_len:
        return packed
    out, i = bytearray(), 0

    def number() -> int:
        nonlocal i
        n = shift = 0
        while True:
            b = packed[i]
            i += 1
            n |= (b & 127) << shift
            if b < 128:
                return n
            shift += 7

    while i < len(packed):
        n, kind = divmod(number(), 3)
        if kind == 0:
            out += bytes(n)
        elif kind == 1:
            out += packed[i : i + n]
            i += n
        else:
            back = number()
            piece = out[-back:][:n]
            out += (piece * (n // len(piece) + 1))[:n]
    if len(out) != raw_len:
        raise ValueError(f"unpacked {len(out)} bytes, not {raw_len}")
    return bytes(out)


PACKERS = {
    "raw": (bytes, lambda x, n: x),
    "bz2": (bz2.compress, lambda x, n: bz2.decompress(x)),
    "gaplz": (gaplz_pack, gaplz_unpack),
    "zlib": (zlib.compress, lambda x, n: zlib.decompress(x)),
}


def pack(name: str, raw: bytes) -> bytes:
    return PACKERS[name][0](raw)


def unpack(name: str, packed: bytes, raw_len: int) -> bytes:
    return PACKERS[name][1](packed, raw_len)
