"""Byte sequences of containers: bitmaps, most significant bit first, aligned to multiples of eight cells."""

from __future__ import annotations

import numpy as np


def raw_length(lo: int, hi: int) -> int:
    return hi // 8 - lo // 8 + 1


def encode(lo: np.ndarray, hi: np.ndarray) -> bytes:
    """The bitmap of ascending disjoint spans, made from their bytes, not from their cells."""
    lo, hi = np.asarray(lo, np.int64), np.asarray(hi, np.int64)
    if not len(lo):
        return b""
    start = int(lo[0]) // 8
    out = np.zeros(raw_length(int(lo[0]), int(hi[-1])), np.uint8)
    a, b = (lo >> 3) - start, (hi >> 3) - start
    head, tail = (0xFF >> (lo & 7)).astype(np.uint8), (0xFF << (7 - (hi & 7)) & 0xFF).astype(np.uint8)
    one = a == b
    np.bitwise_or.at(out, a, np.where(one, head & tail, head))
    np.bitwise_or.at(out, b[~one], tail[~one])
    for i in np.flatnonzero(b - a > 1).tolist():
        out[a[i] + 1 : b[i]] = 0xFF
    return out.tobytes()


def encode_many(lo: np.ndarray, hi: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All bitmaps of several lists of ascending disjoint spans, one after the other, and where each starts and the last ends; list k goes from ``ends[k]`` to ``ends[k + 1]``, none is empty."""
    first = lo[ends[:-1]] >> 3
    at = np.concatenate([[0], np.cumsum((hi[ends[1:] - 1] >> 3) - first + 1)])
    lo, hi = lo[ends[0] : ends[-1]], hi[ends[0] : ends[-1]]
    out = np.zeros(int(at[-1]), np.uint8)
    move = np.repeat(at[:-1] - first, np.diff(ends))
    a, b = (lo >> 3) + move, (hi >> 3) + move
    head, tail = (0xFF >> (lo & 7)).astype(np.uint8), (0xFF << (7 - (hi & 7)) & 0xFF).astype(np.uint8)
    one = a == b
    np.bitwise_or.at(out, a, np.where(one, head & tail, head))
    np.bitwise_or.at(out, b[~one], tail[~one])
    for i in np.flatnonzero(b - a > 1).tolist():
        out[a[i] + 1 : b[i]] = 0xFF
    return out, at


def decode(lo: int, blob: bytes) -> tuple[np.ndarray, np.ndarray]:
    """First and last cells of the runs of ones; ``lo`` is any cell of the first byte."""
    bits = np.unpackbits(np.frombuffer(blob, np.uint8)).view(np.int8)
    step = np.diff(np.concatenate([[0], bits, [0]]).astype(np.int8))
    start = lo // 8 * 8
    return np.flatnonzero(step == 1) + start, np.flatnonzero(step == -1) - 1 + start


def intersect(lo_a: int, a: bytes, lo_b: int, b: bytes) -> bool:
    """Whether two bitmaps share a one, over the bytes that both have."""
    first_a, first_b = lo_a // 8, lo_b // 8
    start, stop = max(first_a, first_b), min(first_a + len(a), first_b + len(b))
    if start >= stop:
        return False
    x = np.frombuffer(a, np.uint8)[start - first_a : stop - first_a]
    y = np.frombuffer(b, np.uint8)[start - first_b : stop - first_b]
    return bool(np.bitwise_and(x, y).any())


def holds(first: int, blob: bytes, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """For each span, whether a bitmap that starts in cell ``first``'s byte has a one within it.

    The spans' bitmap is anded byte by byte too, but only bytes with a one in it are made: the first and last of each span,
    and what lies between them is asked for as a whole.
    """
    raw = np.frombuffer(blob, np.uint8)
    start = first // 8 * 8
    found = (hi >= start) & (lo < start + 8 * len(raw))
    at = np.flatnonzero(found)
    if not len(at):
        return found
    lo, hi = np.maximum(lo[at] - start, 0), np.minimum(hi[at] - start, 8 * len(raw) - 1)
    a, b = lo >> 3, hi >> 3
    head, tail = (0xFF >> (lo & 7)).astype(np.uint8), (0xFF << (7 - (hi & 7)) & 0xFF).astype(np.uint8)
    one = a == b
    hit = ((raw[a] & np.where(one, head & tail, head)) | (raw[b] & np.where(one, 0, tail).astype(np.uint8))) != 0
    wide = np.flatnonzero(~hit & (b - a > 1))
    if len(wide):
        ones = np.flatnonzero(raw)
        hit[wide] = np.searchsorted(ones, a[wide] + 1) < np.searchsorted(ones, b[wide])
    found[at] = hit
    return found


def holds_any(first: int, blob: bytes, lo: np.ndarray, hi: np.ndarray) -> bool:
    return bool(holds(first, blob, lo, hi).any())
