"""Sequences of ids and of ancestor lists as small byte strings: differences in the narrowest integers, deflated."""

from __future__ import annotations

import struct
import zlib

import numpy as np

WIDTHS = (np.int8, np.int16, np.int32, np.int64)
BOUNDS = {t: (int(np.iinfo(t).min), int(np.iinfo(t).max)) for t in WIDTHS}
HEAD = struct.Struct("<iBq")


def narrow(values: np.ndarray) -> np.ndarray:
    """The same numbers in the narrowest integers that hold them."""
    low, high = (int(values.min()), int(values.max())) if len(values) else (0, 0)
    return values.astype(next(t for t, (least, most) in BOUNDS.items() if least <= low and high <= most))


def framed(first: int, steps: np.ndarray) -> bytes:
    body = narrow(steps)
    return HEAD.pack(len(body), body.itemsize, first) + body.tobytes()


def unframed(data: bytes, at: int) -> tuple[int, np.ndarray, int]:
    """First number, steps, and the position after them."""
    n, width, first = HEAD.unpack_from(data, at)
    at += HEAD.size
    kind = next(t for t in WIDTHS if np.dtype(t).itemsize == width)
    return first, np.frombuffer(data, kind, n, at).astype(np.int64), at + n * width


def pack_ints(values: np.ndarray) -> bytes:
    """Whole numbers, best where neighbours differ little."""
    if not len(values):
        return b""
    return zlib.compress(framed(int(values[0]), np.diff(values.astype(np.int64))), 6)


def running(first: int, steps: np.ndarray) -> np.ndarray:
    out = np.empty(len(steps) + 1, np.int64)
    out[0] = first
    np.cumsum(steps, out=out[1:])
    out[1:] += first
    return out


def unpack_ints(data: bytes) -> np.ndarray:
    if not data:
        return np.zeros(0, np.int64)
    return running(*unframed(zlib.decompress(data), 0)[:2])


def pack_lists(offsets: np.ndarray, flat: np.ndarray) -> bytes:
    """Lists of ids, level by level: the k-th entries of all lists that have one lie together."""
    lens = np.diff(offsets).astype(np.int64)
    if not len(lens):
        return b""
    parts = [framed(int(lens[0]), np.diff(lens))]
    for k in range(int(lens.max())):
        level = flat[offsets[:-1][lens > k] + k].astype(np.int64)
        parts.append(framed(int(level[0]), np.diff(level)))
    return zlib.compress(b"".join(parts), 6)


def unpack_lists(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    """offsets (from 0), flat."""
    if not data:
        return np.zeros(1, np.int32), np.zeros(0, np.int64)
    body = zlib.decompress(data)
    first, steps, at = unframed(body, 0)
    lens = running(first, steps)
    offsets = np.concatenate([[0], np.cumsum(lens)])
    flat = np.empty(int(offsets[-1]), np.int64)
    for k in range(int(lens.max())):
        first, steps, at = unframed(body, at)
        flat[offsets[:-1][lens > k] + k] = running(first, steps)
    return offsets.astype(np.int32), flat
