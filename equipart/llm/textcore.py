"""Vectorised word arithmetic on UTF-8 buffers, shared by the text operators.

A word is a maximal run of bytes outside ``[\\x20\\x09-\\x0D]``.  Those six separators are ASCII,
so cutting the UTF-8 bytes is the same as cutting the code points.  Everything works on one flat
buffer of many texts; callers bound its size (``blocks``), never the length of a text.
"""

from __future__ import annotations

import ctypes
import sys
from collections.abc import Iterator
from hashlib import blake2b

import numpy as np
import pyarrow as pa

_U = np.uint64
_MULT = _U(0x9E3779B97F4A7C15)
IS_SPACE = np.zeros(256, bool)
IS_SPACE[[9, 10, 11, 12, 13, 32]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def release() -> None:
    """Give freed memory back to the system at a task's end: idle Python workers stay alive between stages."""
    pa.default_memory_pool().release_unused()
    if sys.platform == "linux":
        ctypes.CDLL(None).malloc_trim(0)


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (bijective), so that sums and products become hash-like."""
    x = x ^ (x >> _U(30))
    x *= _U(0xBF58476D1CE4E5B9)
    x ^= x >> _U(27)
    x *= _U(0x94D049BB133111EB)
    x ^= x >> _U(31)
    return x


def text_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets (n+1) of a string column; a null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    column = column.cast(pa.large_string())
    _, offs, data = column.buffers()
    offsets = np.frombuffer(offs, np.int64)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, np.uint8) if data is not None and len(data) else np.zeros(0, np.uint8)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]


def blocks(offsets: np.ndarray, limit: int = 2_000_000) -> Iterator[tuple[int, int]]:
    """Runs of rows of at most about `limit` bytes; a longer text is a run of its own."""
    n, at = len(offsets) - 1, 0
    while at < n:
        to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + limit, side="right")) - 1)
        yield at, to
        at = to


def word_spans(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Byte starts and ends of the words, and the first word of each row (n+1); words never cross rows."""
    if not len(raw):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(offsets), np.int64)
    inside = ~IS_SPACE[raw]
    head = inside.copy()
    head[1:] &= ~inside[:-1]
    cut = offsets[1:-1]
    cut = cut[(cut > 0) & (cut < len(raw))]
    head[cut] = inside[cut]
    tail = inside.copy()
    tail[:-1] &= ~inside[1:]
    tail[cut - 1] = inside[cut - 1]
    starts, ends = np.flatnonzero(head), np.flatnonzero(tail) + 1
    return starts, ends, np.searchsorted(starts, offsets)


#: Longest span that is hashed in vector steps, in bytes.
LONG_SPAN = 512
_SIP = [_U(x) for x in (0x736F6D6570736575, 0x646F72616E646F6D, 0x6C7967656E657261, 0x7465646279746573)]  # fixed values of SipHash
_KEY = (_U(0x9AE16A3B2F90404F), _U(0xC3A5C85C97CB3127))


def _turn(x: np.ndarray, by: int) -> None:
    """Rotate left by `by` bits, in place."""
    low = x >> _U(64 - by)
    x <<= _U(by)
    x |= low


def _round(v: list[np.ndarray]) -> None:
    """One round on the state, in place."""

    def half(a: int, b: int, c: int, d: int, x: int, y: int) -> None:
        for i, j, by in ((a, b, x), (c, d, y)):
            np.add(v[i], v[j], out=v[i])
            _turn(v[j], by)
            np.bitwise_xor(v[j], v[i], out=v[j])

    half(0, 1, 2, 3, 13, 16)
    _turn(v[0], 32)
    half(2, 1, 0, 3, 17, 21)
    _turn(v[2], 32)


def span_hash(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hash of each span's bytes: SipHash-1-3, all spans at once; BLAKE2 for the few long ones.

    Unlike a polynomial, its 256 bits of state can't be steered by repeats in a text."""
    n = ends - starts
    out = np.zeros(len(n), np.uint64)
    for i in np.flatnonzero(n > LONG_SPAN).tolist():
        out[i] = int.from_bytes(blake2b(raw[starts[i] : ends[i]].tobytes(), digest_size=8).digest(), "little")
    padded = np.concatenate([raw, np.zeros(8, np.uint8)])
    words = np.ndarray((len(raw) + 1,), np.uint64, padded.data, strides=(1,))
    live = np.flatnonzero(n <= LONG_SPAN)
    # spans of as many blocks of eight bytes share each step
    live = live[np.argsort(n[live] >> 3, kind="stable")]
    at, size = starts[live], n[live]
    v = [np.full(len(live), x ^ _KEY[i & 1], np.uint64) for i, x in enumerate(_SIP)]
    blocks_ = size >> 3
    done, k = 0, 0
    while done < len(live):
        to = int(np.searchsorted(blocks_, k, side="right"))  # their last block holds what is left and the length
        here = np.minimum(at[done:] + 8 * k, len(raw))
        m = words[here]
        part = to - done
        rest = (size[done:to] & 7).astype(np.uint64)
        m[:part] = m[:part] & ((_U(1) << (rest << _U(3))) - _U(1)) | (size[done:to].astype(np.uint64) << _U(56))
        v[3] = v[3] ^ m
        _round(v)
        v[0] = v[0] ^ m
        last = [x[:part].copy() for x in v]
        last[2] = last[2] ^ _U(0xFF)
        for _ in range(3):
            _round(last)
        out[live[done:to]] = last[0] ^ last[1] ^ last[2] ^ last[3]
        v = [x[part:] for x in v]
        done, k = to, k + 1
    return out


def shingle_hash(words: np.ndarray, first: np.ndarray, width: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the runs of `width` words of each row, and the first of each row (n+1).

    A row of fewer words (but one at least) has one: its whole sequence.
    """
    counts = np.diff(first)
    sizes = np.where(counts >= width, counts - width + 1, (counts > 0).astype(np.int64))
    begins = np.concatenate([[0], np.cumsum(sizes)])
    row = np.repeat(np.arange(len(counts)), sizes)
    at = np.arange(begins[-1]) - begins[row] + first[row]
    if not len(at):
        return np.zeros(0, np.uint64), begins
    size = np.minimum(counts, width)[row]
    whole = bool((size == width).all())
    out = np.zeros(len(at), np.uint64)
    for j in range(width):
        if whole:
            out *= _MULT
            out += words[at + j]
            out += _U(j + 1)
            out = mix(out)
        else:
            use = np.flatnonzero(size > j)
            out[use] = mix(out[use] * _MULT + words[at[use] + j] + _U(j + 1))
    return mix(out + size.astype(np.uint64)), begins
