"""Array kernels over batches of texts.

Every kernel takes whole texts as UTF-8 and works on one contiguous byte
buffer per batch, so the per-word work runs inside numpy.  Memory is bounded
by ``CHUNK_BYTES`` of text at a time plus the longest single document.
"""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable, Iterator
from functools import wraps

import numpy as np
import pyarrow as pa

CHUNK_BYTES = 1 << 20
_U = np.uint64
# fixed values: the five primes of the public XXH64 hash
P1, P2, P3, P4, P5 = (
    _U(11400714785074694791),
    _U(14029467366897019727),
    _U(1609587929392839161),
    _U(9650029242287828579),
    _U(2870177450012600261),
)


def release(generation: int = 0) -> None:
    """Gives memory that is free back to the system: Python workers are kept
    between tasks, and what their allocators hold back counts against the executor."""
    gc.collect(generation)
    pa.default_memory_pool().release_unused()
    if hasattr(libc := ctypes.CDLL(None), "malloc_trim"):
        libc.malloc_trim(0)


def releasing(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable:
    """A function over the batches of a task that gives back its memory at the end."""

    @wraps(run)
    def out(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            release()

    return out


def _rotl(x: np.ndarray, r: int) -> np.ndarray:
    return (x << _U(r)) | (x >> _U(64 - r))


def _round(acc: np.ndarray, lane: np.ndarray) -> np.ndarray:
    return _rotl(acc + lane * P2, 31) * P1


def xxh64_slices(buf: np.ndarray, start: np.ndarray, length: np.ndarray, seed: int = 42) -> np.ndarray:
    """XXH64 of ``buf[start:start+length]`` for many slices at once.

    Slices are handled in order of length, so each step of the hash applies to
    a suffix of the arrays and no step needs a mask over all of them.
    """
    n = len(start)
    if n == 0:
        return np.zeros(0, _U)
    order = np.argsort(length, kind="stable")
    pos = start[order].astype(np.int64)
    left = length[order].astype(np.int64)
    total = left.astype(_U)
    pad = np.zeros(len(buf) + 40, np.uint8)
    pad[: len(buf)] = buf
    w64 = np.ndarray(shape=(len(buf) + 32,), dtype="<u8", buffer=pad.data, strides=(1,))
    w32 = np.ndarray(shape=(len(buf) + 32,), dtype="<u4", buffer=pad.data, strides=(1,))
    s = _U(seed)
    with np.errstate(over="ignore"):
        h = np.full(n, s + P5, _U)
        first = int(np.searchsorted(left, 32))
        if first < n:
            p, rest = pos[first:], left[first:]
            lanes = [np.full(n - first, v, _U) for v in (s + P1 + P2, s + P2, s, s - P1)]
            at = 0
            while at < len(rest):
                at = int(np.searchsorted(rest, 32))
                if at >= len(rest):
                    break
                for k in range(4):
                    lanes[k][at:] = _round(lanes[k][at:], w64[p[at:] + 8 * k])
                p[at:] += 32
                rest[at:] -= 32
                again = np.argsort(rest, kind="stable")  # the suffix must stay sorted by what is left
                p, rest = p[again], rest[again]
                lanes = [v[again] for v in lanes]
                order[first:] = order[first:][again]
                total[first:] = total[first:][again]
            acc = _rotl(lanes[0], 1) + _rotl(lanes[1], 7) + _rotl(lanes[2], 12) + _rotl(lanes[3], 18)
            for v in lanes:
                acc = (acc ^ _round(np.zeros_like(v), v)) * P1 + P4
            h[first:] = acc
            pos[first:], left[first:] = p, rest
            again = np.argsort(left, kind="stable")
            order, pos, left, h, total = order[again], pos[again], left[again], h[again], total[again]
        h += total
        for _ in range(3):
            at = int(np.searchsorted(left, 8))
            if at >= n:
                break
            h[at:] = _rotl(h[at:] ^ _round(np.zeros(n - at, _U), w64[pos[at:]]), 27) * P1 + P4
            pos[at:] += 8
            left[at:] -= 8
            again = np.argsort(left, kind="stable")
            order, pos, left, h = order[again], pos[again], left[again], h[again]
        at = int(np.searchsorted(left, 4))
        if at < n:
            h[at:] = _rotl(h[at:] ^ (w32[pos[at:]].astype(_U) * P1), 23) * P2 + P3
            pos[at:] += 4
            left[at:] -= 4
        for k in range(3):
            on = left > k
            if not on.any():
                break
            h[on] = _rotl(h[on] ^ (pad[pos[on] + k].astype(_U) * P5), 11) * P1
        h = (h ^ (h >> _U(33))) * P2
        h = (h ^ (h >> _U(29))) * P3
        h ^= h >> _U(32)
    out = np.empty(n, _U)
    out[order] = h
    return out


def squeezed(text: str | None) -> bytes:
    """Lower-cased (A-Z only) words of a text, one space between them."""
    return b" ".join((text or "").encode("utf-8", "surrogatepass").lower().split())


def in_chunks(texts: list[bytes], limit: int = CHUNK_BYTES) -> Iterator[tuple[int, int]]:
    """Ranges of consecutive texts of about ``limit`` bytes together."""
    begin, size = 0, 0
    for k, t in enumerate(texts):
        if size and size + len(t) > limit:
            yield begin, k
            begin, size = k, 0
        size += len(t) + 1
    if begin < len(texts):
        yield begin, len(texts)


class Words:
    """Word bounds of several squeezed texts, laid one after the other."""

    def __init__(self, texts: list[bytes]):
        joined = b"\n".join(texts) + b"\n"
        self.buf = np.frombuffer(joined, np.uint8)
        ends = np.flatnonzero((self.buf == 32) | (self.buf == 10))
        starts = np.concatenate(([0], ends[:-1] + 1)) if len(ends) else np.zeros(0, np.int64)
        real = ends > starts  # an empty text is a bare separator
        doc = np.cumsum(self.buf[ends] == 10) - (self.buf[ends] == 10)
        self.start, self.end, self.doc = starts[real], ends[real], doc[real]
        self.first = np.searchsorted(self.doc, np.arange(len(texts)))
        self.count = np.searchsorted(self.doc, np.arange(len(texts)), side="right") - self.first

    def shingles(self, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Start and end byte of each run of ``width`` words, and shingles per
        text; a text of fewer words gives itself, an empty one gives none."""
        n = np.maximum(self.count - width + 1, np.minimum(self.count, 1))
        base = np.cumsum(n) - n
        k = np.arange(int(n.sum())) - np.repeat(base, n) + np.repeat(self.first, n)
        span = np.repeat(np.minimum(self.count, width), n)
        return self.start[k], self.end[k + span - 1], n


def text_bytes(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The UTF-8 bytes of an Arrow column of strings and the n + 1 bounds of its texts; null is empty."""
    if texts.null_count:
        texts = texts.fill_null("")
    wide = np.int64 if pa.types.is_large_string(texts.type) else np.int32
    _, bounds, data = texts.buffers()
    if not len(texts) or data is None:
        return np.zeros(0, np.uint8), np.zeros(len(texts) + 1, np.int64)
    bounds = np.frombuffer(bounds, wide)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
    return np.frombuffer(data, np.uint8)[bounds[0] : bounds[-1]], bounds - bounds[0]


def arrow_chunks(texts: pa.Array, limit: int = 2 * CHUNK_BYTES) -> Iterator[tuple[int, int]]:
    """Ranges of consecutive texts of about ``limit`` bytes together."""
    _, bounds = text_bytes(texts)
    a = 0
    while a < len(texts):
        z = max(a + 1, int(np.searchsorted(bounds, bounds[a] + limit, side="right")) - 1)
        yield a, z
        a = z


def wide_characters(buf: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(place, code point, bytes) of each character of two bytes or more."""
    at = np.flatnonzero(buf >= 0xC0)
    if not len(at):
        return at, at, at
    pad = np.concatenate((buf, np.zeros(3, np.uint8)))
    b0, b1, b2, b3 = (pad[at + k].astype(np.int64) for k in range(4))
    two = (b0 & 0x1F) << 6 | b1 & 0x3F
    three = (b0 & 0x0F) << 12 | (b1 & 0x3F) << 6 | b2 & 0x3F
    four = (b0 & 0x07) << 18 | (b1 & 0x3F) << 12 | (b2 & 0x3F) << 6 | b3 & 0x3F
    size = 2 + (b0 >= 0xE0) + (b0 >= 0xF0)
    return at, np.where(size == 2, two, np.where(size == 3, three, four)), size


def slices(buf: np.ndarray, bounds: np.ndarray) -> pa.Array:
    """The parts of a buffer between consecutive bounds as an Arrow column."""
    return pa.StringArray.from_buffers(len(bounds) - 1, pa.py_buffer(bounds.astype(np.int32)), pa.py_buffer(buf))
