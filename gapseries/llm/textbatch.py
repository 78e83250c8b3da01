"""Vectorised text handling shared by the operators: Arrow strings as byte arrays.

Everything works on UTF-8 bytes; separators of every word definition used here are ASCII, so a
byte-wise split never cuts a multi-byte character. Batches are cut into slices of about
``SLICE_BYTES`` of text, which bounds the memory of a Python worker by one slice or by the
longest single text, whichever is larger.
"""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SLICE_BYTES = 1 << 20
#: Bytes whose code points are counted at once.
POINT_BLOCK = 1 << 18

#: What a worker process keeps between tasks: operator -> function that drops it.
KEPT: dict[str, Callable[[], object]] = {}
_LAST = [""]


def worker_task(operator: str, run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable:
    """``run`` for a Python worker that serves many operators in turn.

    Drops what other operators have kept, and gives freed memory back at the end.
    """

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if _LAST[0] != operator:
            for name, drop in KEPT.items():
                if name != operator:
                    drop()
            _LAST[0] = operator
        try:
            yield from run(batches)
        finally:
            gc.collect()
            pa.default_memory_pool().release_unused()
            try:
                ctypes.CDLL(None).malloc_trim(0)
            except (AttributeError, OSError):  # another C library
                pass

    return task

U64 = np.uint64
_MULT = 0x9E3779B97F4A7C15
_MASK = (1 << 64) - 1

SPACE = np.zeros(256, bool)
SPACE[[0x20, 9, 10, 11, 12, 13]] = True


def splitmix(x: np.ndarray) -> np.ndarray:
    """Finaliser of the splitmix64 generator, a bijection of 64-bit values."""
    x = (x ^ (x >> U64(30))) * U64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U64(27))) * U64(0x94D049BB133111EB)
    return x ^ (x >> U64(31))


def _byte_codes(seed: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        return splitmix(np.arange(1, 257, dtype=U64) * U64(_MULT) + U64(seed))


_POWERS: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def powers(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """``base**i`` and its inverse modulo 2**64 for i below n; base must be odd."""
    have = _POWERS.get(base)
    if have is None or len(have[0]) < n:
        size = max(n, SLICE_BYTES + 4096)
        inverse = pow(base, -1, 1 << 64)
        out = []
        for b in (base, inverse):
            p = np.full(size, U64(b & _MASK))
            p[0] = 1
            with np.errstate(over="ignore"):
                out.append(np.cumprod(p, dtype=U64))
        have = _POWERS[base] = (out[0], out[1])
    return have


def slices(batch: pa.RecordBatch, column: str, most: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut a batch into runs of rows with about ``most`` bytes of ``column`` each."""
    lengths = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False)
    total = np.cumsum(lengths)
    at, n = 0, batch.num_rows
    while at < n:
        used = total[at - 1] if at else 0
        to = max(at + 1, int(np.searchsorted(total, used + most, "right")))
        yield batch.slice(at, to - at)
        at = to


def utf8(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and row offsets of a string column; null counts as empty."""
    column = pc.fill_null(column, "")
    if column.type != pa.large_string():
        column = column.cast(pa.large_string())
    _, offsets, data = column.buffers()
    o = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    d = np.frombuffer(data, np.uint8)[o[0] : o[-1]] if data is not None and o[-1] > o[0] else np.zeros(0, np.uint8)
    return d, o - o[0]


def code_points(raw: bytes, places: list[int]) -> dict[int, int]:
    """Code points in front of each byte place of a UTF-8 text, in one pass over blocks of bounded size."""
    if raw.isascii():
        return {p: p for p in places}
    data, marks = np.frombuffer(raw, np.uint8), np.array(sorted(set(places)), np.int64)
    out: dict[int, int] = {}
    before = 0
    for at in range(0, len(raw) + 1, POINT_BLOCK):
        lead = np.concatenate(([0], np.cumsum((data[at : at + POINT_BLOCK] & 0xC0) != 0x80)))
        here = marks[np.searchsorted(marks, at) : np.searchsorted(marks, at + POINT_BLOCK)]
        out.update(zip(here.tolist(), (before + lead[here - at]).tolist()))
        before += int(lead[-1])
    return out


def word_bounds(data: np.ndarray, offsets: np.ndarray, separator: np.ndarray = SPACE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of words in the bytes, and the index of the first word of each row (one more at the end)."""
    if not len(data):
        z = np.zeros(0, np.int64)
        return z, z, np.zeros(len(offsets), np.int64)
    inside = ~separator[data]
    inner = offsets[:-1][offsets[:-1] < len(data)]
    begins = inside.copy()
    begins[1:] &= ~inside[:-1]
    begins[inner] = inside[inner]
    ends = inside.copy()
    ends[:-1] &= ~inside[1:]
    before = inner[inner > 0] - 1
    ends[before] = inside[before]
    starts = np.flatnonzero(begins)
    return starts, np.flatnonzero(ends) + 1, np.searchsorted(starts, offsets)


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, seed: int = 0) -> np.ndarray:
    """64-bit hash of each word's bytes."""
    with np.errstate(over="ignore"):
        base = (_MULT + 2 * seed) | 1
        p, inv = powers(base, len(data) + 1)
        total = np.zeros(len(data) + 1, U64)
        np.cumsum(_byte_codes(seed)[data] * p[: len(data)], out=total[1:])
        h = (total[ends] - total[starts]) * inv[starts]
        return splitmix(h + (ends - starts).astype(U64) * U64(_MULT))


def gram_hashes(words: np.ndarray, k: int, seed: int = 0) -> np.ndarray:
    """Hash of every k consecutive words, over the whole array; callers keep those inside a row."""
    if len(words) < k:
        return np.zeros(0, U64)
    with np.errstate(over="ignore"):
        base = (0xD1342543DE82EF95 + 2 * seed) | 1
        p, inv = powers(base, len(words) + 1)
        total = np.zeros(len(words) + 1, U64)
        np.cumsum(words * p[: len(words)], out=total[1:])
        n = len(words) - k + 1
        return splitmix((total[k:] - total[:n]) * inv[:n] + U64(seed))


def ragged(first: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """``first[i], first[i]+1, ...`` for ``lengths[i]`` values each, joined."""
    total = int(lengths.sum())
    if not total:
        return np.zeros(0, np.int64)
    shift = np.repeat(first - np.concatenate(([0], np.cumsum(lengths)[:-1])), lengths)
    return np.arange(total, dtype=np.int64) + shift
