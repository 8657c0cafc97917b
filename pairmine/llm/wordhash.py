"""Hashes of all words of an Arrow batch of texts, in numpy over the bytes."""

from __future__ import annotations

import ctypes
from collections.abc import Iterator
from contextlib import suppress

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

_BASE = np.uint64(0x9E3779B97F4A7C15 | 1)
_INVERSE = np.uint64(pow(int(_BASE), -1, 1 << 64))
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_BLANK = np.zeros(256, dtype=bool)
_BLANK[[9, 10, 11, 12, 13, 32]] = True
#: Bytes looked at together; a longer text is looked at alone.
CHUNK = 512 << 10


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit words that spreads every bit."""
    x = x ^ (x >> np.uint64(31))
    x = x * np.uint64(0x7FB5D329728EA185)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x81DADEF4BC2DD44D)
    return x ^ (x >> np.uint64(33))


_KNOWN: dict[int, np.ndarray] = {}


def _powers(base: np.uint64, n: int) -> np.ndarray:
    """1, base, base^2, ...: kept for the usual chunk, made anew for a longer text."""
    known = _KNOWN.get(int(base))
    if known is not None and len(known) >= n:
        return known[:n]
    out = np.full(max(n, CHUNK), base, dtype=np.uint64)
    out[0] = 1
    out = np.cumprod(out, dtype=np.uint64)
    if len(out) <= CHUNK:
        _KNOWN[int(base)] = out
    return out[:n]


def chunks(texts: pa.Array) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(index of the first text, bytes, offsets) of runs of texts of about CHUNK bytes; null is empty."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    texts = texts.cast(pa.large_string()).fill_null("")
    n = len(texts)
    if not n:
        return
    offsets = np.frombuffer(texts.buffers()[1], dtype=np.int64)[texts.offset : texts.offset + n + 1]
    data = np.frombuffer(texts.buffers()[2] or b"", dtype=np.uint8)
    first = 0
    while first < n:
        last = max(first + 1, int(np.searchsorted(offsets, offsets[first] + CHUNK, "right")) - 1)
        last = min(last, n)
        yield first, data[offsets[first] : offsets[last]], offsets[first : last + 1] - offsets[first]
        first = last


def word_spans(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, end, text number) of each word."""
    if not len(data):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64)
    blank = _BLANK[data]
    first = blank.copy()  # what stands before each byte is a blank or another text
    first[1:] = blank[:-1]
    begins = offsets[:-1][offsets[:-1] < len(data)]
    first[begins] = True
    last = np.empty_like(blank)
    last[:-1] = blank[1:]
    last[-1] = True
    last[begins[begins > 0] - 1] = True
    start, end = np.flatnonzero(first & ~blank), np.flatnonzero(last & ~blank) + 1
    return start, end, np.searchsorted(offsets, start, "right") - 1


def word_hashes(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit hash of each word, A-Z as a-z."""
    if not len(start):
        return np.zeros(0, np.uint64)
    values = (_LOWER[data].astype(np.uint64) + np.uint64(1)) * _powers(_BASE, len(data))
    sums = np.zeros(len(data) + 1, dtype=np.uint64)
    np.cumsum(values, dtype=np.uint64, out=sums[1:])
    return mix64((sums[end] - sums[start]) * _powers(_INVERSE, len(data))[start])


def shingles(texts: pa.Array, k: int) -> Iterator[tuple[int, np.ndarray]]:
    """(index, sorted distinct 64-bit hashes of the k-word shingles) for each text; a shorter text is one shingle, one without words has none."""
    salt = mix64(np.arange(1, k + 1, dtype=np.uint64)) | np.uint64(1)
    for first, data, offsets in chunks(texts):
        start, end, text = word_spans(data, offsets)
        h = word_hashes(data, start, end)
        n = len(h)
        total = np.zeros(n, dtype=np.uint64)
        length = np.zeros(n, dtype=np.uint64)
        for j in range(min(k, n)):
            same = text[: n - j] == text[j:]
            total[: n - j][same] += h[j:][same] * salt[j]
            length[: n - j][same] += np.uint64(1)
        total = mix64(total + length * np.uint64(0xD6E8FEB86659FD93))
        opens = np.ones(n, dtype=bool)
        opens[1:] = text[1:] != text[:-1]
        keep = (length == k) | opens
        total, text = total[keep], text[keep]
        ends = np.searchsorted(text, np.arange(len(offsets)), "left")
        for i in range(len(offsets) - 1):
            yield first + i, np.unique(total[ends[i] : ends[i + 1]])


def lean() -> None:
    """Makes this worker give the memory of large arrays back as soon as they go: a reused worker otherwise keeps the peak of every stage it served."""
    pa.set_memory_pool(pa.system_memory_pool())
    with suppress(AttributeError, OSError):  # only glibc has it
        libc = ctypes.CDLL(None)
        libc.mallopt(-3, 256 << 10)  # M_MMAP_THRESHOLD, which else grows with what is freed
        libc.malloc_trim(0)


def slices(batches: Iterator[pa.RecordBatch], column: str = "text", most: int = 6 << 20) -> Iterator[pa.RecordBatch]:
    """The batches in runs of rows whose texts are about `most` bytes together, so that what is made of a run stays small."""
    for b in batches:
        size = pc.fill_null(pc.binary_length(b.column(column)), 0).to_numpy(zero_copy_only=False)
        ends = np.cumsum(size)
        first = 0
        while first < len(size):
            start = ends[first - 1] if first else 0
            last = max(first + 1, int(np.searchsorted(ends, start + most, "right")))
            yield b.slice(first, last - first)
            first = last
