"""Vectorised word kernels over Arrow string batches.

Every kernel works on the UTF-8 bytes of a whole batch at once. Words are
maximal runs of non-separator bytes; a word never crosses a document border.
Hashes are 64-bit, deterministic across processes and machines.
"""

from __future__ import annotations

import contextlib
import ctypes
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

U64 = np.uint64
_ODD = 0x9E3779B97F4A7C15
_MASK = (1 << 64) - 1


def _splitmix(n: int, seed: int) -> np.ndarray:
    """n well-mixed constants from a counter."""
    return mix(np.arange(1, n + 1, dtype=U64) * U64(_ODD) + U64(seed * 0x2545F4914F6CDD1D & _MASK))


def mix(x: np.ndarray) -> np.ndarray:
    """Bijective 64-bit finalizer."""
    x = x ^ (x >> U64(30))
    x = x * U64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U64(27))
    x = x * U64(0x94D049BB133111EB)
    return x ^ (x >> U64(31))


def separators(lowercase_alnum: bool) -> np.ndarray:
    """Byte table of separators: white space only, or all but digits, letters and non-ASCII bytes."""
    sep = np.zeros(256, dtype=bool)
    if lowercase_alnum:
        sep[:128] = True
        for a, b in ((0x30, 0x3A), (0x41, 0x5B), (0x61, 0x7B)):
            sep[a:b] = False
    else:
        sep[[0x20, 9, 10, 11, 12, 13]] = True
    return sep


SPACE_SEPARATORS = separators(False)
ALNUM_SEPARATORS = separators(True)
LOWER = np.arange(256, dtype=np.uint8)
LOWER[0x41:0x5B] += 32

_BYTE_CODES = _splitmix(256, 1)
_LOWER_CODES = _BYTE_CODES[LOWER]
_P = 0xD6E8FEB86659FD93 | 1
_PINV = pow(_P, -1, 1 << 64)


def powers(base: int, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64, by doubling."""
    out = np.ones(max(n, 1), dtype=U64)
    have, step = 1, base & _MASK
    while have < n:
        m = min(have, n - have)
        out[have : have + m] = out[:m] * U64(step)
        have, step = have + m, step * step & _MASK
    return out[:n]


_SEGMENT = 1 << 19
_POW = powers(_P, _SEGMENT)
_POWINV = powers(_PINV, _SEGMENT)


@dataclass
class Words:
    """Words of a batch: byte spans, and the range of words of each document."""

    data: np.ndarray  # bytes of all documents
    doc_offsets: np.ndarray  # bytes, one more than documents
    starts: np.ndarray
    ends: np.ndarray
    first: np.ndarray  # word index where each document begins, one more than documents

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.first)

    def doc_of(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.first) - 1), self.counts)


def buffers(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and document offsets of a string array; nulls become empty."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    if texts.null_count:
        texts = texts.fill_null("" if not pa.types.is_binary(texts.type) else b"")
    wide = pa.types.is_large_string(texts.type) or pa.types.is_large_binary(texts.type)
    _, off, data = texts.buffers()
    n = len(texts)
    if off is None or not n:
        return np.zeros(0, np.uint8), np.zeros(n + 1, np.int64)
    offsets = np.frombuffer(off, dtype=np.int64 if wide else np.int32)[texts.offset : texts.offset + n + 1].astype(np.int64)
    if data is None or offsets[-1] == offsets[0]:
        return np.zeros(0, np.uint8), np.zeros(n + 1, np.int64)
    return np.frombuffer(data, dtype=np.uint8)[offsets[0] : offsets[-1]], offsets - offsets[0]


def find_words(texts: pa.Array, sep: np.ndarray = SPACE_SEPARATORS) -> Words:
    data, off = buffers(texts)
    inside = ~sep[data]
    if not len(data):
        z = np.zeros(0, np.int64)
        return Words(data, off, z, z, np.zeros(len(off), np.int64))
    edge = np.zeros(len(data) + 1, dtype=bool)
    edge[off] = True  # a word may begin or end here whatever the neighbour byte is
    before = np.empty_like(inside)
    before[0] = False
    before[1:] = inside[:-1]
    starts = np.flatnonzero(inside & (~before | edge[:-1]))
    after = np.empty_like(inside)
    after[-1] = False
    after[:-1] = inside[1:]
    ends = np.flatnonzero(inside & (~after | edge[1:])) + 1
    return Words(data, off, starts, ends, np.searchsorted(starts, off))


def word_hashes(w: Words, lower: bool = False) -> np.ndarray:
    """64-bit hash of each word, from prefix sums of byte codes; long inputs go segment by segment."""
    n = len(w.starts)
    out = np.empty(n, dtype=U64)
    codes = _LOWER_CODES if lower else _BYTE_CODES
    i = 0
    while i < n:
        base = w.starts[i]
        j = int(np.searchsorted(w.ends, base + _SEGMENT, "right"))
        j = max(j, i + 1)
        size = int(w.ends[j - 1] - base)
        pw, inv = (_POW, _POWINV) if size <= _SEGMENT else (powers(_P, size), powers(_PINV, size))
        sums = np.zeros(size + 1, dtype=U64)
        np.cumsum(codes[w.data[base : base + size]] * pw[:size], out=sums[1:])
        s, e = w.starts[i:j] - base, w.ends[i:j] - base
        out[i:j] = mix((sums[e] - sums[s]) * inv[s] + (e - s).astype(U64) * U64(_ODD))
        i = j
    return out


_Q = (0xA24BAED4963EE407 | 1, 0x9FB21C651E98DF25 | 1)
_QPOW = [powers(q, 1 << 16) for q in _Q]
_QINV = [powers(pow(q, -1, 1 << 64), 1 << 16) for q in _Q]


def ngram_hashes(h: np.ndarray, k: int, which: int = 0) -> np.ndarray:
    """Hash of the k words from each position on (len(h)-k+1 of them), whatever document they are in."""
    n = len(h) - k + 1
    if n <= 0:
        return np.zeros(0, dtype=U64)
    if k <= 8:
        acc = h[:n] * U64(_Q[which])
        for i in range(1, k):
            acc += h[i : i + n] * U64(_powers_small(which)[i])
        return mix(acc)
    out = np.empty(n, dtype=U64)
    step = (1 << 16) - k
    for a in range(0, n, step):
        b = min(n, a + step)
        part = h[a : b + k - 1]
        sums = np.zeros(len(part) + 1, dtype=U64)
        np.cumsum(part * _QPOW[which][: len(part)], out=sums[1:])
        out[a:b] = mix((sums[k : k + b - a] - sums[: b - a]) * _QINV[which][: b - a])
    return out


def span_hashes(h: np.ndarray, start: np.ndarray, size: np.ndarray, which: int = 0) -> np.ndarray:
    """Hash of size[i] words from start[i] on."""
    q = _Q[which]
    sums = np.zeros(len(h) + 1, dtype=U64)
    np.cumsum(h * powers(q, len(h))[: len(h)], out=sums[1:])
    return mix((sums[start + size] - sums[start]) * powers(pow(q, -1, 1 << 64), len(h))[start]) if len(start) else np.zeros(0, U64)


def _powers_small(which: int) -> list[int]:
    return [pow(_Q[which], i + 1, 1 << 64) for i in range(8)]


def window_starts(first: np.ndarray, k: int) -> np.ndarray:
    """Mask over word positions: True where k words of one document begin."""
    total = int(first[-1])
    ok = np.zeros(total, dtype=bool)
    counts = np.diff(first)
    big = counts >= k
    if not big.any():
        return ok
    step = np.zeros(total + 1, dtype=np.int64)
    np.add.at(step, first[:-1][big], 1)
    np.add.at(step, first[1:][big] - k + 1, -1)
    return np.cumsum(step[:-1]) > 0


def sliding_min(x: np.ndarray, w: int) -> np.ndarray:
    """Minimum of each w consecutive values, by block-wise prefix and suffix minima."""
    n = len(x) - w + 1
    if n <= 0:
        return x[:0]
    pad = -len(x) % w
    y = np.concatenate([x, np.full(pad, np.iinfo(x.dtype).max, dtype=x.dtype)]).reshape(-1, w)
    pre = np.minimum.accumulate(y, axis=1).ravel()
    suf = np.minimum.accumulate(y[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(suf[:n], pre[w - 1 : w - 1 + n])


def winnow(grams: np.ndarray, w: int) -> np.ndarray:
    """For each window of w grams, the position of its least gram; of equal ones the leftmost. Content alone decides."""
    key = (grams & U64(0xFFFFFFFF00000000)) | np.arange(len(grams), dtype=U64)
    return (sliding_min(key, w) & U64(0xFFFFFFFF)).astype(np.int64)


def slices(batches: Iterator[pa.RecordBatch], text: str, most: int = 1 << 20) -> Iterator[pa.RecordBatch]:
    """Cut batches so that each holds about `most` text bytes (always one document at least)."""
    for b in batches:
        if not b.num_rows:
            continue
        col = b.column(b.schema.get_field_index(text))
        off = buffers(col)[1]
        i = 0
        while i < b.num_rows:
            j = max(i + 1, int(np.searchsorted(off, off[i] + most, "right")) - 1)
            yield b.slice(i, j - i)
            i = j
        del b, col
    give_back()


def give_back() -> None:
    """Return freed memory to the system at a task's end, as the worker waits for other work or is used again."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def flags_from_spans(start: np.ndarray, end: np.ndarray, total: int) -> np.ndarray:
    """Mask of positions covered by any half-open span."""
    step = np.zeros(total + 1, dtype=np.int64)
    np.add.at(step, start, 1)
    np.add.at(step, end, -1)
    return np.cumsum(step[:-1]) > 0


def in_sorted(x: np.ndarray, table: np.ndarray) -> np.ndarray:
    """Mask of the values of x that a sorted array holds."""
    if not len(table):
        return np.zeros(len(x), dtype=bool)
    at = np.searchsorted(table, x)
    at[at == len(table)] = 0
    return table[at] == x
