"""Vectorised text kernels shared by the training-data operators.

Everything here works on a *slice* of documents at once (a few hundred kB of UTF-8), so that the
per-character work runs in numpy and memory stays bounded whatever the size of an Arrow batch.
Whole texts are always processed; a single text longer than a slice simply makes its own slice.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SLICE_BYTES = 1 << 19

_U64 = np.uint64
_R = 0x9E3779B97F4A7C15 | 1
_R_INV = pow(_R, -1, 1 << 64)
_POWERS: dict[str, np.ndarray] = {}

#: A-Z to a-z on UTF-8 bytes; every other byte stays.
ASCII_LOWER = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """R^i and R^-i modulo 2^64 for i < n (grown on demand, kept per worker)."""
    if len(_POWERS.get("up", ())) < n:
        size = max(n, SLICE_BYTES * 2)
        for name, base in (("up", _R), ("down", _R_INV)):
            a = np.full(size, base, _U64)
            a[0] = 1
            _POWERS[name] = np.multiply.accumulate(a)
    return _POWERS["up"][:n], _POWERS["down"][:n]


def mix64(x: np.ndarray) -> np.ndarray:
    """Bijective 64-bit finaliser (the public splitmix64 constants)."""
    x = x ^ (x >> _U64(30))
    x = x * _U64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> _U64(27))
    x = x * _U64(0x94D049BB133111EB)
    return x ^ (x >> _U64(31))


def utf8(text: str | None) -> bytes:
    """UTF-8 of a text; null is empty, lone surrogates are kept as bytes."""
    return (text or "").encode("utf-8", "surrogatepass")


def slices(batch: pa.RecordBatch, column: str = "text", size: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Cuts an Arrow batch into runs of rows of about ``size`` bytes of ``column``."""
    if not batch.num_rows:
        return
    lengths = pc.binary_length(batch.column(column)).fill_null(0).to_numpy(zero_copy_only=False)
    ends = np.cumsum(lengths + 16)
    start = 0
    while start < batch.num_rows:
        base = ends[start - 1] if start else 0
        stop = max(start + 1, int(np.searchsorted(ends, base + size, "right")))
        yield batch.slice(start, stop - start)
        start = stop


def word_hashes(blobs: list[bytes], prefixes: tuple[int, ...] = ()) -> tuple[np.ndarray, ...]:
    """64-bit hashes of the words (runs of non-blank bytes) of each blob, and the offsets of each blob's words.

    With ``prefixes``, then also the hashes of the words' first so many bytes (a shorter word: 0), one array each.
    """
    joined = b"\n".join(blobs) + b"\n"
    data = np.frombuffer(joined, np.uint8)
    blank = _SPACE[data]
    edge = np.flatnonzero(np.diff(np.concatenate(([True], blank)).view(np.int8)))
    starts, ends = edge[::2], edge[1::2]
    up, down = _powers(len(data) + 1)
    run = np.zeros(len(data) + 1, _U64)
    np.cumsum((data.astype(_U64) + _U64(1)) * up[:-1], out=run[1:])
    hashes = mix64((run[ends] - run[starts]) * down[starts] + (ends - starts).astype(_U64))
    heads = np.cumsum([0] + [len(b) + 1 for b in blobs])
    more = [np.where(ends - starts > n, mix64((run[np.minimum(starts + n, ends)] - run[starts]) * down[starts] + _U64(n << 32)), _U64(0)) for n in prefixes]
    return hashes, np.searchsorted(starts, heads), *more


def shingle_sets(texts: list[str | None], width: int = 5) -> list[np.ndarray]:
    """Sorted distinct shingle hashes (uint64) of each text.

    Words are runs of characters outside U+0020 and U+0009-U+000D after lower-casing A-Z. A text of
    fewer than ``width`` words has its whole word sequence as its one shingle; without words: none.
    """
    words, at = word_hashes([utf8(t).translate(ASCII_LOWER) for t in texts])
    k = _U64(0xD6E8FEB86659FD93)
    fold = words.copy()
    n = len(words)
    for i in range(1, width):
        if n > i:
            fold[: n - i] = fold[: n - i] * k + words[i:]
    fold = mix64(fold)
    out = []
    for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
        if b - a >= width:
            own = np.sort(fold[a : b - width + 1])
            out.append(own[np.concatenate(([True], own[1:] != own[:-1]))] if len(own) > 1 else own)
        elif b > a:
            h = np.asarray([b - a], _U64)
            for i in range(a, b):
                h = mix64(h * k + words[i : i + 1])
            out.append(h)
        else:
            out.append(np.empty(0, _U64))
    return out
