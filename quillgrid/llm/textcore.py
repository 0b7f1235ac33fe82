"""Shared text primitives: slicing of Arrow batches, and vectorised hashing of words and shingles.

A word is a run of bytes other than space and U+0009..U+000D. Hashes are 64-bit and equal
on every machine; they depend on the word's UTF-8 bytes only.
"""

from __future__ import annotations

import contextlib
import ctypes
import gc
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

WORD = r"[^\x20\x09-\x0D]+"
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)
_POWERS: dict[str, np.ndarray] = {}


_HELD: dict = {}


def release() -> None:
    """Free what operators hold in this worker process (vocabularies, models, recent words), and give the memory back to the system.

    Workers are used again by the next operator's tasks, which call this or held() first.
    """
    for holder in _HELD.values():
        holder.forget()
    _HELD.clear()
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # other C libraries return memory on their own
        ctypes.CDLL("libc.so.6").malloc_trim(0)


def held(key, make):
    """The one object that operators hold in a worker process: that of ``key``, made if another one or none is there."""
    if key not in _HELD:
        release()
        _HELD[key] = make()
    return _HELD[key]


def unused(name: str, *frames) -> str:
    """``name``, with underscores added until no column of the frames is called so."""
    taken = {c.lower() for f in frames for c in f.columns}
    while name.lower() in taken:
        name += "_"
    return name


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit integers (the usual xor-multiply finaliser)."""
    x = np.asarray(x, np.uint64)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _powers(kind: str, base: int, n: int) -> np.ndarray:
    have = _POWERS.get(kind)
    if have is None or len(have) < n:
        have = np.full(max(n, 1 << 20), base, np.uint64)
        have[0] = 1
        _POWERS[kind] = have = np.cumprod(have, dtype=np.uint64)
    return have[:n]


def slices(batches: Iterator[pa.RecordBatch], text_at: str, most: int = 1 << 20) -> Iterator[tuple[pa.RecordBatch, list]]:
    """Cut batches into runs of about ``most`` bytes of text; yield each with its texts (None kept)."""
    for batch in batches:
        texts = batch.column(batch.schema.get_field_index(text_at)).to_pylist()
        begin, size = 0, 0
        for i, t in enumerate(texts):
            size += len(t) if t else 0
            if size >= most:
                yield batch.slice(begin, i + 1 - begin), texts[begin : i + 1]
                begin, size = i + 1, 0
        if begin < len(texts):
            yield batch.slice(begin), texts[begin:]


def joined(texts: list, lower: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """All texts' bytes with a space after each, and where each begins (with the end as last entry)."""
    raw = [t.encode() if t else b"" for t in texts]
    buf = b" ".join([b"", *raw, b""]) if raw else b" "
    if lower:
        buf = buf.translate(_LOWER)
    begins = np.cumsum([1, *[len(r) + 1 for r in raw]])
    return np.frombuffer(buf, np.uint8), begins


def word_bounds(arr: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of words in a byte array that begins and ends with a space."""
    inside = ~_SPACE[arr]
    edge = np.flatnonzero(inside[1:] != inside[:-1]) + 1
    return edge[0::2], edge[1::2]


def span_hashes(arr: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A hash of the bytes of each span, whatever its place."""
    n = len(arr)
    prefix = np.zeros(n + 1, np.uint64)
    np.cumsum((arr.astype(np.uint64) + np.uint64(1)) * _powers("up", _BASE, n), out=prefix[1:])
    value = (prefix[ends] - prefix[starts]) * _powers("down", _INVERSE, n + 1)[starts]
    return mix64(value ^ ((ends - starts).astype(np.uint64) << np.uint64(56)))


def hashed_words(texts: list, lower: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words of all texts in order, and each text's first word (with the end as last entry)."""
    arr, begins = joined(texts, lower)
    starts, ends = word_bounds(arr)
    return span_hashes(arr, starts, ends), np.searchsorted(starts, begins)


def shingles(words: np.ndarray, width: int = 5) -> np.ndarray:
    """The distinct hashed runs of ``width`` words of one text, sorted; a shorter text is one run, an empty one none."""
    n = len(words)
    if not n:
        return words[:0]
    k = min(width, n)
    out = np.full(n - k + 1, k, np.uint64)
    for j in range(k):
        out = mix64(out * np.uint64(0x2545F4914F6CDD1D) + words[j : n - k + 1 + j])
    return np.unique(out)
