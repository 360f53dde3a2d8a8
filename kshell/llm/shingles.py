"""Hashed word sequences of whole texts, a batch at a time in NumPy."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash

from kshell.llm import common

_FOLD = np.arange(256, dtype=np.uint8)
_FOLD[9:14] = 32  # U+0009-000D
_LOWER = _FOLD.copy()
_LOWER[65:91] += 32  # A-Z


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser of 64-bit integers."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def folded(texts: pa.Array, lower: bool) -> pa.Array:
    """Texts with white space U+0009-000D as spaces and, if asked, A-Z as a-z; other bytes stay."""
    if not len(texts):
        return texts
    _, offsets, data = texts.buffers()
    if data is None:
        return texts
    at = np.frombuffer(offsets, dtype=np.int64)[texts.offset : texts.offset + len(texts) + 1]
    raw = (_LOWER if lower else _FOLD)[np.frombuffer(data, dtype=np.uint8)[at[0] : at[-1]]]
    return pa.LargeStringArray.from_buffers(len(texts), pa.py_buffer(at - at[0]), pa.py_buffer(raw))


def word_hashes(texts: pa.Array, lower: bool) -> tuple[np.ndarray, np.ndarray]:
    """(64-bit hash of each word, offsets of rows): words are runs of bytes other than white space."""
    offsets, codes, distinct = common.split_units(folded(texts, lower))
    words = distinct.to_pylist()
    each = np.fromiter((xxhash.xxh3_64_intdigest(w) for w in words), dtype=np.uint64, count=len(words))
    keep = np.ones(len(codes), dtype=bool)
    if "" in words:
        keep = codes != words.index("")
    acc = np.zeros(len(codes) + 1, dtype=np.int64)
    np.cumsum(keep, out=acc[1:])
    return each[codes[keep]] if len(words) else np.zeros(0, np.uint64), acc[offsets] if len(offsets) else np.zeros(1, np.int64)


def gram_hashes(words: np.ndarray, k: int) -> np.ndarray:
    """Hash of the ``k`` words from each place on (rows run into each other; the caller cuts)."""
    n = max(0, len(words) - k + 1)
    acc = np.zeros(n, dtype=np.uint64)
    for i in range(k):
        acc = acc * np.uint64(0x9E3779B97F4A7C15) + words[i : i + n]
        acc ^= acc >> np.uint64(29)
    return mixed(acc)


def digest(array: np.ndarray) -> tuple[int, int]:
    """128 bits of a NumPy array as two signed integers."""
    d = xxhash.xxh3_128_digest(np.ascontiguousarray(array).view(np.uint8).data) if len(array) else xxhash.xxh3_128_digest(b"")
    a, b = np.frombuffer(d, dtype="<i8")
    return int(a), int(b)


def shingle_sets(texts: pa.Array, k: int = 3) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each text; a text of fewer words has its whole sequence as one."""
    words, offsets = word_hashes(texts, lower=True)
    grams = gram_hashes(words, k)
    out = []
    for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True):
        if b - a >= k:
            out.append(np.unique(grams[a : b - k + 1]))
        elif b > a:
            out.append(mixed(gram_hashes(words[a:b], b - a) + np.uint64(b - a)))
        else:
            out.append(np.zeros(0, np.uint64))
    return out
