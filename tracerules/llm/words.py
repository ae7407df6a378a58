"""Vectorised word splitting and hashing over Arrow string columns.

A chunk of documents is one byte array; words are runs of word bytes that never
cross a document's end.  No step loops over words in Python.
"""

from __future__ import annotations

import ctypes
import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

#: Bytes of text handled at once; longer documents make longer chunks.
CHUNK_BYTES = 2 << 20
#: Words longer than this are hashed one at a time.
LONG_WORD = 64

LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

#: Word bytes of the decontamination contract: digits, letters and everything beyond ASCII.
ALNUM = np.zeros(256, dtype=bool)
ALNUM[48:58] = ALNUM[65:91] = ALNUM[97:123] = ALNUM[128:] = True

#: Word bytes of the near-duplicate contract: all but space and the control blanks.
NOT_BLANK = np.ones(256, dtype=bool)
NOT_BLANK[32] = False
NOT_BLANK[9:14] = False

_M1, _M2, _M3 = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB))


def mix(h: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit moves every output bit."""
    h = (h ^ (h >> np.uint64(30))) * _M2
    h = (h ^ (h >> np.uint64(27))) * _M3
    return h ^ (h >> np.uint64(31))


@dataclass
class Chunk:
    """Documents ``first .. first + len(offsets) - 2`` of a batch as one byte array."""

    first: int
    data: np.ndarray
    offsets: np.ndarray

    @property
    def size(self) -> int:
        return len(self.offsets) - 1


try:
    _TRIM = ctypes.CDLL(None).malloc_trim
except (AttributeError, OSError):  # another C library
    _TRIM = None


def tidy() -> None:
    """Give freed memory back, so that workers that live on don't hold what a batch once took."""
    pa.default_memory_pool().release_unused()
    if _TRIM is not None:
        _TRIM(0)


def chunks(texts: pa.Array, limit: int = CHUNK_BYTES) -> Iterator[Chunk]:
    """Cut a string column in chunks of whole documents; null reads as empty."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    if texts.null_count:
        texts = texts.fill_null("")
    n = len(texts)
    if not n:
        return
    wide = pa.types.is_large_string(texts.type)
    _, where, body = texts.buffers()
    offsets = np.frombuffer(where, dtype=np.int64 if wide else np.int32)[texts.offset : texts.offset + n + 1].astype(np.int64)
    data = np.frombuffer(body, dtype=np.uint8) if body is not None else np.zeros(0, np.uint8)
    lo = 0
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + limit, side="right")) - 1)
        hi = min(hi, n)
        yield Chunk(lo, data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo])
        lo = hi
    tidy()


def spans(chunk: Chunk, is_word: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of words in the chunk, and where each document's words begin (one more entry at the end)."""
    w = is_word[chunk.data]
    if not len(w):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(chunk.size + 1, np.int64)
    start, end = w.copy(), w.copy()
    start[1:] &= ~w[:-1]
    end[:-1] &= ~w[1:]
    inner = chunk.offsets[(chunk.offsets > 0) & (chunk.offsets < len(w))]
    start[inner] = w[inner]
    end[inner - 1] = w[inner - 1]
    starts, ends = np.flatnonzero(start), np.flatnonzero(end) + 1
    return starts, ends, np.searchsorted(starts, chunk.offsets)


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hash of each byte span; equal bytes give equal hashes in every process."""
    sizes = ends - starts
    out = sizes.astype(np.uint64) * _M1
    if not len(starts):
        return out
    padded = np.concatenate([data, np.zeros(8, np.uint8)])
    eight = np.ndarray(shape=(len(data) + 1,), dtype="<u8", buffer=padded.data, strides=(1,))
    short = np.minimum(sizes, LONG_WORD)
    rows = np.arange(len(starts))
    for step in range(0, int(short.max()), 8):
        if step:
            rows = rows[short[rows] > step]
        left = np.minimum(short[rows] - step, 8).astype(np.uint64)
        keep = np.uint64(0xFFFFFFFFFFFFFFFF) >> (np.uint64(64) - np.uint64(8) * left)
        h = (out[rows] ^ (eight[starts[rows] + step] & keep)) * _M1
        out[rows] = h ^ (h >> np.uint64(29))
    for i in np.flatnonzero(sizes > LONG_WORD):
        out[i] = np.frombuffer(hashlib.blake2b(data[starts[i] : ends[i]].tobytes(), digest_size=8).digest(), "<u8")[0]
    return mix(out)


def unique_words(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, list[bytes]]:
    """Code of each span and the distinct spans' bytes in order of code."""
    if not len(starts):
        return np.zeros(0, np.int64), []
    cuts = np.empty(2 * len(starts) + 1, np.int64)
    cuts[0:-1:2], cuts[1:-1:2], cuts[-1] = starts, ends, len(data)
    kind = pa.large_binary()
    pieces = pa.Array.from_buffers(kind, 2 * len(starts), [None, pa.py_buffer(cuts.tobytes()), pa.py_buffer(data.tobytes())])
    coded = pieces.take(pa.array(np.arange(0, 2 * len(starts), 2))).dictionary_encode()
    return coded.indices.to_numpy(zero_copy_only=False).astype(np.int64), coded.dictionary.to_pylist()
