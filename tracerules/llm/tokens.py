"""Token ids of whole texts with a public byte-level BPE vocabulary of the ``tokenizers`` library.

The library encodes each distinct piece of text once per worker; numpy finds the
pieces, looks them up in a table of known ones and copies their ids in place.
``PieceEncoder`` equals the library's own ``encode`` on every text: a document that
holds code points beyond the checked range, or the text of one of the vocabulary's
added tokens, is encoded whole by the library.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import regex
from tokenizers import Tokenizer

from tracerules.llm.words import Chunk, chunks, mix

#: Id appended to every document.
END_ID = 2
#: Pieces remembered by a worker before it starts anew.
KNOWN_PIECES = 1 << 19
#: Bytes of text encoded at once.
TEXT_BYTES = 2 << 20
#: Documents with a code point from here on are encoded whole by the library.
PLAIN_FROM = 0x3000
#: Longest piece that two words of 64 bits hold beside its size.
SHORT = 15
#: The suffixes that byte-level BPE splits off after an apostrophe.
SUFFIXES = ("s", "t", "re", "ve", "m", "ll", "d")

SPACE, LETTER, NUMBER, OTHER = 0, 1, 2, 3
_ALL = np.uint64(0xFFFFFFFFFFFFFFFF)
_SPREAD = np.uint64(0x9E3779B97F4A7C15)


def default_tokenizer_path() -> str:
    from tracerules import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def _classes() -> np.ndarray:
    out = np.full(PLAIN_FROM + 1, OTHER, np.uint8)
    for kind, pattern in ((SPACE, r"\p{White_Space}"), (LETTER, r"\p{L}"), (NUMBER, r"\p{N}")):
        for m in regex.finditer(pattern, "".join(map(chr, range(PLAIN_FROM)))):
            out[m.start()] = kind
    return out


def short_keys(data: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two words that hold a piece of at most ``SHORT`` bytes and its size, so that equal words mean equal pieces."""
    padded = np.concatenate([data, np.zeros(16, np.uint8)])
    eight = np.ndarray(shape=(len(data) + 9,), dtype="<u8", buffer=padded.data, strides=(1,))
    head = eight[starts] & (_ALL >> (np.uint64(8) * (8 - np.minimum(sizes, 8)).astype(np.uint64)))
    rest = np.maximum(sizes - 8, 0).astype(np.uint64)
    tail = eight[starts + 8] & ((np.uint64(1) << (np.uint64(8) * rest)) - np.uint64(1))
    return head, tail | (sizes.astype(np.uint64) << np.uint64(56))


class PieceTable:
    """Numbers of known pieces by their two words: an open-addressing hash table whose steps are whole-array operations."""

    def __init__(self, slots: int = 1 << 16) -> None:
        self.size = 0
        self._open(slots)

    def _open(self, slots: int) -> None:
        self.mask = np.uint64(slots - 1)
        self.keys = np.zeros((slots, 2), np.uint64)
        self.number = np.full(slots, -1, np.int32)

    def _first(self, head: np.ndarray, tail: np.ndarray) -> np.ndarray:
        return (mix(head ^ (tail * _SPREAD)) & self.mask).astype(np.int64)

    def find(self, head: np.ndarray, tail: np.ndarray) -> np.ndarray:
        """The pieces' numbers; -1 for pieces not known."""
        slot = self._first(head, tail)
        out = self.number[slot]
        held = self.keys[slot]
        wrong = np.flatnonzero((out >= 0) & ((held[:, 0] != head) | (held[:, 1] != tail)))
        while len(wrong):
            slot[wrong] = (slot[wrong] + 1) & int(self.mask)
            at = slot[wrong]
            out[wrong] = self.number[at]
            held = self.keys[at]
            wrong = wrong[(out[wrong] >= 0) & ((held[:, 0] != head[wrong]) | (held[:, 1] != tail[wrong]))]
        return out

    def add(self, head: np.ndarray, tail: np.ndarray, numbers: np.ndarray) -> None:
        """Distinct pieces that are not in the table."""
        if 2 * (self.size + len(head)) > len(self.number):
            held = np.flatnonzero(self.number >= 0)
            old, own = self.keys[held], self.number[held]
            slots = len(self.number)
            while 2 * (self.size + len(head)) > slots:
                slots *= 2
            self._open(slots)
            self._put(old[:, 0], old[:, 1], own)
        self._put(head, tail, numbers)
        self.size += len(head)

    def _put(self, head: np.ndarray, tail: np.ndarray, numbers: np.ndarray) -> None:
        slot = self._first(head, tail)
        left = np.arange(len(head))
        while len(left):
            free = left[self.number[slot[left]] < 0]
            # Of several for one slot the last write stays.
            self.number[slot[free]] = numbers[free]
            won = free[self.number[slot[free]] == numbers[free]]
            self.keys[slot[won], 0], self.keys[slot[won], 1] = head[won], tail[won]
            left = left[self.number[slot[left]] != numbers[left]]
            slot[left] = (slot[left] + 1) & int(self.mask)


class PieceEncoder:
    def __init__(self, path: str) -> None:
        self.library = Tokenizer.from_file(path)
        self.added = [t.content.encode() for t in self.library.get_added_tokens_decoder().values()]
        self.classes = _classes()
        self._forget()

    def _forget(self) -> None:
        self.table = PieceTable()
        self.long: dict[bytes, int] = {}
        self.flat = np.zeros(1 << 16, np.uint32)
        self.where = np.zeros(1 << 16, np.int32)
        self.sizes = np.zeros(1 << 16, np.int32)
        self.pieces = self.used = 0

    def _learn(self, pieces: list[bytes]) -> np.ndarray:
        """Encode new pieces in one call, and give them numbers; ``word_ids`` tells which piece a token is of."""
        found = self.library.encode([p.decode() for p in pieces], is_pretokenized=True, add_special_tokens=False)
        ids = np.array(found.ids, np.uint32)
        sizes = np.bincount(np.array(found.word_ids, np.int64), minlength=len(pieces)) if len(ids) else np.zeros(len(pieces), np.int64)
        first, n = self.pieces, len(pieces)
        while self.used + len(ids) > len(self.flat):
            self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
        while first + n > len(self.where):
            self.where = np.concatenate([self.where, np.zeros_like(self.where)])
            self.sizes = np.concatenate([self.sizes, np.zeros_like(self.sizes)])
        self.flat[self.used : self.used + len(ids)] = ids
        self.where[first : first + n] = self.used + np.cumsum(sizes) - sizes
        self.sizes[first : first + n] = sizes
        self.used += len(ids)
        self.pieces += n
        return np.arange(first, first + n, dtype=np.int32)

    def _numbers(self, data: np.ndarray, body: bytes, starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """Number of every piece; new ones are learned."""
        if self.pieces > KNOWN_PIECES:
            self._forget()
        out = np.empty(len(starts), np.int32)
        is_long = sizes > SHORT
        short = np.flatnonzero(~is_long)
        head, tail = short_keys(data, starts[short], sizes[short])
        found = self.table.find(head, tail)
        if len(miss := np.flatnonzero(found < 0)):
            order = miss[np.lexsort((head[miss], tail[miss]))]
            new = np.ones(len(order), bool)
            new[1:] = (head[order[1:]] != head[order[:-1]]) | (tail[order[1:]] != tail[order[:-1]])
            lead = order[new]
            numbers = self._learn([body[a : a + n] for a, n in zip(starts[short[lead]].tolist(), sizes[short[lead]].tolist(), strict=True)])
            self.table.add(head[lead], tail[lead], numbers)
            found[order] = numbers[np.cumsum(new) - 1]
        out[short] = found
        if len(at := np.flatnonzero(is_long)):
            own = [body[a : a + n] for a, n in zip(starts[at].tolist(), sizes[at].tolist(), strict=True)]
            fresh = list(dict.fromkeys(p for p in own if p not in self.long))
            if fresh:
                self.long.update(zip(fresh, self._learn(fresh).tolist(), strict=True))
            out[at] = [self.long[p] for p in own]
        return out

    def _starts(self, codes: np.ndarray, docs: np.ndarray) -> np.ndarray:
        """Characters at which a piece starts; ``docs``: the documents' first characters, and the end."""
        n = len(codes)
        kind = self.classes[np.minimum(codes, PLAIN_FROM)]
        begin = np.zeros(n + 1, bool)
        begin[docs] = True
        start = begin[:n].copy()
        start[1:] |= kind[1:] != kind[:-1]
        # The last blank before other text stands alone; a plain space joins what follows it.
        lone = np.flatnonzero((kind[:-1] == SPACE) & (kind[1:] != SPACE) & ~begin[1:n])
        start[lone] = True
        start[lone[codes[lone] == 32] + 1] = False
        for at in np.flatnonzero((codes == 39) & start):
            end = int(docs[np.searchsorted(docs, at, side="right")])
            after = "".join(map(chr, codes[at + 1 : min(at + 3, end)]))
            for s in SUFFIXES:
                if after.startswith(s):
                    start[at + 1] = False
                    if len(s) == 2:
                        start[at + 2] = False
                    if at + 1 + len(s) < n:
                        start[at + 1 + len(s)] = True
                    break
        return np.flatnonzero(start)

    def encode(self, chunk: Chunk) -> tuple[np.ndarray, np.ndarray]:
        """All ids of the chunk's documents, and where each document's ids begin (one more entry at the end)."""
        data, offsets = chunk.data, chunk.offsets
        if not len(data):
            return np.zeros(0, np.uint32), np.zeros(len(offsets), np.int64)
        body = data.tobytes()
        codes = np.frombuffer(body.decode().encode("utf-32-le"), np.uint32)
        lead = np.flatnonzero((data & 0xC0) != 0x80) if len(codes) != len(data) else None
        docs = offsets if lead is None else np.searchsorted(lead, offsets)
        starts = self._starts(codes, docs)
        at = starts if lead is None else lead[starts]
        entry = self._numbers(data, body, at, np.diff(at, append=len(data)))
        sizes = self.sizes[entry]
        total = np.concatenate([[0], np.cumsum(sizes)])
        ids = self.flat[np.repeat(self.where[entry] - total[:-1], sizes) + np.arange(total[-1])]
        bounds = total[np.searchsorted(at, offsets)]
        places = np.flatnonzero(data >= 0xE3)
        places = np.concatenate([places, *[[m.start() for m in regex.finditer(regex.escape(t), body)] for t in self.added]]).astype(np.int64)
        hard = np.unique(np.searchsorted(offsets, places, side="right") - 1)
        return self._plain(chunk, ids, bounds, hard) if len(hard) else (ids, bounds)

    def _plain(self, chunk: Chunk, ids: np.ndarray, bounds: np.ndarray, hard: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        out = [ids[bounds[i] : bounds[i + 1]] for i in range(chunk.size)]
        for i in hard:
            text = chunk.data[chunk.offsets[i] : chunk.offsets[i + 1]].tobytes().decode()
            out[i] = np.array(self.library.encode(text, add_special_tokens=False).ids, np.uint32)
        return np.concatenate(out), np.concatenate([[0], np.cumsum([len(x) for x in out])])


_ENCODERS: dict[str, PieceEncoder] = {}


def encoder(path: str) -> PieceEncoder:
    """One encoder per worker process and vocabulary."""
    if path not in _ENCODERS:
        _ENCODERS[path] = PieceEncoder(path)
    return _ENCODERS[path]


@dataclass
class Tokens:
    """Little-endian uint32 ids, end ids included, of rows ``first`` to ``first + size - 1``; row i's begin at ``bounds[i]``."""

    first: int
    ids: np.ndarray
    bounds: np.ndarray

    @property
    def size(self) -> int:
        return len(self.bounds) - 1

    def of(self, i: int) -> np.ndarray:
        return self.ids[self.bounds[i] : self.bounds[i + 1]]

    def crcs(self, starts: np.ndarray, ends: np.ndarray) -> list[int]:
        """Unsigned crc32 of the ids of each interval."""
        raw = memoryview(self.ids).cast("B")
        return [zlib.crc32(raw[a:b]) for a, b in zip((4 * starts).tolist(), (4 * ends).tolist(), strict=True)]


def encoded(texts: pa.Array, path: str) -> Iterator[Tokens]:
    """Ids of all texts, some rows at a time; null is the empty text."""
    own = encoder(path)
    for chunk in chunks(texts, TEXT_BYTES):
        ids, bounds = own.encode(chunk)
        # Every document's end id comes after the ids of its text.
        out = np.empty(len(ids) + chunk.size, "<u4")
        ends = bounds[1:] + np.arange(chunk.size)
        text = np.ones(len(out), bool)
        text[ends] = False
        out[text] = ids
        out[ends] = END_ID
        yield Tokens(chunk.first, out, np.append(0, ends + 1))


def crc(ids: np.ndarray) -> int:
    return zlib.crc32(ids.tobytes())
