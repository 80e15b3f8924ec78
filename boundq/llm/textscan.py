"""Vectorised word scanning of Arrow string columns.

Texts are looked at as UTF-8 bytes. Both word patterns in use are classes of ASCII bytes plus "all other
bytes", so word borders found on bytes are the borders of the code-point patterns. A batch is cut into chunks
of whole documents of about ``CHUNK`` bytes, so that memory is bounded by the longest document.
"""

from __future__ import annotations

import ctypes
import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

CHUNK = 1 << 19
#: Words longer than this (bytes) are hashed one by one.
LONG_WORD = 128

_U = np.uint64
_K1, _K2, _Q = _U(0xBF58476D1CE4E5B9), _U(0x94D049BB133111EB), _U(0x9E3779B97F4A7C15)

LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

#: [^\x20\x09-\x0D]+
NON_SPACE = np.ones(256, dtype=bool)
NON_SPACE[9:14] = False
NON_SPACE[32] = False

#: [^\x00-\x2F\x3A-\x60\x7B-\x7F]+ : digits, a-z and everything beyond ASCII
WORDS = np.zeros(256, dtype=bool)
WORDS[48:58] = True
WORDS[97:123] = True
WORDS[128:] = True

_MASKS = np.array([(1 << (8 * k)) - 1 for k in range(8)] + [(1 << 64) - 1], dtype=np.uint64)


try:
    _trim = ctypes.CDLL(None).malloc_trim
except (OSError, AttributeError):  # not the GNU library
    _trim = None


def give_back() -> None:
    """Returns freed memory to the system: a worker lives on between tasks, beside an executor that needs the room."""
    pa.default_memory_pool().release_unused()
    if _trim:
        _trim(0)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scramble of 64-bit values."""
    x = (x ^ (x >> _U(30))) * _K1
    x = (x ^ (x >> _U(27))) * _K2
    return x ^ (x >> _U(31))


def buffers(texts: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and the n + 1 offsets of an Arrow string array; nulls are empty texts."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    if texts.null_count:
        texts = pc.fill_null(texts, "")
    texts = texts.cast(pa.large_string()) if not pa.types.is_large_string(texts.type) else texts
    n = len(texts)
    if not n:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    offs = np.frombuffer(texts.buffers()[1], dtype=np.int64)[texts.offset : texts.offset + n + 1]
    raw = texts.buffers()[2]
    data = np.frombuffer(raw, dtype=np.uint8) if raw is not None and raw.size else np.zeros(0, np.uint8)
    return data[offs[0] : offs[-1]], offs - offs[0]


class Chunk:
    """Some whole documents: ``lo``..``hi`` are their rows in the batch."""

    def __init__(self, data: np.ndarray, offs: np.ndarray, lo: int, hi: int, lower: bool):
        self.lo, self.hi, self.n = lo, hi, hi - lo
        self.offs = offs[lo : hi + 1] - offs[lo]
        size = int(self.offs[-1])
        self.data = np.zeros(size + 8, np.uint8)  # eight bytes more, for loads of whole 64-bit words
        body = data[offs[lo] : offs[hi]]
        self.data[:size] = LOWER[body] if lower else body
        self.size = size

    def words(self, table: np.ndarray) -> None:
        """Sets starts, ends (bytes) of all words, and first: the index of each document's first word (n + 1)."""
        inside = np.zeros(self.size + 1, dtype=bool)
        inside[: self.size] = table[self.data[: self.size]]
        before = np.zeros(self.size + 1, dtype=bool)
        before[1:] = inside[:-1]
        edge = np.zeros(self.size + 1, dtype=bool)
        edge[self.offs] = True
        self.starts = np.flatnonzero(inside & (~before | edge))
        self.ends = np.flatnonzero(before & (~inside | edge))
        self.inside = inside[: self.size]
        self.first = np.searchsorted(self.starts, self.offs)

    def hashes(self) -> np.ndarray:
        """A 64-bit hash of each word's bytes."""
        return hash_spans(self.data, self.starts, self.ends)

    def doc_of_word(self) -> np.ndarray:
        return np.repeat(np.arange(self.n), np.diff(self.first))

    def left(self) -> np.ndarray:
        """For each word, how many words its document has from there on."""
        return np.repeat(self.first[1:], np.diff(self.first)) - np.arange(len(self.starts))

    def word(self, i: int) -> bytes:
        return self.data[self.starts[i] : self.ends[i]].tobytes()


def hash_spans(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Hashes of the byte spans; data has eight spare bytes at the end."""
    size = ends - starts
    h = size.astype(np.uint64) * _Q
    loads = np.lib.stride_tricks.sliding_window_view(data, 8) if len(data) >= 8 else None
    alive, at, most = None, 0, min(int(size.max(initial=0)), LONG_WORD)
    while at < most:
        where = starts if alive is None else starts[alive]
        rest = size if alive is None else size[alive]
        if at:
            where, rest = where + at, rest - at
        block = np.ascontiguousarray(loads[where]).view(np.uint64).reshape(-1) & _MASKS[np.minimum(rest, 8)]
        if alive is None:
            h = mix(h ^ block)
        else:
            h[alive] = mix(h[alive] ^ block)
        keep = rest > 8
        alive = np.flatnonzero(keep) if alive is None else alive[keep]
        at += 8
        if not len(alive):
            break
    for i in np.flatnonzero(size > LONG_WORD):
        h[i] = int.from_bytes(hashlib.blake2b(data[starts[i] : ends[i]].tobytes(), digest_size=8).digest(), "little")
    return h


def windows(h: np.ndarray, width: int) -> np.ndarray:
    """Hash of the ``width`` consecutive values from each place on (len - width + 1 values, none if too few)."""
    n = len(h) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out, have, part, span = None, 0, h, 1
    factor = np.array([_Q])
    while True:  # doubling: part covers `span` values
        if width & span:
            if out is None:
                out, have = part, span
            else:
                m = min(len(out), len(part) - have)
                out = out[:m] * factor + part[have : have + m]
                have += span
        if span * 2 > width:
            break
        m = len(part) - span
        part = part[:m] * factor + part[span : span + m]
        factor = factor * factor
        span *= 2
    return mix(out[:n] ^ _U(width))


def chunks(texts: pa.Array, lower: bool, limit: int = CHUNK) -> Iterator[Chunk]:
    """The documents of an Arrow string array in chunks of about ``limit`` bytes."""
    data, offs = buffers(texts)
    lo, n = 0, len(offs) - 1
    while lo < n:
        hi = int(np.searchsorted(offs, offs[lo] + limit, side="right")) - 1
        hi = min(n, max(hi, lo + 1))
        yield Chunk(data, offs, lo, hi, lower)
        lo = hi
    give_back()


def strings(batch: pa.RecordBatch, name: str) -> pa.Array:
    """A column as strings; any other type is cast."""
    col = batch.column(batch.schema.get_field_index(name))
    return col if pa.types.is_string(col.type) or pa.types.is_large_string(col.type) else col.cast(pa.string())
