"""Vectorised text statistics over Arrow string buffers.

Everything here works on one flat byte array and the documents' offsets into it,
so the cost is a few NumPy passes over the bytes and no Python object is made
per word. Memory is bounded by ``slices``: a batch is cut into runs of documents
of about ``SLICE`` bytes (one longer document makes a run of its own).
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa

SLICE = 1 << 20
#: Bytes up to which spans are hashed side by side.
LONG = 1 << 11
_U = np.uint64
#: The odd multiplier of the hashes and the finaliser's constants.
_BASE = 0x9E3779B97F4A7C15
_MIX_1 = 0xBF58476D1CE4E5B9
_MIX_2 = 0x94D049BB133111EB


def mix(h: np.ndarray) -> np.ndarray:
    """A bijective finaliser on 64-bit words."""
    h = h ^ (h >> _U(30))
    h = h * _U(_MIX_1)
    h ^= h >> _U(27)
    h = h * _U(_MIX_2)
    h ^= h >> _U(31)
    return h


def separators(extra: bytes | None = None, *, letters_only: bool = False) -> np.ndarray:
    """A table of 256 flags: True for bytes that stand between words (space and tab to carriage return)."""
    flags = np.zeros(256, dtype=bool)
    flags[[32, 9, 10, 11, 12, 13]] = True
    if letters_only:
        flags[:128] = True
        flags[48:58] = flags[65:91] = flags[97:123] = False
    if extra:
        flags[list(extra)] = True
    return flags


def buffers(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string column; a null is an empty text."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.fill_null("").cast(pa.large_string())
    _, offs, data = column.buffers()
    n = len(column)
    offsets = np.frombuffer(offs, dtype=np.int64)[column.offset : column.offset + n + 1] if n else np.zeros(1, np.int64)
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw, offsets


def slices(raw: np.ndarray, offsets: np.ndarray, most: int = SLICE):
    """Runs of documents (first, last, bytes, offsets from 0)."""
    n, first = len(offsets) - 1, 0
    while first < n:
        last = int(np.searchsorted(offsets, offsets[first] + most, side="right")) - 1
        last = min(n, max(last, first + 1))
        yield first, last, raw[offsets[first] : offsets[last]], offsets[first : last + 1] - offsets[first]
        first = last


def lowered(data: np.ndarray) -> np.ndarray:
    """A-Z in lower case; every other byte unchanged."""
    return np.where((data >= 65) & (data <= 90), data + 32, data).astype(np.uint8)


def spans(inside: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start and end positions of maximal runs of True that do not cross a document's bounds."""
    n = len(inside)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    before = np.empty(n, dtype=bool)
    before[0], before[1:] = False, inside[:-1]
    cuts = offsets[1:-1]
    cuts = cuts[(cuts > 0) & (cuts < n)]
    before[cuts] = False
    starts = np.flatnonzero(inside & ~before)
    after = np.empty(n, dtype=bool)
    after[-1], after[:-1] = False, inside[1:]
    after[cuts - 1] = False
    return starts, np.flatnonzero(inside & ~after) + 1


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """One 64-bit hash per span: its eight-byte words are mixed in one after the other, so no linear relation of bytes cancels.

    All spans advance together by a word a step; those over ``LONG`` bytes are hashed one by one.
    """
    size = ends - starts
    out = mix(size.astype(_U) + _U(_BASE))
    padded = np.concatenate([data, np.zeros(8, dtype=np.uint8)])
    words = np.ndarray(len(data) + 1, dtype="<u8", buffer=padded, strides=(1,))
    left, at, live = size.copy(), starts.copy(), np.flatnonzero((size > 0) & (size <= LONG))
    left, at = left[live], at[live]
    while len(live):
        unused = ((8 - np.minimum(left, 8)) * 8).astype(_U)
        word = (words[at] << unused) >> unused
        out[live] = mix((out[live] ^ word) * _U(_BASE) + word)
        more = left > 8
        live, left, at = live[more], left[more] - 8, at[more] + 8
    for i in np.flatnonzero(size > LONG):
        out[i] = int.from_bytes(hashlib.blake2b(data[starts[i] : ends[i]].tobytes(), digest_size=8).digest(), "little")
    return out


def windows(hashes: np.ndarray, firsts: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all runs of ``width`` consecutive words and the index of each one's first word.

    firsts: per document the index of its first word (and the total at the end).
    """
    n = len(hashes) - width + 1
    if n <= 0:
        return np.zeros(0, _U), np.zeros(0, np.int64)
    acc = hashes[:n].copy()
    for j in range(1, width):
        acc = acc * _U(_BASE) + hashes[j : j + n]
    word_end = np.repeat(firsts[1:], np.diff(firsts))  # of each word's document
    at = np.flatnonzero(np.arange(n) + width <= word_end[:n])
    return mix(acc[at]), at


class Words:
    """Words of a run of documents: spans, hashes, and each document's first word."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray, flags: np.ndarray):
        self.starts, self.ends = spans(~flags[data], offsets)
        self.firsts = np.searchsorted(self.starts, offsets)
        self.hashes = span_hashes(data, self.starts, self.ends)
        self.counts = np.diff(self.firsts)


def shingles(words: Words, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes, sorted within each document, and the documents' offsets.

    A document with fewer words than ``width`` has its whole sequence as one shingle;
    one without words has none.
    """
    n_docs = len(words.firsts) - 1
    hashes, at = windows(words.hashes, words.firsts, width)
    docs = np.repeat(np.arange(n_docs), words.counts)[at] if len(at) else np.zeros(0, np.int64)
    short = np.flatnonzero((words.counts > 0) & (words.counts < width))
    if len(short):
        whole = []
        for d in short:
            acc = _U(len(words.hashes[words.firsts[d] : words.firsts[d + 1]]))
            for h in words.hashes[words.firsts[d] : words.firsts[d + 1]]:
                acc = (acc * _U(_BASE) + h).astype(_U) if isinstance(acc, np.ndarray) else _U((int(acc) * _BASE + int(h)) & 0xFFFFFFFFFFFFFFFF)
            whole.append(acc)
        hashes = np.concatenate([hashes, mix(np.array(whole, dtype=_U))])
        docs = np.concatenate([docs, short])
    order = np.lexsort((hashes, docs))
    hashes, docs = hashes[order], docs[order]
    keep = np.ones(len(hashes), dtype=bool)
    keep[1:] = (hashes[1:] != hashes[:-1]) | (docs[1:] != docs[:-1])
    hashes, docs = hashes[keep], docs[keep]
    return hashes, np.searchsorted(docs, np.arange(n_docs + 1))


def per_span(values: np.ndarray, bounds: np.ndarray, how=np.add) -> np.ndarray:
    """``how`` reduced over values[bounds[i]:bounds[i+1]]; 0 for an empty range."""
    out = np.zeros(len(bounds) - 1, dtype=values.dtype)
    full = np.flatnonzero(np.diff(bounds) > 0)
    if len(full):
        out[full] = how.reduceat(values, bounds[:-1][full])
    return out
