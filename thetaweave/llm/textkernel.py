"""Vectorised text work on Arrow buffers: words, word hashes, n-gram hashes.

Everything here is numpy over the UTF-8 bytes of a bounded chunk of rows, so the memory of
a Python worker depends on the chunk size and the longest single text, not on the table.
Null texts count as empty.  All delimiters are ASCII, so bytes from 0x80 on are word bytes.
"""

from __future__ import annotations

import ctypes
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

CHUNK_BYTES = 1 << 19

U64 = np.uint64


def mix(x: np.ndarray) -> np.ndarray:
    """Finalizer with full avalanche on 64-bit words."""
    x = x.astype(U64, copy=True)
    x ^= x >> U64(30)
    x *= U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


def keys(n: int, seed: int) -> np.ndarray:
    """n pseudo-random odd 64-bit numbers."""
    step = np.arange(1, n + 1, dtype=U64) * U64(0x9E3779B97F4A7C15) + U64(seed * 0x632BE59BD9B4E019 % 2**64)
    return mix(step) | U64(1)


def byte_table(delimiters: list[tuple[int, int]]) -> np.ndarray:
    """True for word bytes; delimiters are closed byte ranges."""
    table = np.ones(256, bool)
    for lo, hi in delimiters:
        table[lo : hi + 1] = False
    return table


BLANK_WORDS = byte_table([(0x20, 0x20), (0x09, 0x0D)])
ALNUM_WORDS = byte_table([(0x00, 0x2F), (0x3A, 0x60), (0x7B, 0x7F)])
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


@dataclass
class Texts:
    """The texts of some rows: bytes end to end, and n + 1 offsets."""

    data: np.ndarray
    offs: np.ndarray

    @property
    def n(self) -> int:
        return len(self.offs) - 1

    def raw(self, i: int) -> bytes:
        return self.data[self.offs[i] : self.offs[i + 1]].tobytes()


def texts_of(column: pa.Array) -> Texts:
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = pc.fill_null(column, "")
    wide = pa.types.is_large_string(column.type)
    _, offs, data = column.buffers()
    offs = np.frombuffer(offs, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64) if len(column) else np.zeros(1, np.int64)
    data = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return Texts(data[offs[0] : offs[-1]], offs - offs[0])


def release() -> None:
    """Give freed memory back to the system: workers live on between tasks, and what they keep adds up."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # another C library
        pass


def released(run):
    """A kernel that gives memory back when its task ends."""

    def whole(batches):
        try:
            yield from run(batches)
        finally:
            release()

    return whole


def chunks(batches: Iterator[pa.RecordBatch], text: str = "text", limit: int = CHUNK_BYTES) -> Iterator[tuple[pa.RecordBatch, Texts]]:
    """Slices of the batches with at most `limit` text bytes each, or one row."""
    for n, batch in enumerate(batches):
        if n % 4 == 3:
            release()
        if not batch.num_rows:
            continue
        whole = texts_of(batch.column(batch.schema.get_field_index(text)))
        at = 0
        while at < batch.num_rows:
            to = int(np.searchsorted(whole.offs, whole.offs[at] + limit, side="right")) - 1
            to = min(max(to, at + 1), batch.num_rows)
            offs = whole.offs[at : to + 1]
            yield batch.slice(at, to - at), Texts(whole.data[offs[0] : offs[-1]], offs - offs[0])
            at = to
        del whole, batch
    release()


@dataclass
class Words:
    """Words of some texts in order; first[i]:first[i+1] are those of text i."""

    data: np.ndarray
    start: np.ndarray
    end: np.ndarray
    doc: np.ndarray
    first: np.ndarray

    def raw(self, w: int) -> bytes:
        return self.data[self.start[w] : self.end[w]].tobytes()

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.first)


def split_words(texts: Texts, table: np.ndarray, lower: bool = False) -> Words:
    data = LOWER[texts.data] if lower else texts.data
    inside = table[data]
    edge = np.zeros(len(data) + 1, bool)
    edge[texts.offs] = True
    before = np.zeros(len(data), bool)
    before[1:] = inside[:-1]
    start = np.flatnonzero(inside & (~before | edge[:-1]))
    after = np.zeros(len(data), bool)
    after[:-1] = inside[1:]
    end = np.flatnonzero(inside & (~after | edge[1:])) + 1
    first = np.searchsorted(start, texts.offs)
    doc = np.repeat(np.arange(texts.n), np.diff(first))
    return Words(data, start, end, doc, first)


_BYTES = {}


def hash_words(words: Words, seed: int = 0) -> np.ndarray:
    """A 64-bit hash of each word's bytes: random byte values times random place values."""
    if not len(words.start):
        return np.zeros(0, U64)
    lens = words.end - words.start
    most = int(lens.max())
    if seed not in _BYTES:
        _BYTES[seed] = keys(256, 2 * seed + 1)
    if len(_BYTES.get(("places", seed), ())) < most:
        _BYTES["places", seed] = keys(max(most, 1024), 2 * seed + 2)
    values, places = _BYTES[seed], _BYTES["places", seed]
    heads = np.zeros(len(lens), np.int64)
    np.cumsum(lens[:-1], out=heads[1:])
    total = int(heads[-1] + lens[-1])
    place = np.arange(total)
    at = place + np.repeat(words.start - heads, lens)
    place -= np.repeat(heads, lens)
    product = values[words.data[at]] * places[place]
    return mix(np.add.reduceat(product, heads) + lens.astype(U64) * U64(0xD6E8FEB86659FD93))


def ngrams(hashes: np.ndarray, k: int, seed: int = 0) -> np.ndarray:
    """Hashes of k consecutive words, by the place of the first; the caller masks text borders."""
    if len(hashes) < k:
        return np.zeros(0, U64)
    odd = keys(k, 1000 + 100 * seed + k)
    out = np.zeros(len(hashes) - k + 1, U64)
    for j in range(k):
        out += hashes[j : len(hashes) - k + 1 + j] * odd[j]
    return mix(out)


def within(words: Words, k: int) -> np.ndarray:
    """True where k consecutive words lie in one text."""
    if len(words.doc) < k:
        return np.zeros(0, bool)
    return words.doc[: len(words.doc) - k + 1] == words.doc[k - 1 :]


def cover(length: int, starts: np.ndarray, width) -> np.ndarray:
    """True at the places that some [start, start + width) covers."""
    step = np.zeros(length + 1, np.int64)
    np.add.at(step, starts, 1)
    np.add.at(step, starts + width, -1)
    return np.cumsum(step[:-1]) > 0


def runs(mask: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the maximal runs of True."""
    edge = np.diff(np.concatenate([[0], mask.astype(np.int8), [0]]))
    return np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)


def signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)
