"""Sets of word shingles as sorted arrays of 64-bit hashes, by text."""

from __future__ import annotations

import numpy as np

from thetaweave.llm.textkernel import BLANK_WORDS, Texts, hash_words, mix, ngrams, split_words, within

SHINGLE = 5


def shingle_sets(texts: Texts, k: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """(values, first): the distinct k-word shingles of text i, ascending, are values[first[i]:first[i+1]].

    A text of fewer words than k, but not none, has its whole word sequence as one shingle.
    """
    words = split_words(texts, BLANK_WORDS, lower=True)
    hashes = hash_words(words)
    grams, ok = ngrams(hashes, k), within(words, k)
    values, owner = grams[ok], words.doc[: len(grams)][ok]
    counts = words.counts
    short = np.flatnonzero((counts > 0) & (counts < k))
    if len(short):
        extra = []
        for d in short.tolist():
            own = hashes[words.first[d] : words.first[d + 1]]
            extra.append(ngrams(own, len(own), seed=9)[0])
        values, owner = np.concatenate([values, np.array(extra, np.uint64)]), np.concatenate([owner, short])
    order = np.lexsort((values, owner)) if len(values) else np.zeros(0, np.int64)
    values, owner = values[order], owner[order]
    new = np.ones(len(values), bool)
    new[1:] = (values[1:] != values[:-1]) | (owner[1:] != owner[:-1])
    values, owner = values[new], owner[new]
    return values, np.searchsorted(owner, np.arange(texts.n + 1))


def set_ids(values: np.ndarray, first: np.ndarray) -> np.ndarray:
    """A 64-bit content address of each set; 0 for the empty one."""
    sizes = np.diff(first)
    out = np.zeros(len(sizes), np.uint64)
    full = np.flatnonzero(sizes)
    if len(full):
        sums = np.add.reduceat(mix(values ^ np.uint64(0xA5A5F00DD00F5A5A)), first[:-1][full])
        out[full] = mix(sums + sizes[full].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1)
    return out
