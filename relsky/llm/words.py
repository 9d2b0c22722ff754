"""Texts as runs of distinct words, so that work per word is done once per batch."""

from __future__ import annotations

from itertools import islice

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

CACHED_WORDS = 250_000
LONGEST_CACHED = 64  # characters; with the number of words a bound on the cache in bytes


def split_words(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, pa.Array]:
    """(word numbers, where each text's words begin, distinct words); splits at ASCII white space.
    The empty string may occur as a word and stands for nothing."""
    lists = pc.ascii_split_whitespace(pc.fill_null(texts, ""))
    offsets = lists.offsets.to_numpy()
    coded = lists.flatten().dictionary_encode()
    return coded.indices.to_numpy(), (offsets - offsets[0]).astype(np.int64), coded.dictionary


def gather(codes: np.ndarray, starts: np.ndarray, lengths: np.ndarray, flat: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Concatenate the runs of ``flat`` that the codes name; also the running length before each code."""
    n = lengths[codes]
    before = np.concatenate([[0], np.cumsum(n)])
    index = np.repeat(starts[codes] - before[:-1], n) + np.arange(before[-1])
    return flat[index], before


def packed(runs: list[bytes], kind) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(starts, lengths, values) of the runs, for ``gather``."""
    lengths = np.fromiter(map(len, runs), np.int64, len(runs)) // np.dtype(kind).itemsize
    return np.cumsum(lengths) - lengths, lengths, np.frombuffer(b"".join(runs), kind)


class WordCache:
    """Results for words, kept up to a bound (the words met first, which are the common ones)."""

    def __init__(self, compute, most: int = CACHED_WORDS):
        self.compute, self.most, self.known = compute, most, {}

    def get(self, words: list[str]) -> list:
        known = self.known
        new = [w for w in words if w not in known]
        results = dict(zip(new, self.compute(new), strict=True))
        out = [known[w] if w in known else results[w] for w in words]
        room = self.most - len(known)
        if room > 0:
            known.update(islice(((w, r) for w, r in results.items() if len(w) <= LONGEST_CACHED), room))
        return out
