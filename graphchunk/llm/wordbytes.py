"""Words of an Arrow batch of texts, and hashes of runs of words.

A word is a run of bytes other than space and 0x09-0x0D, which is what ``bytes.split`` yields; these bytes never occur inside a
multi-byte UTF-8 character, so splitting bytes equals splitting characters.  Words are hashed by XXH64 and runs of words by a tree of
non-linear mixing steps: no sum of powers is involved, in which crafted words could cancel out.  Whoever removes something because of
equal hashes compares the words themselves, or their digests, first.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash

U = np.uint64
GAP = re.compile(rb"[ \t-\r]")
LEFT, RIGHT = U(0x9E3779B97F4A7C15), U(0xD6E8FEB86659FD93)


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser of 64-bit values."""
    x = x.astype(U, copy=True)
    x ^= x >> U(30)
    x *= U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x *= U(0x94D049BB133111EB)
    x ^= x >> U(31)
    return x


def joined(left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """Hash of a pair of hashes; order matters."""
    return mix64(left * LEFT + right * RIGHT)


def run_hashes(keys: np.ndarray, width: int, held: dict[int, np.ndarray] | None = None) -> np.ndarray:
    """Hash of every run of ``width`` values, from the hashes of its beginning and its rest.  ``held`` keeps them by width."""
    held = {} if held is None else held
    held[1] = keys
    if width not in held:
        head = 1 << ((width - 1).bit_length() - 1)  # the largest power of two below width
        n = max(0, len(keys) - width + 1)
        held[width] = joined(run_hashes(keys, head, held)[:n], run_hashes(keys, width - head, held)[head : head + n])
    return held[width]


def texts_of(column: pa.Array) -> list[bytes]:
    """The texts in UTF-8; null counts as empty."""
    return [t or b"" for t in column.cast(pa.large_binary()).to_pylist()]


def word_keys(text: bytes, block: int = 1 << 18) -> np.ndarray:
    """XXH64 of each word of a text, block by block: a Python object per word of a block, not of the text."""
    parts, at = [], 0
    while at < len(text):
        gap = GAP.search(text, at + block)
        end = gap.start() if gap else len(text)
        words = text[at:end].split()
        parts.append(np.fromiter(map(xxhash.xxh64_intdigest, words), U, len(words)))
        at = end
    return parts[0] if len(parts) == 1 else np.concatenate([np.zeros(0, U), *parts])


class Words:
    """Words of all texts of a batch: first (n + 1 word offsets by text), key (64-bit hash of each word)."""

    def __init__(self, column: pa.Array):
        keys = [word_keys(t) for t in texts_of(column)]
        self.first = np.cumsum([0, *map(len, keys)], dtype=np.int64)
        self.key = np.concatenate([np.zeros(0, U), *keys])

    def count(self) -> np.ndarray:
        return np.diff(self.first)

    def text_of(self) -> np.ndarray:
        """Number of the text that each word stands in."""
        return np.repeat(np.arange(len(self.first) - 1), self.count())


def spans(column: pa.Array, most: int = 1 << 20):
    """(start, length) of runs of texts that have at most ``most`` bytes together (one text at least)."""
    sizes = pc.binary_length(column).fill_null(0).to_numpy(zero_copy_only=False)
    at, held = 0, 0
    for i, n in enumerate(sizes):
        if i > at and held + n > most:
            yield at, i - at
            at, held = i, 0
        held += int(n)
    if at < len(sizes):
        yield at, len(sizes) - at
