"""Words and word windows of many texts at once, as 64-bit hashes in numpy.

Works on the UTF-8 bytes of a batch of texts. A class of bytes makes words, all others separate them; A-Z are
lower-cased. A word's hash is a polynomial over random 64-bit values of its bytes; a window's hash combines the
finalised hashes of its words in order. Both come from running sums, so a window of any length costs the same.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

_ONE = np.uint64(1)
_BASE = np.uint64(0x9E3779B97F4A7C15)
_WINDOW_BASE = np.uint64(0xD1B54A32D192ED03)


def _inverse(odd: int) -> int:
    return pow(odd, -1, 1 << 64)


def mix(x: np.ndarray) -> np.ndarray:
    """A finaliser with good avalanche (two multiply-xorshift rounds)."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    if n:
        out[0] = 1
    return np.cumprod(out, dtype=np.uint64)


_POWERS: dict[int, np.ndarray] = {}


def powers(base: int, n: int) -> np.ndarray:
    known = _POWERS.get(base)
    if known is None or len(known) < n:
        known = _POWERS[base] = _powers(base, max(n, 1 << 18))
        if len(known) > 1 << 23:
            del _POWERS[base]
    return known[:n]


_BYTE_VALUES = mix((np.arange(256, dtype=np.uint64) + _ONE) * np.uint64(0xA0761D6478BD642F))
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def byte_class(separators: bytes) -> np.ndarray:
    table = np.ones(256, bool)
    table[list(separators)] = False
    return table


#: [^\x20\x09-\x0D]+
SPACED = byte_class(bytes([0x20, *range(0x09, 0x0E)]))
#: [^\x00-\x2F\x3A-\x60\x7B-\x7F]+, after lower-casing
ALNUM = byte_class(bytes([*range(0x00, 0x30), *range(0x3A, 0x61), *range(0x7B, 0x80)]))


@dataclass
class Words:
    """Hashes of the words of a batch; words of text i are first[i]:first[i + 1]."""

    hashes: np.ndarray
    starts: np.ndarray
    ends: np.ndarray
    first: np.ndarray
    data: np.ndarray

    def windows(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        """(index of the first word, hash) of each window of n words that lies inside one text."""
        count = len(self.hashes)
        if count < n:
            return np.zeros(0, np.int64), np.zeros(0, np.uint64)
        base = int(_WINDOW_BASE)
        run = np.zeros(count + 1, np.uint64)
        np.cumsum(self.hashes * powers(base, count), out=run[1:])
        h = (run[n:] - run[:-n]) * powers(_inverse(base), count)[: count - n + 1]
        text_of = np.repeat(np.arange(len(self.first) - 1), np.diff(self.first))
        at = np.flatnonzero(text_of[: count - n + 1] == text_of[n - 1 :])
        return at, mix(h[at] + np.uint64(n))


def words(texts: list[bytes], is_word: np.ndarray) -> Words:
    joined = b"\x00".join(texts) if texts else b""
    data = _LOWER[np.frombuffer(joined, np.uint8)]
    lengths = np.fromiter((len(t) for t in texts), np.int64, len(texts))
    begin = np.zeros(len(texts) + 1, np.int64)
    np.cumsum(lengths + 1, out=begin[1:])
    inside = is_word[data]
    gaps = begin[1:-1] - 1
    inside[gaps] = False
    edge = np.diff(inside.astype(np.int8), prepend=0, append=0)
    starts, ends = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    base = int(_BASE)
    run = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(_BYTE_VALUES[data] * powers(base, len(data)), out=run[1:])
    h = (run[ends] - run[starts]) * powers(_inverse(base), len(data) + 1)[starts]
    return Words(mix(h + (ends - starts).astype(np.uint64)), starts, ends, np.searchsorted(starts, begin), data)


#: bytes of text a group; the running sums over a group take about 30 times that
GROUP_BYTES = 1 << 19


def byte_groups(column: pa.Array, most: int = GROUP_BYTES) -> Iterator[tuple[int, list[bytes]]]:
    """(position of the first text, texts as UTF-8) of a string column in groups of about `most` bytes; null is empty.

    Only one group at a time is taken out of the Arrow buffer.
    """
    lengths = pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    ends = np.cumsum(lengths)
    first = 0
    while first < len(ends):
        begun = ends[first] - lengths[first]
        n = max(1, int(np.searchsorted(ends, begun + most, "right")) - first)
        yield first, [t or b"" for t in column.slice(first, n).cast(pa.binary()).to_pylist()]
        first += n


def batches(texts: list[bytes], most: int = GROUP_BYTES):
    """(position of the first text, texts) in groups of about `most` bytes; a longer text is a group of its own."""
    held, size, first = [], 0, 0
    for k, t in enumerate(texts):
        if held and size + len(t) > most:
            yield first, held
            held, size, first = [], 0, k
        held.append(t)
        size += len(t)
    if held:
        yield first, held
