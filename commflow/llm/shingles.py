"""Words and five-word shingles as 64-bit numbers, the same in every process.

Whole columns are handled at once: a word's number is a sum over its bytes, each
byte's value times a power of one odd factor, so that numpy adds up all words of
some texts together. A-Z count as a-z; words are parted by white space.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

#: Odd multipliers of the five places.
PLACES = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F], np.uint64)
#: The factor of a byte's place in its word; 5 modulo 8, so its powers differ longest.
FACTOR = np.uint64(0xD1342543DE82EF95)
#: Bytes of text looked at together.
PIECE = 1 << 21


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads them evenly."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


SPACE = np.isin(np.arange(256), [32, 9, 10, 11, 12, 13])
VALUE = mixed(np.arange(1, 257, dtype=np.uint64) * PLACES[0])
VALUE[ord("A") : ord("Z") + 1] = VALUE[ord("a") : ord("z") + 1]


def _powers(n: int, held: list = []) -> np.ndarray:  # noqa: B006  kept from call to call
    if not held or len(held[0]) < n:
        held[:] = [np.cumprod(np.concatenate([[np.uint64(1)], np.full(max(n, 256) - 1, FACTOR)]))]
    return held[0]


def _words(raw: np.ndarray, begins: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(numbers, places) of the words in some bytes; texts begin at ``begins``."""
    solid = ~SPACE[raw]
    start = solid.copy()
    start[1:] &= ~solid[:-1]
    begins = begins[begins < len(raw)]
    start[begins] |= solid[begins]
    places = np.flatnonzero(start)
    if not len(places):
        return np.empty(0, np.uint64), places
    stop = solid.copy()
    stop[:-1] &= ~solid[1:] | start[1:]
    lengths = np.flatnonzero(stop) - places + 1
    first = np.cumsum(lengths) - lengths
    letters = raw[solid]
    inside = np.arange(len(letters)) - np.repeat(first, lengths)
    sums = np.add.reduceat(VALUE[letters] * _powers(int(lengths.max()))[inside], first)
    return mixed(sums + lengths.astype(np.uint64) * PLACES[1]), places


def column_words(column: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(numbers of all words, how many each text has) for some texts after another; null has none."""
    column = column.fill_null(b"" if pa.types.is_binary(column.type) or pa.types.is_large_binary(column.type) else "") if column.null_count else column
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, ends, data = column.buffers()
    if not len(column):
        return
    bounds = np.frombuffer(ends, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data else np.empty(0, np.uint8)
    k = 0
    while k < len(column):
        m = max(k + 1, int(np.searchsorted(bounds, bounds[k] + PIECE, "right")) - 1)
        at, end = int(bounds[k]), int(bounds[m])
        numbers, places = [], []
        while True:  # a longer text is cut at white space
            cut = min(end, at + PIECE)
            while cut < end and not SPACE[raw[cut]]:
                cut += 1
            found = _words(raw[at:cut], bounds[k:m] - at if m > k + 1 else np.zeros(1, np.int64))
            numbers.append(found[0])
            places.append(found[1] + at)
            at = cut
            if at >= end:
                break
        yield np.concatenate(numbers), np.diff(np.searchsorted(np.concatenate(places), bounds[k : m + 1]))
        k = m


def _shingles(words: np.ndarray, size: int) -> np.ndarray:
    total = np.full(max(0, len(words) - size + 1), size, np.uint64)
    for k in range(size):
        total = mixed(total ^ (words[k : k + len(total)] * PLACES[k]))
    return total


def text_words(column: pa.Array) -> Iterator[np.ndarray]:
    """The numbers of each text's words."""
    for words, counts in column_words(column):
        ends = np.cumsum(counts).tolist()
        for start, end in zip([0, *ends], ends, strict=False):
            yield words[start:end]


def text_shingles(column: pa.Array, size: int = 5) -> Iterator[np.ndarray]:
    """For each text a number for each run of five words, in order; one for the whole text where it has fewer words."""
    for words, counts in column_words(column):
        total = _shingles(words, size)  # those that reach into the next text are not used
        ends = np.cumsum(counts).tolist()
        for start, end in zip([0, *ends], ends, strict=False):
            n = end - start
            yield total[start : end - size + 1] if n >= size else _shingles(words[start:end], n) if n else words[:0]


def _one(text: str | None) -> pa.Array:
    return pa.array([(text or "").encode("utf-8", "surrogatepass")], pa.large_binary())


def word_numbers(text: str | None) -> np.ndarray:
    """A number for each word of one text."""
    return next(text_words(_one(text)))


def shingle_numbers(text: str | None, size: int = 5) -> np.ndarray:
    """``text_shingles`` of one text."""
    return next(text_shingles(_one(text), size))
