"""Word shingles of many texts at once, as 64-bit hashes, straight from Arrow's buffers."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

SEGMENT = 250_000  # bytes hashed at once, unless one text is longer; few enough to stay in a core's cache
_BASE = np.uint64(0x9E3779B97F4A7C15 | 1)
_LOW = np.arange(256, dtype=np.uint8)
_LOW[65:91] += 32
_SPACE = frozenset((9, 10, 11, 12, 13, 32))


def _power_table(n: int) -> tuple[np.ndarray, np.ndarray]:
    return np.cumprod(np.full(n, _BASE)), np.cumprod(np.full(n, np.uint64(pow(int(_BASE), -1, 1 << 64))))


_POWERS: list[tuple[np.ndarray, np.ndarray]] = []


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse modulo 2^64; those that a segment needs are kept."""
    if n > 2 * SEGMENT:
        return _power_table(n)
    if not _POWERS:
        _POWERS.append(_power_table(2 * SEGMENT))
    up, down = _POWERS[0]
    return up[:n], down[:n]


def mixed(x: np.ndarray) -> np.ndarray:
    """A finaliser that spreads every bit over all others."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


#: A number for each byte, the same for both cases of a letter.
_CODES = mixed(np.arange(1, 257, dtype=np.uint64) * np.uint64(0xD6E8FEB86659FD93))[_LOW]


def words(raw: np.ndarray, starts_of_docs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashes of the words of a buffer of texts that lie end to end, A-Z lower-cased, and each word's first and last byte."""
    solid = (raw - np.uint8(9) > 4) & (raw != 32)
    opens, closes = solid.copy(), solid.copy()
    opens[1:] = solid[1:] > solid[:-1]
    closes[:-1] = solid[:-1] > solid[1:]
    inner = starts_of_docs[(starts_of_docs > 0) & (starts_of_docs < len(raw))]
    opens[inner], closes[inner - 1] = solid[inner], solid[inner - 1]
    first, last = np.flatnonzero(opens), np.flatnonzero(closes)
    # Polynomial prefix sums modulo 2^64; the base is odd, so a word's own hash is had by dividing its offset out.
    up, back = _powers(len(raw))
    total = np.take(_CODES, raw, mode="clip")
    total *= up
    np.cumsum(total, out=total)
    value = total[last] - np.where(first > 0, total[first - 1], np.uint64(0)) if len(first) else total[:0]
    return mixed(value * back[first]) if len(first) else value, first, last


def document_segments(column: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Word hashes of the texts of a string column, some texts at a time, and the bounds of each text in them; null gives none."""
    data = column.cast(pa.large_string())
    offsets = np.frombuffer(data.buffers()[1], np.int64)[data.offset : data.offset + len(data) + 1]
    values = np.frombuffer(data.buffers()[2], np.uint8) if data.buffers()[2] is not None else np.zeros(0, np.uint8)
    at = 0
    while at < len(data):
        upto = max(at + 1, int(np.searchsorted(offsets, offsets[at] + SEGMENT, side="right")) - 1)
        low, high = int(offsets[at]), int(offsets[upto])
        if high - low > 2 * SEGMENT:
            hashes = placed_words(values[low:high])[0]
            yield hashes, np.array([0, len(hashes)])
        elif high == low:
            yield np.zeros(0, np.uint64), np.zeros(upto - at + 1, np.int64)
        else:
            hashes, first, _ = words(values[low:high], offsets[at:upto] - low)
            yield hashes, np.searchsorted(first, offsets[at : upto + 1] - low)
        at = upto


def document_words(column: pa.Array) -> Iterator[np.ndarray]:
    """Word hashes of each text of a string column; null gives none."""
    for hashes, bounds in document_segments(column):
        yield from (hashes[a:b] for a, b in zip(bounds, bounds[1:]))


def placed_words(raw: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hash, first and last byte of each word of one text, in segments that end at white space."""
    parts, at = [], 0
    while at < len(raw):
        end = min(len(raw), at + SEGMENT)
        while end < len(raw) and raw[end] not in _SPACE:
            end += 1
        hashes, first, last = words(raw[at:end], np.zeros(1, np.int64))
        parts.append((hashes, first + at, last + at))
        at = end
    if not parts:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64)
    return tuple(np.concatenate(p) for p in zip(*parts))


def rolling(tokens: np.ndarray, width: int) -> np.ndarray:
    """Hash of each run of ``width`` words; none if there are fewer."""
    if len(tokens) < width:
        return tokens[:0]
    up, back = _powers(len(tokens))
    total = np.concatenate((np.zeros(1, np.uint64), np.cumsum(tokens * up)))
    return mixed((total[width:] - total[:-width]) * back[: len(tokens) - width + 1])


def spans(tokens: np.ndarray, first: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hashes of the words from each of ``first`` to before each of ``end``."""
    up, back = _powers(len(tokens))
    total = np.concatenate((np.zeros(1, np.uint64), np.cumsum(tokens * up)))
    return mixed((total[end] - total[first]) * back[first])


def shingle_hashes(tokens: np.ndarray, width: int = 5) -> np.ndarray:
    """Distinct hashes of the runs of ``width`` words, sorted; of the whole sequence if it is shorter, of nothing if it is empty."""
    n = len(tokens)
    if not n:
        return tokens
    runs = max(1, n - width + 1)
    take = min(width, n)
    with np.errstate(over="ignore"):
        total = np.full(runs, np.uint64(take))
        for k in range(take):
            total = (total ^ tokens[k : k + runs]) * np.uint64(0x9FB21C651E98DF25)
            total ^= total >> np.uint64(29)
        return np.unique(mixed(total))
