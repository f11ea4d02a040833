"""Words of whole texts as 64-bit hashes, computed on the UTF-8 bytes of many texts at once."""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

_SPLIT = re.compile(r"[\x20\x09-\x0D]+").split
#: Bytes that are worked on together; a longer text is cut at blanks.
CHUNK = 1 << 20
IS_BLANK = np.zeros(256, bool)
IS_BLANK[[*range(9, 14), 32]] = True
_RANDOM = np.random.default_rng(20)
_BYTE = _RANDOM.integers(1, 1 << 63, 256, dtype=np.uint64)
_BASE = np.uint64(0x9E3779B97F4A7C15)
_POWERS = [np.ones(1, np.uint64)]


def words(text: str | None) -> list[str]:
    """Words parted by blanks (code points 9 to 13 and 32)."""
    return [w for w in _SPLIT(text) if w] if text else []


def splitmix(x: np.ndarray) -> np.ndarray:
    """Finalising mix of 64-bit values."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def powers(n: int) -> np.ndarray:
    """Powers of an odd number modulo 2^64, at least ``n``."""
    if len(_POWERS[0]) < n:
        steps = np.full(max(n, 2 * len(_POWERS[0])), _BASE)
        steps[0] = 1
        _POWERS[0] = np.multiply.accumulate(steps)
    return _POWERS[0]


def run_hashes(raw: np.ndarray, start: np.ndarray, end: np.ndarray, byte: np.ndarray = _BYTE) -> np.ndarray:
    """Hash of each span of bytes; spans are disjoint, ascending and not empty."""
    if not len(start):
        return np.empty(0, np.uint64)
    lo, hi = int(start[0]), int(end[-1])
    part = raw[lo:hi]
    place = np.arange(hi - lo) - np.repeat(start - lo, np.diff(np.append(start, hi)))
    terms = np.append(byte[part] * powers(int(place.max()) + 1)[place], np.uint64(0))
    edges = np.empty(2 * len(start), np.int64)
    edges[0::2], edges[1::2] = start - lo, end - lo
    return splitmix(np.add.reduceat(terms, edges)[0::2] + (end - start).astype(np.uint64))


def word_spans(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start and end of every word; no word crosses an offset (the start of a text)."""
    solid = ~IS_BLANK[raw]
    border = np.zeros(len(raw) + 1, bool)
    border[offsets] = True
    border[-1] = True
    before, after = border.copy(), border
    before[1:] |= ~np.append(solid, False)[:-1]
    after[:-1] |= ~solid
    return np.flatnonzero(solid & before[:-1]), np.flatnonzero(solid & after[1:]) + 1


def text_hashes(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Word hashes of texts that lie one after the other, and the number of words of each; ``offsets`` has the end, too."""
    if len(raw) <= 2 * CHUNK:
        start, end = word_spans(raw, offsets[:-1][offsets[:-1] < len(raw)])
        return run_hashes(raw, start, end), np.diff(np.searchsorted(start, offsets))
    found, count = [], np.zeros(len(offsets) - 1, np.int64)
    for i, (lo, hi) in enumerate(zip(offsets[:-1], offsets[1:], strict=True)):
        at = int(lo)
        while at < hi:
            cut = int(min(at + CHUNK, hi))
            while cut < hi and not IS_BLANK[raw[cut]]:  # to the end of the word
                ahead = np.flatnonzero(IS_BLANK[raw[cut : min(cut + CHUNK, hi)]])
                cut = int(cut + ahead[0]) if len(ahead) else int(min(cut + CHUNK, hi))
            h = text_hashes_once(raw[at:cut])
            found.append(h)
            count[i] += len(h)
            at = cut
    return (np.concatenate(found) if found else np.empty(0, np.uint64)), count


def text_hashes_once(raw: np.ndarray) -> np.ndarray:
    """Word hashes of one piece of a text."""
    return run_hashes(raw, *word_spans(raw, np.zeros(1, np.int64)))


def bytes_of(texts: pa.Array) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """``(first row, last row + 1, bytes, offsets)`` of runs of texts of bounded size (null: empty)."""
    texts = texts.cast(pa.large_string())
    if texts.null_count:
        texts = texts.fill_null("")
    at = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + len(texts) + 1]
    raw = np.frombuffer(texts.buffers()[2], np.uint8) if texts.buffers()[2] else np.empty(0, np.uint8)
    lo = 0
    while lo < len(texts):
        hi = max(lo + 1, int(np.searchsorted(at, at[lo] + CHUNK, side="right")) - 1)
        yield lo, hi, raw[at[lo] : at[hi]], at[lo : hi + 1] - at[lo]
        lo = hi
