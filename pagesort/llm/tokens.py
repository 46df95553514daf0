"""Hashes of words, word windows and shingle sets, vectorised over Arrow batches of whole texts."""

from __future__ import annotations

import numpy as np
import pyarrow as pa

from .common import ship

ship(__name__)

_RNG = np.random.default_rng(20240229)
BYTE = _RNG.integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
BASE = np.uint64(0x9E3779B97F4A7C15)
BACK = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
BLANK = np.zeros(256, dtype=bool)
BLANK[[9, 10, 11, 12, 13, 32]] = True
#: Bytes of text hashed at a time.
CHUNK = 1 << 20
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def mix(h: np.ndarray, salt: int = 0) -> np.ndarray:
    """A bijection of 64-bit words that spreads every bit."""
    h = h + np.uint64(salt * 0x9E3779B97F4A7C15 % (1 << 64))
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def _powers(n: int, base: np.uint64) -> np.ndarray:
    p = np.full(n, base, dtype=np.uint64)
    if n:
        p[0] = 1
    return np.multiply.accumulate(p)


def _stretches(values: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Polynomial hashes of values[start:end]: equal stretches have equal hashes wherever they stand."""
    n = len(values)
    sums = np.zeros(n + 1, dtype=np.uint64)
    np.cumsum(values * _powers(n, BASE), out=sums[1:])
    return (sums[ends] - sums[starts]) * _powers(n + 1, BACK)[starts]


def hash_words(texts: pa.Array, lower: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """(a hash of each word, offsets of each text's words). Words are runs of bytes other than ASCII white space; null: none."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    texts = texts.cast(pa.large_string())
    n = len(texts)
    offsets = np.frombuffer(texts.buffers()[1], dtype=np.int64)[texts.offset : texts.offset + n + 1] if n else np.zeros(1, dtype=np.int64)
    data = texts.buffers()[2] if n else None
    raw = np.frombuffer(data, dtype=np.uint8)[offsets[0] : offsets[-1]] if data is not None and offsets[-1] > offsets[0] else np.zeros(0, dtype=np.uint8)
    at = offsets - offsets[0]
    if lower:
        raw = LOWER[raw]
    solid = ~BLANK[raw]
    first = solid.copy()
    first[1:] &= ~solid[:-1]
    edge = at[:-1][np.diff(at) > 0]
    first[edge] = solid[edge]
    last = solid.copy()
    last[:-1] &= ~solid[1:]
    last[edge[1:] - 1] = solid[edge[1:] - 1]
    starts, ends = np.flatnonzero(first), np.flatnonzero(last) + 1
    words = np.empty(len(starts), dtype=np.uint64)
    i = 0
    while i < len(starts):  # words of about a megabyte at a time: what is held besides the text stays small
        j = max(i + 1, int(np.searchsorted(ends, starts[i] + CHUNK)))
        a, b = starts[i], ends[j - 1]
        words[i:j] = mix(_stretches(BYTE[raw[a:b]], starts[i:j] - a, ends[i:j] - a) + (ends[i:j] - starts[i:j]).astype(np.uint64))
        i = j
    return words, np.searchsorted(starts, at)


def portions(batch: pa.RecordBatch, column: int, size: int = 4 << 20):
    """The batch in slices of whole rows whose texts have about ``size`` bytes; a longer text is a slice of its own."""
    if not batch.num_rows:
        return
    texts = batch.column(column).cast(pa.large_binary())
    offsets = np.frombuffer(texts.buffers()[1], dtype=np.int64)[texts.offset : texts.offset + len(texts) + 1]
    i = 0
    while i < len(texts):
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + size)) - 1)
        yield batch.slice(i, j - i)
        i = j


def hash_windows(words: np.ndarray, width: int, salt: int = 0) -> np.ndarray:
    """A hash of words[i : i + width] for each i at which that is inside ``words`` (texts run into one another here)."""
    n = len(words) - width + 1
    if n <= 0:
        return np.zeros(0, dtype=np.uint64)
    s = np.arange(n)
    return mix(_stretches(mix(words, salt) if salt else words, s, s + width), salt + width)


def inside(offsets: np.ndarray, n: int, width: int) -> np.ndarray:
    """Which window starts leave the window inside one text."""
    ok = np.zeros(n, dtype=np.int32)
    a, b = offsets[:-1], offsets[1:] - width + 1
    good = b > a
    np.add.at(ok, a[good], 1)
    past = b[good]
    np.add.at(ok, past[past < n], -1)
    return np.cumsum(ok) > 0


def sliding(values: np.ndarray, width: int, fold) -> np.ndarray:
    """fold over values[i : i + width] for each i at which that is inside, by doubling."""
    n = len(values) - width + 1
    if n <= 0:
        return values[:0]
    have, step = values, 1
    while step * 2 <= width:
        have = fold(have[: len(have) - step], have[step:])
        step *= 2
    return fold(have[:n], have[width - step : width - step + n])


def shingle_sets(texts: pa.Array, width: int, lower: bool = True) -> list[np.ndarray]:
    """The sorted distinct shingles of each text, as hashes; of fewer words than ``width``, the whole sequence as one; none: empty."""
    words, at = hash_words(texts, lower)
    windows = hash_windows(words, width)
    out = []
    for a, b in zip(at[:-1], at[1:], strict=True):
        if b - a >= width:
            out.append(np.unique(windows[a : b - width + 1]))
        elif b > a:
            out.append(mix(_stretches(words[a:b], np.array([0]), np.array([b - a])), 1000 + int(b - a)))
        else:
            out.append(np.zeros(0, dtype=np.uint64))
    return out
