"""Sets of hashed word shingles of whole texts, for many texts at once in numpy."""

from __future__ import annotations

import numpy as np
import pyarrow as pa

from growcp.llm.arrow_rows import remembers

WIDTH = 5
_BASE = 0x9E3779B97F4A7C15 | 1
_WORD = 0xD6E8FEB86659FD93
_SPACES = (0x20, *range(0x09, 0x0E))
_lower = np.arange(256, dtype=np.uint8)
_lower[ord("A") : ord("Z") + 1] += 32
_space = np.zeros(256, dtype=bool)
_space[list(_SPACES)] = True
_powers: dict[str, np.ndarray] = {}


def mix(x: np.ndarray) -> np.ndarray:
    """Spread 64-bit words over all bits; one to one."""
    x = x.astype(np.uint64)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd base and of its inverse modulo 2^64, at least n of each."""
    if len(_powers.get("up", ())) < n:
        size = 1 << max(20, (n - 1).bit_length())
        for name, base in (("up", _BASE), ("down", pow(_BASE, -1, 1 << 64))):
            steps = np.full(size, base, dtype=np.uint64)
            steps[0] = 1
            _powers[name] = np.cumprod(steps)
        remembers("shingles", _powers.clear)
    return _powers["up"], _powers["down"]


def shingle_sets(texts: pa.Array, width: int = WIDTH) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of each text's distinct shingles, ascending, one text after another; where each begins and ends.

    Letters A to Z count as a to z; words are runs without space and U+0009 to U+000D; a text of fewer words
    than ``width`` has one shingle, all its words; null or wordless texts have none.
    """
    if texts.null_count:
        texts = pa.compute.fill_null(texts, "")
    if pa.types.is_large_string(texts.type):
        texts = texts.cast(pa.string())
    count = len(texts)
    bounds = np.frombuffer(texts.buffers()[1], dtype=np.int32)[texts.offset : texts.offset + count + 1].astype(np.int64)
    data = np.frombuffer(texts.buffers()[2] or b"", dtype=np.uint8)[bounds[0] : bounds[-1]] if bounds[-1] > bounds[0] else np.zeros(0, np.uint8)
    bounds = bounds - bounds[0]
    if not len(data):
        return np.zeros(0, np.uint64), np.zeros(count + 1, np.int64)
    black = ~_space[data]
    edge = np.zeros(len(data) + 1, dtype=bool)
    edge[bounds] = True
    begin = black.copy()
    begin[1:] &= ~black[:-1] | edge[1:-1]
    end = black.copy()
    end[:-1] &= ~black[1:] | edge[1:-1]
    first, last = np.flatnonzero(begin), np.flatnonzero(end) + 1
    up, down = _power_tables(len(data) + 1)
    sums = np.zeros(len(data) + 1, dtype=np.uint64)
    np.cumsum((_lower[data].astype(np.uint64) + np.uint64(1)) * up[: len(data)], out=sums[1:])
    words = mix((sums[last] - sums[first]) * down[first])
    owner = np.searchsorted(bounds, first, side="right") - 1
    at = np.searchsorted(owner, np.arange(count + 1))
    out, sizes = [], np.zeros(count + 1, dtype=np.int64)
    if len(words) >= width:
        rolled = words[: len(words) - width + 1].copy()
        for k in range(1, width):
            rolled = rolled * np.uint64(_WORD) + words[k : len(words) - width + 1 + k]
        rolled = mix(rolled)
    for i in range(count):
        a, b = at[i], at[i + 1]
        if b - a >= width:
            one = np.unique(rolled[a : b - width + 1])
        elif b > a:
            code = int(b - a)
            for w in words[a:b].tolist():
                code = (code * _WORD + w + 1) % (1 << 64)
            one = mix(np.array([code], dtype=np.uint64))
        else:
            continue
        out.append(one)
        sizes[i + 1] = len(one)
    return (np.concatenate(out) if out else np.zeros(0, np.uint64)), np.cumsum(sizes)


def set_keys(hashes: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit key of each set: equal sets have equal keys."""
    sums = np.zeros(len(hashes) + 1, dtype=np.uint64)
    np.cumsum(mix(hashes ^ np.uint64(_WORD)), out=sums[1:])
    return mix(sums[ends[1:]] - sums[ends[:-1]] + (ends[1:] - ends[:-1]).astype(np.uint64) * np.uint64(_BASE)).view(np.int64)
