"""Vectorised text kernels (numpy): words, shingles and sketches of whole texts.

Words are runs of bytes that are not blanks (x20, x09 to x0D). All hashes are 64 bits wide;
a word's hash is a polynomial over its bytes modulo 2**64, finished by a mixing step, so that
one cumulative sum serves every word of a block. Words of LONG bytes and more, among which texts can be built that
such a polynomial takes for one, have a cryptographic hash. Blocks are cut at blanks, so memory is bounded
by BLOCK bytes (or one longer word), not by the length of a text.
"""

from __future__ import annotations

from hashlib import blake2b

import numpy as np

BLOCK = 1 << 20
LONG = 256
_U = np.uint64
_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)
_powers: dict[str, np.ndarray] = {}


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finisher (xor, shift, multiply)."""
    x = x ^ (x >> _U(32))
    x = x * _U(0xD6E8FEB86659FD93)
    x = x ^ (x >> _U(32))
    x = x * _U(0xD6E8FEB86659FD93)
    return x ^ (x >> _U(32))


def mix_int(x: int) -> int:
    return int(mix(np.array([x & (2**64 - 1)], dtype=_U))[0])


def _power(name: str, base: int, n: int) -> np.ndarray:
    table = _powers.get(name)
    if table is None or len(table) < n:
        size = max(n, BLOCK // 4)
        table = np.full(size, base, dtype=_U)
        table[0] = 1
        table = np.cumprod(table, dtype=_U)
        _powers[name] = table
    return table[:n]


def _segments(values: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Polynomial hash of values[start:end] for each segment."""
    n = len(values)
    sums = np.empty(n + 1, dtype=_U)
    sums[0] = 0
    np.cumsum(values * _power("up", _BASE, n), out=sums[1:])
    return (sums[ends] - sums[starts]) * _power("down", _INVERSE, n + 1)[starts]


def _separators(alnum_only: bool) -> np.ndarray:
    table = np.zeros(256, dtype=bool)
    if alnum_only:
        table[:128] = [not chr(b).isalnum() for b in range(128)]
    else:
        table[[9, 10, 11, 12, 13, 32]] = True
    return table


_TABLES = {False: _separators(False), True: _separators(True)}
_FOLD = np.arange(256, dtype=np.uint8)
_FOLD[65:91] += 32


def _block_words(block: np.ndarray, separators: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    inside = np.zeros(len(block) + 2, dtype=np.int8)
    inside[1:-1] = ~separators[block]
    edges = np.flatnonzero(np.diff(inside))
    starts, ends = edges[::2], edges[1::2]
    if not len(starts):
        return np.empty(0, dtype=_U), starts, ends
    found = mix(_segments(block.astype(_U) + _U(1), starts, ends) ^ (ends - starts).astype(_U))
    for i in np.flatnonzero(ends - starts >= LONG):
        found[i] = int.from_bytes(blake2b(block[starts[i] : ends[i]].tobytes(), digest_size=8).digest(), "little")
    return found, starts, ends


def words_of(data: bytes, *, fold: bool = False, alnum_only: bool = False, spans: bool = False):
    """Hash of each word of one text; with spans also the byte positions where words start and end."""
    raw = np.frombuffer(data, dtype=np.uint8)
    separators, parts, at = _TABLES[alnum_only], [], 0
    while at < len(raw):
        stop = min(at + BLOCK, len(raw))
        while stop < len(raw) and not separators[raw[stop]]:  # a word isn't cut
            step = np.flatnonzero(separators[raw[stop : stop + 4096]])
            stop = stop + int(step[0]) if len(step) else min(stop + 4096, len(raw))
        block = raw[at:stop]
        h, s, e = _block_words(_FOLD[block] if fold else block, separators)
        parts.append((h, s + at, e + at))
        at = stop
    if not parts:
        parts = [(np.empty(0, dtype=_U), np.empty(0, dtype=np.int64), np.empty(0, dtype=np.int64))]
    out = [np.concatenate(x) for x in zip(*parts, strict=True)] if len(parts) > 1 else list(parts[0])
    return tuple(out) if spans else out[0]


def shingles(words: np.ndarray, k: int) -> np.ndarray:
    """Hash of each run of k words, in order; none if there are fewer words."""
    n = len(words) - k + 1
    if n <= 0:
        return np.empty(0, dtype=_U)
    starts = np.arange(n)
    parts = []
    for at in range(0, n, BLOCK):
        stop = min(at + BLOCK, n)
        inner = starts[at:stop] - at
        parts.append(_segments(words[at : stop + k - 1], inner, inner + k))
    return mix((parts[0] if len(parts) == 1 else np.concatenate(parts)) ^ _U(k * 0x1F35))


def shingle_set(words: np.ndarray, k: int) -> np.ndarray:
    """Sorted distinct k-word shingles; a shorter text is one shingle; no words, no shingle."""
    if not len(words):
        return np.empty(0, dtype=_U)
    found = shingles(words, min(k, len(words)))
    found.sort()
    if len(found) < 2:
        return found
    keep = np.empty(len(found), dtype=bool)
    keep[0] = True
    np.not_equal(found[1:], found[:-1], out=keep[1:])
    return found[keep]


def sliding(values: np.ndarray, width: int, op) -> np.ndarray:
    """op (np.minimum or np.maximum) over each run of `width` values, by doubling."""
    out, have = values, 1
    while have < width:
        step = min(have, width - have)
        out = op(out[: len(out) - step], out[step:])
        have += step
    return out
