"""Vector kernels over byte and word arrays that several operators share (numpy only, no Spark)."""

from __future__ import annotations

import numpy as np

U = np.uint64
_RNG = np.random.Generator(np.random.PCG64(20240607))
#: Odd multipliers and a random word per byte value, the same on every machine.
ODD = _RNG.integers(1, 2**63, 64, dtype=np.uint64) * U(2) + U(1)
BYTE_A = _RNG.integers(0, 2**64, 256, dtype=np.uint64)
BYTE_B = _RNG.integers(0, 2**64, 256, dtype=np.uint64)
BASE_A, BASE_B = int(ODD[62]), int(ODD[63])


def give_back() -> None:
    """Hand freed memory back to the system, where its allocator can; workers outlive their tasks."""
    import ctypes

    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def mix(h: np.ndarray) -> np.ndarray:
    """A bijective finaliser on 64 bits."""
    h = h ^ (h >> U(31))
    h = h * U(0x9E3779B97F4A7C15)
    h ^= h >> U(29)
    h *= U(0xBF58476D1CE4E5B9)
    h ^= h >> U(32)
    return h


def load64(buf: np.ndarray) -> np.ndarray:
    """Little-endian words that start at each byte; buf must have 7 spare bytes at its end."""
    return np.ndarray((len(buf) - 7,), dtype="<u8", buffer=buf, strides=(1,))


def sliding_min(a: np.ndarray, width: int) -> np.ndarray:
    """Minimum of each run of `width` entries, by doubling."""
    span = 1
    while span * 2 <= width:
        a = np.minimum(a[:-span], a[span:])
        span *= 2
    return np.minimum(a[: len(a) - (width - span)], a[width - span :]) if span < width else a


def spread(starts: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """starts[i], starts[i]+1, ... counts[i] of them, one after the other."""
    counts = counts.astype(np.int64)
    total = int(counts.sum())
    if not total:
        return np.zeros(0, np.int64)
    ends = np.cumsum(counts)
    return np.arange(total, dtype=np.int64) + np.repeat(starts.astype(np.int64) - (ends - counts), counts)


def powers(base: int, n: int) -> np.ndarray:
    """base**0 ... base**n modulo 2**64."""
    out = np.ones(n + 1, dtype=np.uint64)
    done = 1
    while done <= n:
        step = U(pow(base, done, 2**64))
        take = min(done, n + 1 - done)
        out[done : done + take] = out[:take] * step
        done += take
    return out


_POWER: dict[int, np.ndarray] = {}


def _power(base: int, n: int) -> np.ndarray:
    if base not in _POWER or len(_POWER[base]) <= n:
        _POWER[base] = powers(base, max(n, 1 << 16) * 5 // 4)
    return _POWER[base]


def range_hash(buf: np.ndarray, start: np.ndarray, end: np.ndarray, second: bool = False, block: int = 1 << 19) -> np.ndarray:
    """A 64-bit fingerprint of each buf[start:end], starts ascending; equal bytes give equal values wherever they lie.

    Ranges are taken by blocks of bytes, so that what is held beside them stays small.
    """
    if len(start) and len(buf) > 2 * block:
        out = np.empty(len(start), np.uint64)
        edge = [0, *(np.flatnonzero(np.diff(start // block)) + 1).tolist(), len(start)]
        for a, b in zip(edge[:-1], edge[1:], strict=True):
            low, high = int(start[a]), int(end[a:b].max())
            out[a:b] = _range_hash(buf[low:high], start[a:b] - low, end[a:b] - low, second)
        return out
    return _range_hash(buf, start, end, second)


def _range_hash(buf: np.ndarray, start: np.ndarray, end: np.ndarray, second: bool) -> np.ndarray:
    base, table = (BASE_B, BYTE_B) if second else (BASE_A, BYTE_A)
    n = len(buf)
    total = np.zeros(n + 1, dtype=np.uint64)
    np.cumsum(table[buf] * _power(base, n)[:n], out=total[1:])
    back = _power(pow(base, -1, 2**64), n)
    return mix((total[end] - total[start]) * back[start] + (end - start).astype(np.uint64) * ODD[1])


def byte_grams(buf: np.ndarray, k: int = 16) -> np.ndarray:
    """A hash of the k = 16 bytes that start at each position; buf without spare bytes."""
    n = len(buf) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    padded = np.concatenate([buf, np.zeros(8, np.uint8)])
    v = load64(padded)
    return mix(v[:n] * ODD[2] + mix(v[k - 8 : k - 8 + n] * ODD[3]))


def word_grams(words: np.ndarray, k: int) -> np.ndarray:
    """A hash of the k word hashes that start at each position."""
    n = len(words) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    h = words[:n] * ODD[8]
    for j in range(1, k):
        h = (h ^ (h >> U(27))) + words[j : j + n] * ODD[8 + j]
    return mix(h)


def anchor_runs(grams: np.ndarray, start: np.ndarray, end: np.ndarray, window: int, k: int):
    """The leftmost smallest gram of every window of `window` symbols that lies in one [start, end).

    Windows with equal symbols have their anchor at the same distance, so equal windows meet under the
    anchor's gram. Returns for each maximal run of consecutive windows with one anchor: the index of the
    range, the first window, the number of windows, the anchor's position.
    """
    counts = np.maximum(end - start - window + 1, 0)
    p = spread(start, counts)
    if not len(p):
        z = np.zeros(0, np.int64)
        return z, z, z, z
    bits = U(max(len(grams) - 1, 1).bit_length())
    mask = (U(1) << bits) - U(1)
    ranked = (grams & ~mask) | np.arange(len(grams), dtype=np.uint64)
    width = window - k + 1
    at = (sliding_min(ranked, width) & mask).astype(np.int64)
    # the position took a gram's lowest bits: where they decide, the whole grams are compared
    for i in np.flatnonzero(grams[at] != sliding_min(grams, width)).tolist():
        at[i] = i + int(grams[i : i + width].argmin())
    at = at[p]
    fresh = np.empty(len(p), dtype=bool)
    fresh[0] = True
    np.not_equal(at[1:], at[:-1], out=fresh[1:])
    fresh[1:] |= p[1:] != p[:-1] + 1
    first = np.flatnonzero(fresh)
    n = np.diff(np.append(first, len(p)))
    owner = np.repeat(np.arange(len(counts)), counts)[first]
    return owner, p[first], n, at[first]


def sort_by(*keys: np.ndarray) -> np.ndarray:
    """Order by keys[0], then keys[1], ..."""
    return np.lexsort(keys[::-1])


def isin_sorted(values: np.ndarray, table: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Place of each value in the sorted table, and whether it is there."""
    if not len(table):
        return np.zeros(len(values), np.int64), np.zeros(len(values), bool)
    at = np.searchsorted(table, values)
    at[at == len(table)] = 0
    return at, table[at] == values


def runs_of(flags: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start and end of each run of true entries."""
    edge = np.diff(np.concatenate([[0], flags.astype(np.int8), [0]]))
    return np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
