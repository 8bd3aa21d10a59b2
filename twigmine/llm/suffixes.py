"""Suffix arrays of bounded blocks: Larsson-Sadakane refinement and Kasai's common prefixes, in numpy."""

from __future__ import annotations

import numpy as np

from .kernels import U


def suffix_order(buf: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """Suffixes of buf ordered by their first `depth` bytes at least, ties by position; and their ranks.

    The first pass sorts on a few packed symbols. Each later pass doubles the sorted length and sorts, by the
    rank of the suffix that starts where the sorted part ends, only those suffixes whose group is not yet a
    single one; finished suffixes are not touched again.
    """
    n = len(buf)
    if n == 0:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    seen = np.zeros(256, bool)
    seen[buf] = True
    code = np.cumsum(seen).astype(np.uint64)  # 0 is left for the end of the text
    width = max(1, int(code[-1]).bit_length())
    bits = max(1, int(n).bit_length())
    length = max(1, min((64 - bits) // width, depth))
    sym = np.zeros(n + length, dtype=np.uint64)
    sym[:n] = code[buf]
    key = sym[:n].copy()
    for j in range(1, length):
        key <<= U(width)
        key |= sym[j : j + n]
    low = (U(1) << U(bits)) - U(1)
    key = np.sort((key << U(bits)) | np.arange(n, dtype=np.uint64))
    order = (key & low).astype(np.int64)
    key >>= U(bits)
    fresh = np.ones(n, bool)
    fresh[1:] = key[1:] != key[:-1]
    first = np.flatnonzero(fresh)
    rank = np.empty(n, dtype=np.int64)  # of a group: where it begins
    rank[order] = np.repeat(first, np.diff(np.append(first, n)))
    alone = fresh & np.append(fresh[1:], True)
    where = np.flatnonzero(~alone)  # places in `order` of groups that are not finished
    while length < depth and len(where):
        suffix = order[where]
        group = rank[suffix]
        beyond = suffix + length
        follow = np.where(beyond < n, rank[np.minimum(beyond, n - 1)] + 1, 0)
        if 3 * bits + 1 <= 64:
            packed = np.sort((group.astype(np.uint64) << U(2 * bits + 1)) | (follow.astype(np.uint64) << U(bits)) | suffix.astype(np.uint64))
            suffix = (packed & low).astype(np.int64)
            packed >>= U(bits)
            fresh = np.ones(len(where), bool)
            fresh[1:] = packed[1:] != packed[:-1]
        else:
            by = np.lexsort((suffix, follow, group))
            suffix, group, follow = suffix[by], group[by], follow[by]
            fresh = np.ones(len(where), bool)
            fresh[1:] = (group[1:] != group[:-1]) | (follow[1:] != follow[:-1])
        order[where] = suffix
        first = np.flatnonzero(fresh)
        rank[suffix] = np.repeat(where[first], np.diff(np.append(first, len(where))))
        alone = fresh & np.append(fresh[1:], True)
        where = where[~alone]
        length *= 2
    return order, rank


def common_prefixes(buf: np.ndarray, order: np.ndarray, cap: int) -> np.ndarray:
    """Bytes that order[i] shares with order[i-1], at most `cap`; 0 for i = 0.

    Kasai's recurrence in text order: where the neighbours of two successive positions are successive too and
    the bytes before them agree, the value is one less than that before. Only elsewhere is text compared,
    eight bytes at a time. Right for orders that stop at a depth as well.
    """
    n = len(buf)
    if n < 2:
        return np.zeros(n, np.int64)
    before = np.full(n, -1, np.int64)
    before[order[1:]] = order[:-1]
    at = np.arange(n)
    cut = before < 0
    cut[0] = True
    inner = np.flatnonzero(~cut)
    prev = before[inner]
    cut[inner] = (before[inner - 1] + 1 != prev) | (prev == 0) | (buf[inner - 1] != buf[np.maximum(prev, 1) - 1])
    start = np.flatnonzero(cut & (before >= 0))
    padded = np.concatenate([buf, np.zeros(16, np.uint8)])
    v = np.ndarray((len(padded) - 7,), dtype="<u8", buffer=padded, strides=(1,))
    length = np.zeros(len(start), np.int64)
    live = np.arange(len(start))
    # not capped here: a value beyond the cap carries over to the positions after it
    while len(live):
        a, b = start[live] + length[live], before[start[live]] + length[live]
        inside = np.maximum(a, b) < n
        live, a, b = live[inside], a[inside], b[inside]
        if not len(live):
            break
        diff = v[a] ^ v[b]
        same = np.full(len(live), 8, np.int64)
        some = diff != 0
        d = diff[some]
        low = d & (~d + U(1))
        same[some] = np.log2(low.astype(np.float64)).astype(np.int64) // 8
        length[live] += same
        live = live[~some]
    room = n - np.maximum(start, before[start])
    length = np.minimum(length, room)
    # value[i] + i stays constant along a run, so it is filled forward
    total = np.full(n, -1, np.int64)
    total[start] = length + start
    run = np.cumsum(cut) - 1
    head = np.flatnonzero(cut)
    plcp = total[head][run] - at
    plcp[before < 0] = 0
    out = np.zeros(n, np.int64)
    out[1:] = np.clip(plcp[order[1:]], 0, cap)
    return out


def repeated_windows(buf: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
    """Suffix order, and for each place whether its first `window` bytes equal those of the place before."""
    order, _ = suffix_order(buf, window)
    return order, common_prefixes(buf, order, window) >= window
