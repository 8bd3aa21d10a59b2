"""Plain versions of the operators' contracts, for small fixtures."""

import hashlib
import math
import re
import zlib
from collections import Counter, defaultdict

NO = -(2**63)


def words_of(text):
    return re.findall(r"[^\x20\x09-\x0D]+", text or "")


def shingles(text, n=5):
    w = words_of(text)
    return {tuple(w[i : i + n]) for i in range(len(w) - n + 1)} if len(w) >= n else ({tuple(w)} if w else set())


def repeated_words(rows, window=50):
    first, out = {}, []
    docs = [(NO if d is None else d, d, (t or "").encode().split()) for d, t in rows]
    for key, _, w in sorted(docs, key=lambda x: (x[0], x[2])):
        for i in range(len(w) - window + 1):
            first.setdefault(tuple(w[i : i + window]), key)
    for key, d, w in docs:
        gone = [False] * len(w)
        for i in range(len(w) - window + 1):
            if first[tuple(w[i : i + window])] < key:
                gone[i : i + window] = [True] * window
        out.append((d, len(w), sum(gone), hashlib.sha256(b" ".join(x for x, g in zip(w, gone) if not g)).hexdigest()))
    return sorted(out, key=repr)


def repeated_bytes(rows, window=100):
    seen, out = set(), []
    for _, d, b in sorted((NO if d is None else d, d, (t or "").encode()) for d, t in rows) if all(d is not None for d, _ in rows) else sorted(((NO if d is None else d, d, (t or "").encode()) for d, t in rows), key=lambda x: (x[0], x[2])):
        gone = bytearray(len(b))
        for i in range(len(b) - window + 1):
            if b[i : i + window] in seen:
                gone[i : i + window] = b"\1" * window
            seen.add(b[i : i + window])
        left = bytes(x for x, g in zip(b, gone) if not g)
        out.append((d, len(b), sum(gone), sum(1 for i in range(len(b)) if gone[i] and not (i and gone[i - 1])), hashlib.sha256(left).hexdigest()))
    return sorted(out, key=repr)


def jaccard_groups(rows):
    sets = [(NO if d is None else d, d, shingles(t)) for d, t in rows]
    inverted = defaultdict(list)
    for i, (_, _, s) in enumerate(sets):
        for x in s:
            inverted[x].append(i)
    parent = list(range(len(sets)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    links = [0] * len(sets)
    for i, (_, _, s) in enumerate(sets):
        for j, n in Counter(j for x in s for j in inverted[x] if j != i).items():
            if 9 * n >= 4 * (len(s) + len(sets[j][2])):
                links[i] += 1
                a, b = find(i), find(j)
                parent[max(a, b)] = min(a, b)
    least = {}
    for i, (k, _, _) in enumerate(sets):
        least[find(i)] = min(least.get(find(i), k), k)
    return sorted(((d, None if least[find(i)] == NO else least[find(i)], links[i]) for i, (_, d, _) in enumerate(sets)), key=repr)


def contained(docs, items):
    sets = [(i, min(5, len(words_of(t))), shingles(t)) for i, t in items]
    out = []
    for d, t in docs:
        w = words_of(t)
        own = {tuple(w[i : i + n]) for n in range(1, 6) for i in range(len(w) - n + 1)}
        for i, _, s in sets:
            if s and 5 * len(s & own) >= 4 * len(s):
                out.append((d, i, len(s), len(s & own)))
    return sorted(out, key=repr)


def quality_counts(text):
    text = text or ""
    w = words_of(text)
    windows = Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4))
    again = set()
    for i in range(len(w) - 4):
        if windows[tuple(w[i : i + 5])] > 1:
            again |= set(range(i, i + 5))
    lines = [x for x in text.split("\n") if words_of(x)]
    n, r = len(w), len(again)
    return n, sum(map(len, w)), sum(text.count(c) for c in "#*$%&|<>"), len(lines) - len(set(lines)), r, n < 10 or 100 * r > 20 * n


def backoff(rows, train, order, alpha=0.4):
    counts, total = Counter(), 0
    for _, t in train:
        w = words_of(t)
        total += len(w)
        for n in range(1, order + 1):
            counts.update(tuple(w[i : i + n]) for i in range(len(w) - n + 1))

    def score(g):
        if len(g) == 1:
            return math.log(max(counts[g], 1) / max(total, 1))
        return math.log(counts[g] / counts[g[:-1]]) if counts[g] else math.log(alpha) + score(g[1:])

    return {d: sum(score(tuple(w[max(0, i - order + 1) : i + 1])) for i in range(len(w))) for d, t in rows for w in [words_of(t)]}


def crc(text):
    return zlib.crc32((text or "").encode())
