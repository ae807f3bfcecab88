"""Plain versions of the operators' contracts, for small tables."""

import hashlib
import re
from collections import Counter, defaultdict


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", text or "")


def window_removal(rows, length):
    """rows: sequences; which symbols lie under a window that starts more than once."""
    seen = Counter(tuple(r[p : p + length]) if isinstance(r, list) else r[p : p + length] for r in rows for p in range(len(r) - length + 1))
    for r in rows:
        gone = [False] * len(r)
        for p in range(len(r) - length + 1):
            if seen[tuple(r[p : p + length]) if isinstance(r, list) else r[p : p + length]] > 1:
                gone[p : p + length] = [True] * length
        yield gone


def word_dedup(docs, length=35):
    rows = [words(t) for _, t in docs]
    for (i, _), r, gone in zip(docs, rows, window_removal(rows, length)):
        kept = [w for w, g in zip(r, gone) if not g]
        yield i, len(r), sum(gone), hashlib.sha256(" ".join(kept).encode()).hexdigest()


def byte_dedup(docs, length=400):
    rows = [(t or "").encode() for _, t in docs]
    for (i, _), r, gone in zip(docs, rows, window_removal(rows, length)):
        kept = bytes(b for b, g in zip(r, gone) if not g)
        spans = sum(g and not (p and gone[p - 1]) for p, g in enumerate(gone))
        yield i, len(r), sum(gone), spans, hashlib.sha256(kept).hexdigest()


def shingles(text, k=5):
    w = words(re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    if not w:
        return frozenset()
    return frozenset(tuple(w[i : i + k]) for i in range(max(1, len(w) - k + 1)))


def jaccard_components(docs, percent=80):
    sets = [(i, shingles(t)) for i, t in docs]
    by = defaultdict(set)
    for n, (_, s) in enumerate(sets):
        for x in s:
            by[x].add(n)
    root = list(range(len(sets)))

    def find(a):
        while root[a] != a:
            root[a] = root[root[a]]
            a = root[a]
        return a

    for n, (_, s) in enumerate(sets):
        shared = Counter(m for x in s for m in by[x] if m < n)
        for m, c in shared.items():
            if 100 * c >= percent * (len(s) + len(sets[m][1]) - c):
                root[find(n)] = find(m)
    least = {}
    for n, (i, _) in enumerate(sets):
        r = find(n)
        least[r] = min(least.get(r, i), i)
    return sorted((i, len(s), least[find(n)]) for n, (i, s) in enumerate(sets))
