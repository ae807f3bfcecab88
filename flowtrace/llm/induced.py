"""Suffix-array dedup by external induced sorting.

A suffix that is smaller than the one after it and follows a larger one is a pit; all others are induced from the pits. The strings between
pits are named by rank; if names repeat, the string of names is sorted first, by the same routine. Then two
scans induce the rest: going up, each suffix hands its left neighbour, if that is not smaller, to a queue; going down likewise
for the smaller ones. The queues hold tuples (symbol, suffix, common prefix with the tuple queued before under that symbol)
and only ever give out symbols in scan order, so they are kept in pages by symbol range, and pages far ahead can wait on disk.
Only the queues can: the string, its types, names, order and common prefixes are held in memory. A task therefore sorts a bounded
number of stretches, those that two hash passes left over, and at that size the queues stay below their limit. Common prefixes are
induced along with the order: one more than the least value between the two inducing suffixes.
"""

from __future__ import annotations

import bisect
import hashlib
import tempfile
from array import array
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowtrace.llm.common import Scratch
from flowtrace.llm.repeats import Windows, removals

BYTES = Windows("byte", 400, 32, most=2048, task=8192)
#: Bytes of the right context that make one symbol.
BLOCK = 64


class PagedQueue:
    """A monotone priority queue of (symbol, suffix, common prefix), first in first out within a symbol.

    Pages of symbols beyond the one in use are flat arrays; when they exceed ``limit`` numbers, they go to a file of the task's own
    that vanishes with it.
    """

    def __init__(self, symbols: int, limit: int = 3_000_000, page: int = 1 << 14):
        self.page, self.limit, self.held = page, limit, 0
        self.waiting: dict[int, array] = {}
        self.stored: dict[int, list[tuple[int, int]]] = {}
        self.file = None
        self.now, self.open = -1, {}

    def push(self, symbol: int, suffix: int, lcp: int) -> None:
        page = symbol // self.page
        if page == self.now:
            self.open.setdefault(symbol, []).append((suffix, lcp))
            return
        self.waiting.setdefault(page, array("q")).extend((symbol, suffix, lcp))
        self.held += 3
        if self.held > self.limit:
            self.spill()

    def spill(self) -> None:
        if self.file is None:
            self.file = tempfile.TemporaryFile()
        self.file.seek(0, 2)
        for page, rows in self.waiting.items():
            self.stored.setdefault(page, []).append((self.file.tell(), len(rows)))
            rows.tofile(self.file)
        self.waiting, self.held = {}, 0

    def under(self, symbol: int) -> list[tuple[int, int]]:
        """The list of a symbol; what is pushed while it is read shows up at its end."""
        page = symbol // self.page
        if page != self.now:
            self.now, self.open = page, {}
            parts = []
            for at, n in self.stored.pop(page, []):
                self.file.seek(at)
                parts.append(array("q"))
                parts[-1].fromfile(self.file, n)
            if page in self.waiting:
                parts.append(self.waiting.pop(page))
                self.held -= len(parts[-1])
            for rows in parts:
                for i in range(0, len(rows), 3):
                    self.open.setdefault(rows[i], []).append((rows[i + 1], rows[i + 2]))
        return self.open.setdefault(symbol, [])


class Valley:
    """Least of the values noted since an earlier moment, over a falling stack."""

    def __init__(self) -> None:
        self.times: list[int] = []
        self.values: list[int] = []

    def note(self, time: int, value: int) -> None:
        while self.values and self.values[-1] >= value:
            self.times.pop()
            self.values.pop()
        self.times.append(time)
        self.values.append(value)

    def since(self, time: int) -> int:
        return self.values[bisect.bisect_right(self.times, time)]


def common(t: list[int], a: int, b: int) -> int:
    n, k = len(t), 0
    while a + k < n and b + k < n and t[a + k] == t[b + k]:
        k += 1
    return k


def _pass(t: list[int], top: int, small: bytearray, seeds: Iterator[tuple[int, int, int]], up: bool, limit: int) -> tuple[list[int], list[int]]:
    """One scan. ``seeds``: (symbol, suffix, common prefix with the seed before) in scan order, after what is induced under their symbol.

    Going up induces the suffixes that are not small, going down the small ones. Returns the scan's suffixes and common prefixes, each with
    the one before it in the scan.
    """
    queue, valley, order, lcps = PagedQueue(top, limit), Valley(), [], []
    last: dict[int, int] = {}  # symbol -> time of the suffix that induced its newest tuple
    held = next(seeds, None)
    time = 0

    def visit(suffix: int, lcp: int) -> None:
        nonlocal time
        valley.note(time, lcp)
        order.append(suffix)
        lcps.append(lcp)
        if suffix and bool(small[suffix - 1]) != up:
            c = t[suffix - 1]
            before = last.get(c)
            queue.push(c if up else top - c, suffix - 1, 0 if before is None else 1 + valley.since(before))
            last[c] = time
        time += 1

    for key in range(top + 1):
        c = key if up else top - key
        rows = queue.under(key)
        i = 0
        while i < len(rows):
            visit(*rows[i])
            i += 1
        first = True
        while held is not None and held[0] == c:
            lcp = held[2]
            if first:
                lcp = common(t, order[-1], held[1]) if i else 0
            visit(held[1], lcp)
            held, first = next(seeds, None), False
        if i or not first:
            last.pop(c, None)
        queue.open.pop(key, None)
    return order, lcps


def suffix_array(t: list[int], limit: int = 3_000_000) -> tuple[list[int], list[int]]:
    """(suffixes in order, common prefix of each with the one before). The last symbol must be the one smallest."""
    n = len(t)
    if n == 1:
        return [0], [0]
    small = bytearray(n)
    small[n - 1] = 1
    for i in range(n - 2, -1, -1):
        small[i] = t[i] < t[i + 1] or (t[i] == t[i + 1] and small[i + 1])
    pits = [i for i in range(1, n) if small[i] and not small[i - 1]]
    pieces = [tuple(t[a : b + 1]) for a, b in zip(pits, pits[1:] + [n - 1], strict=True)]
    # A piece that goes on where another ends is followed by a fall there, the other by a rise: the longer one is smaller.
    names = {p: k for k, p in enumerate(sorted(set(pieces), key=lambda p: (*p, 1 << 62)))}
    if len(names) == len(pits):
        ranks = sorted(range(len(pits)), key=lambda i: names[pieces[i]])
        shared = [0] * len(pits)
    else:
        ranks, shared = suffix_array([names[p] for p in pieces], limit)
    seeds = []
    for k, r in enumerate(ranks):
        lcp = 0
        if k:
            a, b = r + shared[k], ranks[k - 1] + shared[k]
            done = pits[a] - pits[r] if a < len(pits) else n - 1 - pits[r]
            lcp = done + (common(t, pits[a], pits[b]) if a < len(pits) and b < len(pits) else 0)
        seeds.append((t[pits[r]], pits[r], lcp))
    top = max(t)
    # Seeds of one symbol follow each other; a seed first under its symbol has its value set by the scan.
    order, lcps = _pass(t, top, small, iter(seeds), True, limit)
    falls = []
    after = 0
    for suffix, lcp in zip(reversed(order), reversed(lcps), strict=True):
        if not small[suffix]:
            falls.append((t[suffix], suffix, after))
            after = lcp
        else:
            after = min(after, lcp) if falls else 0
    order, lcps = _pass(t, top, small, iter([*falls]), False, limit)
    if n - 1 not in order[-1:]:
        order.append(n - 1)
        lcps.append(0)
    order.reverse()
    return order, [0, *reversed(lcps[1:])]


def sorted_suffixes(suffixes: list[bytes], kind: Windows, block: int = BLOCK, limit: int = 3_000_000) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(order, common prefix in bytes with the one before, sizes) of byte strings, by induced sorting of their blocks.

    Blocks are named in byte order, so that the order of names is the order of bytes. Each string ends with a symbol of its own, below all
    blocks, so no suffix reaches into the next string.
    """
    parts = [[s[i : i + block] for i in range(0, len(s), block)] for s in suffixes]
    rank = {b: i for i, b in enumerate(sorted({b for p in parts for b in p}))}
    n = len(suffixes)
    t: list[int] = []
    starts = {}
    for i, p in enumerate(parts):
        starts[len(t)] = i
        t.extend(n + 1 + rank[b] for b in p)
        t.append(i + 1)
    t.append(0)
    order, lcps = suffix_array(t, limit)
    out, same, low = [], [], 0
    for suffix, lcp in zip(order, lcps, strict=True):
        low = min(low, lcp)
        if suffix in starts:
            i = starts[suffix]
            if out:
                a, b = parts[out[-1]], parts[i]
                k = min(low, len(a), len(b))
                more = 0
                if k < len(a) and k < len(b):
                    x, y = a[k], b[k]
                    m = min(len(x), len(y))
                    d = np.flatnonzero(np.frombuffer(x, np.uint8, m) != np.frombuffer(y, np.uint8, m))
                    more = int(d[0]) if len(d) else m
                same.append(min(k * block, len(suffixes[i]), len(suffixes[out[-1]])) + more)
            else:
                same.append(0)
            out.append(i)
            low = 1 << 60
    return np.array(out), np.minimum(np.array(same), kind.length), np.array([len(s) for s in suffixes])


def _as_is(body: bytes) -> tuple[int, str]:
    return len(body), hashlib.sha256(body).hexdigest()


def kept_bytes(body: bytes, spans: np.ndarray) -> bytes:
    out, at = [], 0
    for a, b in spans.tolist():
        out.append(body[at:a])
        at = b
    return b"".join([*out, body[at:]])


def _final(body: bytes, spans: np.ndarray) -> tuple[int, int, str]:
    return int((spans[:, 1] - spans[:, 0]).sum()), len(spans), hashlib.sha256(kept_bytes(body, spans)).hexdigest()


def dedup_digests(docs: DataFrame, kind: Windows = BYTES, scratch: Scratch | None = None) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256) of every row: bytes under a string that starts anywhere else go.

    Null and empty texts have no bytes; shorter texts than a string lose nothing; of repeated rows each loses what the other
    holds too; an empty table gives no rows.
    """
    base, less = removals(docs, kind, sorted_suffixes, _as_is, _final, "n_removed long, n_spans long, kept string", scratch)
    out = base.join(less, "row_key", "left")
    zero = [F.coalesce(c, F.lit(0)).cast("long").alias(c) for c in ("n_removed", "n_spans")]
    return out.select("doc_id", F.col("n").alias("n_bytes"), *zero, F.coalesce("kept", "digest").alias("kept_sha256"))


def deduplicated(docs: DataFrame, kind: Windows = BYTES, scratch: Scratch | None = None) -> DataFrame:
    """(doc_id, kept binary) of every row that loses bytes."""
    _, less = removals(docs, kind, sorted_suffixes, _as_is, lambda body, spans: (kept_bytes(body, spans),), "kept binary", scratch)
    return docs.withColumn("__key", F.xxhash64("doc_id", "text")).join(less.withColumnRenamed("row_key", "__key"), "__key").select("doc_id", "kept")
