"""Windows of a fixed length that stand more than once in a corpus: what the word trees and the byte sorter share.

A window (35 words, 400 bytes) is tied to an anchor, the smallest hashed k-gram inside it, so equal windows have equal
anchors at equal places. The corpus is cut to what can repeat in four steps, none of which drops a window that repeats:

1. ``anchored``: one pass hashes anchors. Those seen twice in a part are known at once and travel as a flag; the rest go to
   the bucket of their hash, where those that meet an equal one are found. So a very common anchor costs a flag a part.
2. ``contexts``: for every repeated anchor, the stretch of text that its windows cover, equal stretches of a part once.
   Seen from its anchor it is a suffix (to the right) and what stands before it (to the left).
3. ``groups``: suffixes go by prefix. A prefix with too many of them is made longer: windows are then tied to more starts, each
   of which covers fewer windows and so shares a longer prefix, down to one start a window, where counting does. Prefix
   groups are packed into tasks of bounded size.
4. ``repeated_windows``: in a task, given suffixes in order with their common prefixes, a window with o symbols left of its start
   repeats if another suffix under the same node of depth length - o has the same o symbols on its left.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowtrace.llm.common import Scratch, column, grams, mix, partitions, slices, texts, words

_U = np.uint64
#: Far above node numbers and symbols of bytes: scrambled from 0, these would meet, and a ^ b is b ^ a.
_FAR = _U(0x9E3779B97F4A7C15)


@dataclass(frozen=True)
class Windows:
    unit: str  # "word" or "byte"
    length: int
    gram: int
    #: Suffixes that one prefix may have before it is made longer, and that one task is meant to hold.
    most: int = 2048
    task: int = 16384

    def symbols(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(symbol hashes, first bytes, end bytes, symbols before each text)."""
        if self.unit == "word":
            return words(data, offsets)
        at = np.arange(len(data))
        return data.astype(np.uint64) + _U(1), at, at + 1, offsets

    def cut(self, data: bytes, starts: np.ndarray, ends: np.ndarray, a: int, b: int) -> bytes:
        """The symbols a .. b - 1 in one string."""
        if a >= b:
            return b""
        if self.unit == "byte":
            return data[a:b]
        return b" ".join(data[starts[a] : ends[b - 1]].split())


def anchors(sym: np.ndarray, before: np.ndarray, kind: Windows) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(anchor, first window, last window, hash) of each run of windows that share an anchor; positions among all symbols.

    k-grams that repeat themselves after a short step come last in the order: a long run of one word has few anchors only if
    something else stands nearby, and runs are many equal windows anyway.
    """
    n, k, wide = len(sym), kind.gram, kind.length - kind.gram + 1
    none = np.zeros(0, np.int64)
    sizes = np.diff(before)
    if n < kind.length or not (sizes >= kind.length).any():
        return none, none, none, np.zeros(0, np.uint64)
    g = grams(sym, k)
    part = grams(sym, k // 2)
    low = np.zeros(len(g), bool)
    for q in range(1, k // 2 + 1):
        low |= part[: len(g)] == part[q : q + len(g)]
    bits = max(20, int(n).bit_length())
    mask = _U((1 << bits) - 1)
    v = ((g >> _U(1)) | (low.astype(np.uint64) << _U(63))) & ~mask | np.arange(len(g), dtype=np.uint64)
    width, m = 1, v
    while width * 2 <= wide:
        m = np.minimum(m[:-width], m[width:])
        width *= 2
    count = n - kind.length + 1
    at = (np.minimum(m[:count], m[wide - width : wide - width + count]) & mask).astype(np.int64)
    edge = np.zeros(n + 2, np.int32)
    ok = sizes >= kind.length
    np.add.at(edge, before[:-1][ok], 1)
    np.add.at(edge, before[1:][ok] - kind.length + 1, -1)
    valid = np.cumsum(edge[:count]) > 0
    p = np.flatnonzero(valid)
    first = np.ones(len(p), bool)
    first[1:] = (at[p[1:]] != at[p[:-1]]) | (p[1:] != p[:-1] + 1)
    i = np.flatnonzero(first)
    last = np.append(i[1:], len(p)) - 1
    a = at[p[i]]
    return a, p[i], p[last], g[a]


_ENTRY = np.dtype([("hash", "<u8"), ("key", "<i8"), ("pos", "<i4")])
_SEEN = "kind int, bucket int, row_key long, doc_id long, n long, digest string, payload binary"


def _table(rows: dict[str, list], types: dict[str, pa.DataType]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(rows[c], t) for c, t in types.items()], names=list(types))


def anchored(docs: DataFrame, kind: Windows, buckets: int, digest: Callable[[bytes], tuple[int, str]]) -> DataFrame:
    """Rows of three kinds. 0: anchors for a bucket; 1: places of anchors that repeat in their part; 2: a document's count and digest as it stands."""
    types = {"kind": pa.int32(), "bucket": pa.int32(), "row_key": pa.int64(), "doc_id": pa.int64(), "n": pa.int64(), "digest": pa.string(), "payload": pa.binary()}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found = []
        for batch, data, off in slices(batches):
            keys, ids = column(batch, "row_key").to_numpy(), column(batch, "doc_id").to_pylist()
            raw = data.tobytes()
            own = [digest(raw[a:b]) for a, b in zip(off[:-1], off[1:], strict=True)]
            n = len(own)
            yield _table({"kind": [2] * n, "bucket": [None] * n, "row_key": keys, "doc_id": ids, "n": [x[0] for x in own], "digest": [x[1] for x in own], "payload": [None] * n}, types)
            sym, _, _, before = kind.symbols(data, off)
            a, _, _, h = anchors(sym, before, kind)
            if len(a):
                doc = np.searchsorted(before, a, "right") - 1
                e = np.empty(len(a), _ENTRY)
                e["hash"], e["key"], e["pos"] = h, keys[doc], a - before[doc]
                found.append(e)
        if not found:
            return
        e = np.concatenate(found)
        e = e[np.argsort(e["hash"], kind="stable")]
        new = np.ones(len(e), bool)
        new[1:] = e["hash"][1:] != e["hash"][:-1]
        group = np.cumsum(new) - 1
        twice = np.bincount(group)[group] > 1
        yield from _places(e[twice], types)
        sent = e[~twice | new]
        flags = twice[~twice | new]
        sent["pos"] = np.where(flags, -1, sent["pos"])
        to = (sent["hash"] % _U(buckets)).astype(np.int64)
        order = np.argsort(to, kind="stable")
        edges = np.searchsorted(to[order], np.arange(buckets + 1))
        rows: dict[str, list] = {c: [] for c in types}
        for b in range(buckets):
            if edges[b] < edges[b + 1]:
                for c, x in zip(types, (0, b, None, None, None, None, sent[order[edges[b] : edges[b + 1]]].tobytes()), strict=True):
                    rows[c].append(x)
        yield _table(rows, types)

    return texts(docs).mapInArrow(run, _SEEN)


def _places(e: np.ndarray, types: dict[str, pa.DataType]) -> Iterator[pa.RecordBatch]:
    if len(e):
        e = e[np.argsort(e["key"], kind="stable")]
        edges = np.flatnonzero(np.append(True, e["key"][1:] != e["key"][:-1]))
        n = len(edges)
        rows = {"row_key": e["key"][edges], "payload": [np.ascontiguousarray(x).tobytes() for x in np.split(e["pos"], edges[1:])]}
        yield _table(rows | {c: [1 if c == "kind" else None] * n for c in types if c not in rows}, types)


def meet(seen: DataFrame) -> DataFrame:
    """(row_key, payload): places of anchors of buckets that have an equal anchor in another part."""

    def run(group: pd.DataFrame) -> pd.DataFrame:
        e = np.frombuffer(b"".join(group["payload"]), _ENTRY)
        e = e[np.argsort(e["hash"], kind="stable")]
        new = np.ones(len(e), bool)
        new[1:] = e["hash"][1:] != e["hash"][:-1]
        g = np.cumsum(new) - 1
        again = (np.bincount(g)[g] > 1) & (e["pos"] >= 0)
        e = e[again]
        e = e[np.argsort(e["key"], kind="stable")]
        if not len(e):
            return pd.DataFrame({"row_key": np.zeros(0, np.int64), "payload": []})
        edges = np.flatnonzero(np.append(True, e["key"][1:] != e["key"][:-1]))
        return pd.DataFrame({"row_key": e["key"][edges], "payload": [np.ascontiguousarray(x).tobytes() for x in np.split(e["pos"], edges[1:])]})

    return seen.where("kind = 0").select("bucket", "payload").groupBy("bucket").applyInPandas(run, "row_key long, payload binary")


_CONTEXT = "row_key long, at binary, ctx binary, prefix long, mult int, left binary, right binary, low int, high int, shift int"


def contexts(hits: DataFrame, kind: Windows) -> DataFrame:
    """Rows with row_key: the places where a context stands in a document. Rows without: a context of a part, with the windows ``low`` .. ``high`` symbols left of its anchor."""
    types = {"row_key": pa.int64(), "at": pa.binary(), "ctx": pa.binary(), "prefix": pa.int64(), "mult": pa.int32(), "left": pa.binary(), "right": pa.binary(), "low": pa.int32(), "high": pa.int32(), "shift": pa.int32()}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[bytes, list] = {}
        held = 0

        def flush() -> pa.RecordBatch:
            n = len(known)
            rows = {c: [x[i] for x in known.values()] for i, c in enumerate(("prefix", "mult", "left", "right", "low", "high"))}
            out = _table({"row_key": [None] * n, "at": [None] * n, "ctx": list(known), **rows, "shift": [0] * n}, types)
            known.clear()
            return out

        for batch, data, off in slices(batches):
            keys = column(batch, "row_key").to_numpy()
            places = column(batch, "places").to_pylist()
            raw = data.tobytes()
            sym, starts, ends, before = kind.symbols(data, off)
            want = np.unique(np.concatenate([np.frombuffer(b"".join(p), "<i4").astype(np.int64) + before[i] for i, p in enumerate(places)]))
            a, first, last, h = anchors(sym, before, kind)
            at = np.flatnonzero(np.isin(a, want))
            doc = np.searchsorted(before, a, "right") - 1
            stands: dict[tuple[int, bytes], list[int]] = {}
            for i in at:
                s, lo, hi = int(a[i]), int(first[i]), int(last[i])
                left, right = kind.cut(raw, starts, ends, lo, s), kind.cut(raw, starts, ends, s, hi + kind.length)
                ctx = hashlib.blake2b(b"%d %d %d " % (s - hi, s - lo, len(left)) + left + right, digest_size=16).digest()
                stands.setdefault((int(doc[i]), ctx), []).append(lo - int(before[doc[i]]))
                if ctx in known:
                    known[ctx][1] += 1
                else:
                    known[ctx] = [h[i].view(np.int64), 1, left, right, s - hi, s - lo]
                    held += len(left) + len(right) + 300
            rows = {"row_key": [keys[d] for d, _ in stands], "ctx": [c for _, c in stands], "at": [np.array(x, "<i4").tobytes() for x in stands.values()]}
            yield _table(rows | {c: [None] * len(stands) for c in types if c not in rows}, types)
            if held > 96 << 20:
                yield flush()
                held = 0
        if known:
            yield flush()

    return hits.mapInArrow(run, _CONTEXT)


def _joined(strings: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    off = np.zeros(len(strings) + 1, np.int64)
    np.cumsum([len(x) for x in strings], out=off[1:])
    return np.frombuffer(b"".join(strings), np.uint8), off


def grid(strings: list[bytes], kind: Windows, wide: int, backwards: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """A row of symbol hashes for each string (zeros after its end) and their numbers; backwards: the last symbol first."""
    sym, _, _, before = kind.symbols(*_joined(strings))
    size = np.diff(before)
    out = np.zeros((len(strings), wide), np.uint64)
    row = np.repeat(np.arange(len(strings)), size)
    col = np.arange(len(sym)) - before[:-1][row]
    if backwards:
        col = size[row] - 1 - col
    keep = col < wide
    out[row[keep], col[keep]] = sym[keep]
    return out, size


def longer(rows: DataFrame, kind: Windows, step: int) -> DataFrame:
    """Contexts anew, with starts every ``step`` symbols and prefixes of length - step + 1."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            out = []
            for ctx, mult, left, right, low, high, shift in zip(b["ctx"], b["mult"], b["left"], b["right"], b["low"], b["high"], b["shift"], strict=True):
                head, tail = (left.split(b" ") if left else [], right.split(b" ")) if kind.unit == "word" else (left, right)
                glue = (lambda x: b" ".join(x)) if kind.unit == "word" else bytes
                whole, mid = head + tail, len(head)
                for j in range(low // step * step, high + 1, step):
                    lo, hi = max(low - j, 0), min(high - j, step - 1)
                    if lo > hi:
                        continue
                    s = mid - j
                    prefix = hashlib.blake2b(glue(whole[s : s + kind.length - step + 1]), digest_size=8).digest()
                    out.append((ctx, int.from_bytes(prefix, "little", signed=True), mult, glue(whole[s - hi : s]), glue(whole[s : s + kind.length - lo]), lo, hi, shift + j))
            yield pd.DataFrame(out, columns=["ctx", "prefix", "mult", "left", "right", "low", "high", "shift"])

    return rows.mapInPandas(run, "ctx binary, prefix long, mult int, left binary, right binary, low int, high int, shift int")


def repeated_windows(order: np.ndarray, lcp: np.ndarray, sizes: np.ndarray, left: np.ndarray, low: np.ndarray, high: np.ndarray, mult: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """(row, o) of all windows that repeat.

    ``order`` sorts the suffixes, ``lcp[i]`` is the common prefix of the i-th with the one before; ``left`` has the symbols left of each
    start, nearest first. At depth length - o the suffixes between two smaller lcp values stand under one node.
    """
    low, high, mult, left, sizes = low[order], high[order], mult[order], left[order], sizes[order]
    h = np.full(len(order), _FAR)
    rows, offs = [], []
    for o in range(int(high.max(initial=-1)) + 1):
        if o:
            h = mix(h + left[:, o - 1] + _U(o))
        live = np.flatnonzero((low <= o) & (o <= high) & (sizes >= length - o))
        if not len(live):
            continue
        node = np.cumsum(lcp < length - o)[live]
        key = mix(node.astype(np.uint64)) ^ h[live]
        by = np.argsort(key, kind="stable")
        k = key[by]
        new = np.ones(len(k), bool)
        new[1:] = k[1:] != k[:-1]
        g = np.cumsum(new) - 1
        twice = np.bincount(g, mult[live][by])[g] > 1
        hit = live[by[twice]]
        rows.append(hit)
        offs.append(np.full(len(hit), o))
    if not rows:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    return order[np.concatenate(rows)], np.concatenate(offs)


def _ranges(row: np.ndarray, o: np.ndarray) -> Iterator[tuple[int, bytes]]:
    """(row, pairs of first and last o) of its repeated windows."""
    by = np.lexsort((o, row))
    row, o = row[by], o[by]
    new = np.ones(len(row), bool)
    new[1:] = (row[1:] != row[:-1]) | (o[1:] != o[:-1] + 1)
    i = np.flatnonzero(new)
    pairs = np.stack([o[i], o[np.append(i[1:], len(o)) - 1]], 1).astype("<i4")
    owner = row[i]
    cut = np.flatnonzero(np.append(True, owner[1:] != owner[:-1]))
    for a, b in zip(cut, np.append(cut[1:], len(owner)), strict=True):
        yield int(owner[a]), pairs[a:b].tobytes()


Sorter = Callable[[list[bytes], Windows], tuple[np.ndarray, np.ndarray, np.ndarray]]


def marks(rows: DataFrame, kind: Windows, sort: Sorter, tasks: int) -> DataFrame:
    """(ctx, spans): repeated windows of contexts, from prefix groups packed into ``tasks`` tasks; o counts from the context's own anchor."""

    def run(group: pd.DataFrame) -> pd.DataFrame:
        order, lcp, sizes = sort(list(group["right"]), kind)
        low, high, shift = (group[c].to_numpy() for c in ("low", "high", "shift"))
        left, _ = grid(list(group["left"]), kind, int(high.max()), True)
        row, o = repeated_windows(order, lcp, sizes, left, low, high, group["mult"].to_numpy(), kind.length)
        if not len(row):
            return pd.DataFrame({"ctx": [], "spans": []})
        ctx = group["ctx"].to_numpy()
        found = list(_ranges(row, o + shift[row]))
        return pd.DataFrame({"ctx": [ctx[i] for i, _ in found], "spans": [x for _, x in found]}).drop_duplicates()

    packed = rows.withColumn("task", F.pmod(F.xxhash64("prefix"), F.lit(tasks)))
    return packed.groupBy("task").applyInPandas(run, "ctx binary, spans binary")


def groups(rows: DataFrame, kind: Windows, sort: Sorter, scratch: Scratch) -> DataFrame:
    """Marks of all contexts: prefixes are made longer where they have too many suffixes."""
    out, step, k = None, kind.length - kind.gram + 1, 0
    while True:
        total = rows.count()
        tasks = max(partitions(scratch.spark), math.ceil(total / kind.task))
        hot = scratch.save(rows.groupBy("prefix").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > kind.most).select("prefix"), f"hot{k}")
        some = not hot.isEmpty()
        cold = marks(rows.join(hot, "prefix", "left_anti") if some else rows, kind, sort, tasks)
        out = cold if out is None else out.union(cold)
        if not some:
            return out
        step = max(1, step // 4)
        rows = scratch.save(longer(rows.join(hot, "prefix", "left_semi"), kind, step), f"rows{k + 1}")
        k += 1
        if step == 1:  # a prefix is a whole window now
            again = rows.groupBy("prefix").agg(F.sum("mult").alias("n")).where("n > 1").select("prefix")
            number = [F.lpad(F.hex(F.shiftright(F.col("shift"), b).bitwiseAND(255)), 2, "0") for b in (0, 8, 16, 24)]  # little end first
            whole = rows.join(again, "prefix", "left_semi").select("ctx", F.unhex(F.concat(*number, *number)).alias("spans"))
            return out.union(whole)


def removals(docs: DataFrame, kind: Windows, sort: Sorter, digest: Callable[[bytes], tuple[int, str]], final: Callable[[bytes, np.ndarray], tuple], shape: str, scratch: Scratch | None = None) -> tuple[DataFrame, DataFrame]:
    """(every document's count and digest as it stands, by row_key; results of ``final`` for documents that lose symbols).

    ``final(body, spans)`` gets the symbols to remove as disjoint, ascending ranges. Null texts are empty.
    """
    scratch = scratch or Scratch(docs.sparkSession)
    n = partitions(docs.sparkSession)
    seen = scratch.save(anchored(docs, kind, n, digest), "anchors")
    places = seen.where("kind = 1").select("row_key", "payload").union(meet(seen)).groupBy("row_key").agg(F.collect_list("payload").alias("places"))
    hits = scratch.save(texts(docs).drop("doc_id").join(places, "row_key"), "hits")
    found = scratch.save(contexts(hits, kind), "contexts")
    rows = found.where(F.col("row_key").isNull()).select("ctx", "prefix", "mult", "left", "right", "low", "high", "shift")
    tops = rows.groupBy("ctx").agg(F.max("high").alias("high"))
    marked = groups(rows, kind, sort, scratch).groupBy("ctx").agg(F.collect_set("spans").alias("spans")).join(tops, "ctx")
    marked = scratch.save(marked, "marks")  # written, so that the next join has two plain sides and a context in very many documents is split
    scratch.drop(*[f"{x}{k}" for x in ("hot", "rows") for k in range(8)])
    stands = found.where(F.col("row_key").isNotNull()).select("row_key", "at", "ctx")
    spans = stands.join(marked, "ctx").groupBy("row_key").agg(F.collect_list(F.struct("at", "high", "spans")).alias("spans"))
    fields = [x.split()[0] for x in shape.split(", ")]
    length = kind.length

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for key, body, held in zip(b.column(0), b.column(1), b.column(2), strict=True):
                parts = []
                for x in held.as_py():
                    pairs = np.frombuffer(b"".join(x["spans"]), "<i4").reshape(-1, 2)
                    start = np.frombuffer(x["at"], "<i4").astype(np.int64)[:, None] + x["high"]
                    parts.append(np.stack([start - pairs[:, 1], start - pairs[:, 0] + length], 2).reshape(-1, 2))
                r = np.concatenate(parts)
                r = r[np.argsort(r[:, 0], kind="stable")]
                top = np.maximum.accumulate(r[:, 1])
                new = np.append(True, r[1:, 0] > top[:-1])
                i = np.flatnonzero(new)
                r = np.stack([r[i, 0], top[np.append(i[1:], len(r)) - 1]], 1)
                out.append((key.as_py(), *final(body.as_buffer().to_pybytes(), r)))
            if out:
                yield pa.RecordBatch.from_pandas(pd.DataFrame(out, columns=["row_key", *fields]), preserve_index=False)

    less = hits.select("row_key", "body").join(spans, "row_key").mapInArrow(run, f"row_key long, {shape}").dropDuplicates(["row_key"])
    return seen.where("kind = 2").select("row_key", "doc_id", "n", "digest"), less
