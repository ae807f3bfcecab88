"""Best-fit packing planned on the histogram of lengths.

Documents are tokenised and cut once into pieces; only the histogram of piece lengths (at most ``capacity`` numbers,
whatever the corpus) goes to the driver. Best-fit decreasing runs over counts: bins with equal room are one group, and a
whole run of equal pieces is placed in a group at once. The plan is a short table of slot runs; each piece finds its slot by
its rank within its length.
"""

from __future__ import annotations

import bisect
import functools
import itertools
import json
import os
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowtrace.llm.common import Scratch, cells, column, local_table, ranked, slices, texts, words

CAPACITY = 2048
#: Distinct chunks, and distinct parts of them, whose ids one worker remembers before it starts afresh.
REMEMBERED = 800_000


def vocabulary(name: str = "word_bpe_49k.json") -> str:
    from flowtrace import _tokenizer_assets

    return _tokenizer_assets.path(name)


class Numbered(dict):
    """Numbers its keys as they are first asked for; ``new`` has those without ids yet."""

    def __init__(self) -> None:
        super().__init__()
        self.new: list = []

    def __missing__(self, key):
        self[key] = number = len(self)
        self.new.append(key)
        return number


class Known:
    """Numbers of 64-bit hashes, by open addressing; -1 for those not added. Hashes of one worker's chunks, so that none is met twice by chance."""

    def __init__(self, bits: int = 16) -> None:
        self.keys, self.numbers, self.n = np.zeros(1 << bits, np.uint64), np.zeros(1 << bits, np.int32), 0

    def of(self, h: np.ndarray) -> np.ndarray:
        out, at = np.full(len(h), -1, np.int64), np.arange(len(h))
        mask = np.uint64(len(self.keys) - 1)
        place = h & mask
        while len(at):
            there = self.keys[place]
            hit = there == h[at]
            out[at[hit]] = self.numbers[place[hit]]
            on = ~hit & (there != 0)
            at, place = at[on], (place[on] + np.uint64(1)) & mask
        return out

    def add(self, h: np.ndarray, numbers: np.ndarray) -> None:
        """Adds distinct hashes that are not there."""
        while 2 * (self.n + len(h)) > len(self.keys):
            held, old = self.keys != 0, (self.keys, self.numbers)
            self.__init__(len(self.keys).bit_length())
            self.add(old[0][held], old[1][held])
        self.n += len(h)
        mask = np.uint64(len(self.keys) - 1)
        place = h & mask
        while len(h):
            free = self.keys[place] == 0
            self.keys[place[free]] = h[free]
            own = free & (self.keys[place] == h)
            self.numbers[place[own]] = numbers[own]
            h, numbers, place = h[~own], numbers[~own], (place[~own] + np.uint64(1)) & mask


class Runs:
    """Arrays of ids under consecutive numbers."""

    def __init__(self) -> None:
        self.pool, self.ends, self.n = np.zeros(1 << 16, np.uint32), np.zeros(1 << 14, np.int64), 0

    def add(self, ids: np.ndarray, sizes: np.ndarray) -> None:
        used = int(self.ends[self.n])
        while len(self.pool) < used + len(ids):
            self.pool = np.concatenate([self.pool, np.zeros_like(self.pool)])
        while len(self.ends) < self.n + len(sizes) + 1:
            self.ends = np.concatenate([self.ends, np.zeros_like(self.ends)])
        self.pool[used : used + len(ids)] = ids
        self.ends[self.n + 1 : self.n + 1 + len(sizes)] = used + np.cumsum(sizes)
        self.n += len(sizes)

    def of(self, numbers: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of these numbers in a row, ids before each and in all)."""
        start = self.ends[numbers]
        total = np.zeros(len(numbers) + 1, np.int64)
        np.cumsum(self.ends[numbers + 1] - start, out=total[1:])
        return self.pool[np.repeat(start - total[:-1], np.diff(total)) + np.arange(total[-1])], total


class ChunkTokenizer:
    """Ids of texts by a tokenizer none of whose tokens reaches over white space.

    Chunks between white space are looked up by hash; a new chunk of plain letters and signs is parted as the tokenizer's first step does it,
    and its parts are looked up in turn. New parts are encoded together, without the steps they have behind them; the token that ends a word
    shows where each part ends. Any other chunk is encoded as it is.
    """

    #: Characters that no normalisation changes but for case.
    PLAIN = re.compile("[\x21-\x7e\xa1-\u012f\u0132-\u017e]+")
    SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"  # the vocabulary file's own pattern
    PARTS = regex.compile(SPLIT + r"|\n")

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.inner = Tokenizer.from_file(path)
        self.inner.encode_special_tokens = True
        steps = json.loads(self.inner.to_str())
        split = (steps.get("pre_tokenizer") or {}).get("pretokenizers", [{}])[0].get("pattern", {}).get("Regex")
        lower = any(x.get("type") == "Lowercase" for x in (steps.get("normalizer") or {}).get("normalizers", []))
        close = steps["model"].get("end_of_word_suffix")
        self.parted = bool(split == self.SPLIT and lower and close)
        if self.parted:
            first = {"type": "WhitespaceSplit"}
            steps |= {"normalizer": None, "pre_tokenizer": {"type": "Sequence", "pretokenizers": [first, *steps["pre_tokenizer"]["pretokenizers"][1:]]}}
            self.bare = Tokenizer.from_str(json.dumps(steps))
            self.bare.encode_special_tokens = True
            self.closing = np.zeros(self.inner.get_vocab_size() + 1, bool)
            self.closing[[i for t, i in self.inner.get_vocab().items() if t.endswith(close)]] = True
        self.clear()

    def clear(self) -> None:
        self.chunks, self.parts, self.chunk_ids, self.part_ids = Known(), Numbered(), Runs(), Runs()
        self.chunk_ids.add(np.zeros(0, np.uint32), np.zeros(1, np.int64))  # chunk 0: none
        self.parts["\n"]
        self.part_ids.add(np.zeros(0, np.uint32), np.zeros(1, np.int64))  # part 0: the end of a chunk
        self.parts.new.clear()

    def _encoded(self, strings: list[str], plain: bool) -> tuple[np.ndarray, np.ndarray]:
        """(ids in a row, sizes), by one call for all."""
        if plain:
            ids = np.array(self.bare.encode(" ".join(strings), add_special_tokens=False).ids, np.uint32)
            ends = np.flatnonzero(self.closing[ids])
            if len(ends) == len(strings):
                return ids, np.diff(ends, prepend=-1)
        each = [np.array(e.ids, np.uint32) for e in self.inner.encode_batch(strings, add_special_tokens=False)]
        return np.concatenate(each), np.array([len(x) for x in each])

    def _learn(self, chunks: list[str]) -> None:
        """Ids of further chunks; those that are not plain are one part each, marked by a zero character."""
        fits = [bool(self.parted and self.PLAIN.fullmatch(c)) for c in chunks]
        fine = itertools.compress(chunks, fits)
        found = self.PARTS.findall("\n".join([*fine, ""]).lower())
        numbers = np.fromiter(map(self.parts.__getitem__, found), np.int64, len(found))
        ends = np.append(0, np.flatnonzero(numbers == 0) + 1)  # before each plain chunk's parts, and after the last
        whole = np.array([self.parts["\0" + c] for c, f in zip(chunks, fits, strict=True) if not f], np.int64)
        for plain, new in itertools.groupby(self.parts.new, key=lambda x: x[0] != "\0"):
            for some in itertools.batched(new if plain else (x[1:] for x in new), 4096):
                self.part_ids.add(*self._encoded(list(some), plain))
        self.parts.new.clear()
        fits = np.array(fits, bool)
        sizes = np.ones(len(chunks), np.int64)
        sizes[fits] = np.diff(ends)
        start = np.cumsum(sizes) - sizes
        of = np.empty(int(sizes.sum()), np.int64)
        inside = np.repeat(fits, sizes)
        of[inside], of[start[~fits]] = numbers, whole
        ids, total = self.part_ids.of(of)
        self.chunk_ids.add(ids, np.diff(total[np.append(start, len(of))]))

    def encode(self, data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of the texts data[off[i]:off[i + 1]] in a row, ids before each and in all)."""
        if self.chunk_ids.n > REMEMBERED or len(self.parts) > REMEMBERED:
            self.clear()
        h, first, last, before = words(data, off)
        h = np.maximum(h, np.uint64(1))  # 0 marks free places
        at = self.chunks.of(h)
        fresh = np.flatnonzero(at < 0)
        if len(fresh):
            new, one, which = np.unique(h[fresh], return_index=True, return_inverse=True)
            a, b = first[fresh[one]], last[fresh[one]]
            raw = data.tobytes()
            numbers = np.arange(len(new)) + self.chunk_ids.n
            self._learn(b"\n".join([raw[x:y] for x, y in zip(a.tolist(), b.tolist(), strict=True)]).decode("utf-8", "replace").split("\n"))
            self.chunks.add(new, numbers)
            at[fresh] = numbers[which]
        ids, total = self.chunk_ids.of(at)
        return ids, total[before]


@functools.lru_cache(maxsize=1)
def tokenizer(path: str) -> ChunkTokenizer:
    """One for a worker; a task clears what it has looked up, since later tasks of other kinds need the memory."""
    return ChunkTokenizer(path)


def pieces(docs: DataFrame, path: str, capacity: int = CAPACITY) -> DataFrame:
    """(row_key, doc_id, piece, start, length, ids_crc32) of every row; a null text has the closing id alone."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        tokens = tokenizer(path)
        tokens.clear()
        for batch, data, off in slices(batches, 1 << 20):
            ids, before = tokens.encode(data, off)
            ids = np.insert(ids, before[1:], 0).astype("<u4")  # each document's closing id
            size = np.diff(before) + 1
            n = -(-size // capacity)
            doc = np.repeat(np.arange(len(size)), n)
            piece = np.arange(len(doc)) - np.repeat(np.cumsum(n) - n, n)
            length = np.minimum(capacity, size[doc] - piece * capacity)
            raw, ends = memoryview(ids).cast("B"), np.cumsum(length) * 4
            crc = [zlib.crc32(raw[a:b]) for a, b in zip((ends - length * 4).tolist(), ends.tolist(), strict=True)]
            rows = pa.array(doc)
            yield pa.RecordBatch.from_arrays([column(batch, "row_key").take(rows), column(batch, "doc_id").take(rows), pa.array(piece, pa.int32()), pa.array(piece * capacity), pa.array(length), pa.array(crc, pa.int64())], names=["row_key", "doc_id", "piece", "start", "length", "ids_crc32"])
        tokens.clear()

    return texts(docs).mapInArrow(run, "row_key long, doc_id long, piece int, start long, length long, ids_crc32 long")


def best_fit(counts: dict[int, int], capacity: int) -> list[dict]:
    """Slot runs: pieces ``first .. first + n`` of length ``length`` go to bins ``bin + i // each`` at ``offset + i % each * length``."""
    room: dict[int, list[tuple[int, int]]] = {}  # free room -> runs of bins (first bin, bins)
    rooms: list[int] = []
    slots, made = [], 0

    def free(r: int, first: int, n: int) -> None:
        if n and r:
            if r not in room:
                room[r] = []
                bisect.insort(rooms, r)
            room[r].append((first, n))

    for length in sorted(counts, reverse=True):
        todo, first = counts[length], 0
        while todo:
            at = bisect.bisect_left(rooms, length)
            if at < len(rooms):
                r = rooms[at]
                start, n = room[r].pop()
                if not room[r]:
                    del room[r], rooms[at]
            else:
                r, start = capacity, made
                n = -(-todo // (capacity // length))
                made += n
            each = r // length
            full = min(n, todo // each)
            some = todo - full * each if full < n and todo - full * each < each else 0
            placed = full * each + some
            slots.append({"length": length, "first": first, "n": placed, "bin": start, "each": each, "offset": capacity - r})
            free(r - each * length, start, full)
            if some:
                free(r - some * length, start + full, 1)
            free(r, start + full + (some > 0), n - full - (some > 0))
            todo -= placed
            first += placed
    return slots


def pack(docs: DataFrame, path: str, capacity: int = CAPACITY, scratch: Scratch | None = None) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32, sequence_id, offset), one row a piece.

    Repeated rows are packed each; null texts are empty and hold the closing id; texts longer than a sequence are cut;
    an empty table gives no rows. Ids and further columns play no part in the plan.
    """
    spark = docs.sparkSession
    cutted = (scratch or Scratch(spark)).save(pieces(docs, path, capacity), "pieces")
    counts = {r["length"]: r["count"] for r in cutted.groupBy("length").count().collect()}
    plan = local_table(spark, best_fit(counts, capacity), "length:bigint,first:bigint,n:bigint,bin:bigint,each:bigint,offset:bigint")
    at = ranked(cutted, ["length"], [F.col("row_key"), F.col("doc_id"), F.col("piece")], "rank", F.xxhash64("row_key", "piece"), cells(max(counts.values(), default=0)))
    slot = F.broadcast(plan.withColumnRenamed("length", "of"))  # at most a few runs for each of `capacity` lengths
    placed = at.join(slot, (F.col("length") == F.col("of")) & (F.col("rank") >= F.col("first")) & (F.col("rank") < F.col("first") + F.col("n")))
    i = F.col("rank") - F.col("first")
    return placed.select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("bin") + F.floor(i / F.col("each"))).cast("long").alias("sequence_id"), (F.col("offset") + i % F.col("each") * F.col("length")).cast("long").alias("offset"))
