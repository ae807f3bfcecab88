"""N-gram Jaccard join by parity sketches.

A document is the set of its distinct word n-grams. Tokens are hashed into parts, and a part's word is the XOR of its tokens'
hashes: a token that only one of two documents has changes at most one part, so the number of parts that differ bounds the
symmetric difference from below. Jaccard >= 0.8 leaves a symmetric difference of at most (|A| + |B|) / 9. A size band has more
parts than that, so two linked documents agree in one (pigeonhole), and equal part words are the join key. Parts with two
tokens or more suffice as keys for a document that has more of them than differences; one that has not also sends its parts
with one token, and in the last resort its empty ones, to others in the same position. So no link is lost.

Candidates are compared by a second, narrow parity sketch (Hamming distance against the same bound) and then verified on the
tokens. Documents with equal sets are one class throughout. Within a key, pairs with the key's smallest member come first, and with
them, in blocks, each member's nearest by sketch; what they connect needs no more pairs. Then members of one key in different components
are compared in blocks: each with its nearest, as long as that joins components, and at last all pairs that are left. Pairs inside a
component are never made after that first round.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowtrace.llm.common import LOWER, Scratch, column, components, grams, mix, observed, partitions, slices, texts, thinned, words

_U = np.uint64
#: Members of a key that one block of pairs holds.
BLOCK = 4096
#: Rounds of nearest pairs, the first one included, before all pairs that are left.
NEAREST = 3
#: Keys that one bucket is meant to hold.
BUCKET = 4_000_000
_KEY = np.dtype([("low", "<u4"), ("high", "<u2"), ("sid", "<i8")])


def token_sets(data: np.ndarray, off: np.ndarray, n: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """(tokens, tokens before each text): the distinct n-grams of words of each text, ascending; a shorter text is one token."""
    h, _, _, before = words(LOWER[data], off)
    size = np.diff(before)
    docs = len(size)
    g = grams(h, n) if len(h) >= n else np.zeros(0, np.uint64)
    doc = np.repeat(np.arange(docs), size)
    start = np.arange(len(h))
    whole = np.flatnonzero(start + n <= before[1:][doc]) if len(h) else np.zeros(0, np.int64)
    tokens, owner = g[whole], doc[whole]
    short = np.flatnonzero((size > 0) & (size < n))
    if len(short):
        few = []
        for i in short:
            x = _U(size[i])
            for w in h[before[i] : before[i + 1]]:
                x = mix(np.array([x]) * _U(31) + w)[0]
            few.append(x)
        tokens, owner = np.concatenate([tokens, np.array(few, np.uint64)]), np.concatenate([owner, short])
    order = np.lexsort((tokens, owner))
    tokens, owner = tokens[order], owner[order]
    new = np.ones(len(tokens), bool)
    new[1:] = (tokens[1:] != tokens[:-1]) | (owner[1:] != owner[:-1])
    tokens, owner = tokens[new], owner[new]
    return tokens, np.searchsorted(owner, np.arange(docs + 1))


def set_ids(tokens: np.ndarray, before: np.ndarray) -> np.ndarray:
    """A hash of each (non-empty) set; 0 for empty ones."""
    out = np.zeros(len(before) - 1, np.uint64)
    some = np.flatnonzero(np.diff(before))
    if len(some):
        total = np.add.reduceat(mix(tokens ^ _U(0x5851F42D4C957F2D)), before[:-1][some])
        out[some] = mix(total + np.diff(before)[some].astype(np.uint64) * _U(0x9E3779B97F4A7C15))
    return out


def band_of(size: np.ndarray) -> np.ndarray:
    return np.frexp(np.maximum(size, 1).astype(float))[1] - 1


def sketches(tokens: np.ndarray, before: np.ndarray) -> list[bytes | None]:
    """Parity of tokens by bit, 4 * 2^band bits, 8 at least; halves of a sketch, XORed, are the sketch of the band below.

    So few bits still tell a similarity of 0.77 from one of 0.8, and a set's sketch goes wherever it shares a key.
    """
    size = np.diff(before)
    bits = mix(tokens ^ _U(0x2545F4914F6CDD1D))
    out: list[bytes | None] = []
    for i, band in enumerate(band_of(size)):
        m = max(8, 4 << int(band))
        at = (bits[before[i] : before[i + 1]] & _U(m - 1)).astype(np.int64)
        out.append(np.packbits((np.bincount(at, minlength=m) & 1).astype(np.uint8)).tobytes() if size[i] else None)
    return out


def part_keys(tokens: np.ndarray, before: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(text, key): pigeonhole keys of every set in its own size band and, where a partner may be smaller, in the one below."""
    size = np.diff(before)
    band = band_of(size)
    owner = np.repeat(np.arange(len(size)), size)
    docs, keys = [], []
    for down in (0, 1):
        b = band - down
        takes = (size >= 4) & (b >= 0)  # three tokens or fewer leave no room for a difference
        if down:
            takes &= (4 * size + 4) // 5 < (1 << band)
            least = (2 * (1 << np.maximum(b, 0)) - 1 + size) // 9
        else:
            least = size // 4
        at = np.flatnonzero(takes[owner])
        if not len(at):
            continue
        who, t = owner[at], tokens[at]
        low = 1 << np.maximum(b, 0)
        parts = np.maximum((0.8 * low).astype(np.int64), low * 9 // 16 + 1)  # one number a band, above all bounds in it
        part = (mix(t ^ _U(0x1B873593CC9E2D51)) % parts[who].astype(np.uint64)).astype(np.int64)
        order = np.lexsort((part, who))
        who, part, t = who[order], part[order], t[order]
        new = np.ones(len(who), bool)
        new[1:] = (who[1:] != who[:-1]) | (part[1:] != part[:-1])
        i = np.flatnonzero(new)
        count = np.diff(np.append(i, len(who)))
        word = np.bitwise_xor.reduceat(t, i)
        who, part = who[i], part[i]
        rich = np.bincount(who, count >= 2, minlength=len(size)) > least
        full = np.bincount(who, minlength=len(size)) > least
        key = mix(word + mix(part.astype(np.uint64) + (b[who].astype(np.uint64) << _U(40))))
        keep = (count >= 2) | ~rich[who]
        key = np.where(count >= 2, key, key ^ _U(0x94D049BB133111EB))
        docs.append(who[keep])
        keys.append(key[keep])
        for d in np.flatnonzero(takes & ~full):
            none = np.setdiff1d(np.arange(parts[d]), part[who == d]).astype(np.uint64)
            docs.append(np.full(len(none), d))
            keys.append(mix(none + (_U(int(b[d])) << _U(40)) + _U(0xBF58476D1CE4E5B9)))
    if not docs:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    return np.concatenate(docs), np.concatenate(keys)


def sets(docs: DataFrame, n: int = 5) -> DataFrame:
    """(row_key, doc_id, n, sid, sketch, keys) of every row; a document without words has n 0 and no sid. keys: six bytes each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, data, off in slices(batches):
            tokens, before = token_sets(data, off, n)
            size, sid = np.diff(before), set_ids(tokens, before).view(np.int64)
            doc, key = part_keys(tokens, before)
            order = np.argsort(doc, kind="stable")
            raw = np.ascontiguousarray(key[order].astype("<u8").view(np.uint8).reshape(-1, 8)[:, 2:])
            ends = np.searchsorted(doc[order], np.arange(len(size) + 1)) * 6
            keys = pa.Array.from_buffers(pa.binary(), len(size), [None, pa.py_buffer(ends.astype(np.int32)), pa.py_buffer(raw)])
            yield pa.RecordBatch.from_arrays([column(batch, "row_key"), column(batch, "doc_id"), pa.array(size, pa.int64()), pa.array(sid, pa.int64(), mask=size == 0), pa.array(sketches(tokens, before), pa.binary()), keys], names=["row_key", "doc_id", "n", "sid", "sketch", "keys"])

    return texts(docs).mapInArrow(run, "row_key long, doc_id long, n long, sid long, sketch binary, keys binary")


def keyed(own: DataFrame, buckets: int) -> DataFrame:
    """(bucket, payload): keys and set ids, equal sets of a part once."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, found, held = set(), [], 0

        def flush() -> pa.RecordBatch:
            e = np.concatenate(found)
            to = (mix((e["low"].astype(np.uint64) << _U(16)) | e["high"]) % _U(buckets)).astype(np.int64)
            order = np.argsort(to, kind="stable")
            edges = np.searchsorted(to[order], np.arange(buckets + 1))
            some = np.flatnonzero(edges[1:] > edges[:-1]).tolist()
            found.clear()
            return pa.RecordBatch.from_arrays([pa.array(some, pa.int32()), pa.array([e[order[edges[b] : edges[b + 1]]].tobytes() for b in some], pa.binary())], names=["bucket", "payload"])

        for batch in batches:
            sids = batch.column(0).to_pylist()
            for sid, raw in zip(sids, batch.column(1), strict=True):
                if sid in known:
                    continue
                known.add(sid)
                x = np.frombuffer(raw.as_buffer(), np.uint8).reshape(-1, 6)
                e = np.empty(len(x), _KEY)
                e["high"], e["low"] = x[:, :2].copy().view("<u2")[:, 0], x[:, 2:].copy().view("<u4")[:, 0]
                e["sid"] = sid
                found.append(e)
                held += len(e)
                if held > 3_000_000:
                    yield flush()
                    held = 0
        if held:
            yield flush()

    return own.where("n > 0 and length(keys) > 0").select("sid", "keys").mapInArrow(run, "bucket int, payload binary")


def members(sent: DataFrame) -> DataFrame:
    """(grp, lead, sid, size): the sets of each key that has more than one; keys with the same sets are one group."""

    def run(group: pd.DataFrame) -> pd.DataFrame:
        e = np.frombuffer(b"".join(group["payload"]), _KEY)
        key = (e["low"].astype(np.uint64) << _U(16)) | e["high"]
        order = np.lexsort((e["sid"], key))
        key, sid = key[order], e["sid"][order]
        new = np.ones(len(key), bool)
        new[1:] = (key[1:] != key[:-1]) | (sid[1:] != sid[:-1])
        key, sid = key[new], sid[new]
        first = np.ones(len(key), bool)
        first[1:] = key[1:] != key[:-1]
        i = np.flatnonzero(first)
        size = np.diff(np.append(i, len(key)))
        total = np.add.reduceat(mix(sid.view(np.uint64)), i) if len(i) else np.zeros(0, np.uint64)
        grp = mix(total + size.astype(np.uint64))
        _, once = np.unique(grp, return_index=True)
        keep = np.zeros(len(i), bool)
        keep[once] = True
        keep &= size > 1
        rows = np.repeat(keep, size)
        return pd.DataFrame({"grp": np.repeat(grp, size)[rows].view(np.int64), "lead": np.repeat(sid[i], size)[rows] if len(i) else sid[rows], "sid": sid[rows], "size": np.repeat(size, size)[rows]})

    return sent.groupBy("bucket").applyInPandas(run, "grp long, lead long, sid long, size long").dropDuplicates(["grp", "sid"])


def folded(sketch: bytes, to: int) -> np.ndarray:
    """A sketch as bytes of the length of a smaller band's."""
    x = np.frombuffer(sketch, np.uint8)
    while len(x) > to:
        x = x[: len(x) // 2] ^ x[len(x) // 2 :]
    return x


def near(pairs: DataFrame, sketched: DataFrame) -> DataFrame:
    """Pairs (a, b) whose sizes and sketches allow a link."""
    left = sketched.select(F.col("sid").alias("a"), F.col("n").alias("na"), F.col("sketch").alias("sa"))
    right = sketched.select(F.col("sid").alias("b"), F.col("n").alias("nb"), F.col("sketch").alias("sb"))
    both = pairs.join(left, "a").join(right, "b").where("5 * na >= 4 * nb and 5 * nb >= 4 * na").select("a", "b", "na", "nb", "sa", "sb")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            far = [int(np.bitwise_count(folded(x, min(len(x), len(y))) ^ folded(y, min(len(x), len(y)))).sum()) for x, y in zip(b["sa"], b["sb"], strict=True)]
            yield b[np.array(far, np.int64) * 9 <= b["na"] + b["nb"]][["a", "b"]]

    return both.mapInPandas(run, "a long, b long")


def across(rows: DataFrame, tasks: int, nearest: bool) -> DataFrame:
    """Pairs (a, b) of one group with different labels whose sizes and sketches allow a link; rows: grp, size, sid, label, n, sketch, asks.

    ``nearest``: for each row that asks, and each block, the member with the least distance, so no more pairs than documents.
    """
    blocks = F.ceil(F.col("size") / BLOCK).cast("int")
    own = F.pmod(F.xxhash64("sid"), blocks).cast("int")
    cut = rows.withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), blocks - 1)))
    cut = cut.withColumn("cell", F.xxhash64("grp", F.least("own", "other"), F.greatest("own", "other")))

    def run(group: pd.DataFrame) -> pd.DataFrame:
        out = []
        for _, g in group.groupby("cell", sort=False):
            to = min(len(x) for x in g["sketch"])
            s = np.stack([folded(x, to) for x in g["sketch"]])
            sid, label, n, block = g["sid"].to_numpy(), g["label"].to_numpy(), g["n"].to_numpy(), g["own"].to_numpy()
            mixed = block.min() != block.max()
            for i in np.flatnonzero(g["asks"].to_numpy()) if nearest else range(len(g)):
                j = np.arange(0 if nearest else i + 1, len(g))
                j = j[(label[j] != label[i]) & (5 * n[j] >= 4 * n[i]) & (5 * n[i] >= 4 * n[j])]
                if mixed:
                    j = j[block[j] != block[i]]
                far = np.bitwise_count(s[j] ^ s[i]).sum(1, dtype=np.int64)
                fits = far * 9 <= n[j] + n[i]
                j = j[fits]
                if nearest and len(j):
                    j = j[[int(np.argmin(far[fits] / (n[j] + n[i])))]]
                out += [(min(sid[i], x), max(sid[i], x)) for x in sid[j]]
        return pd.DataFrame(out, columns=["a", "b"]).drop_duplicates() if out else pd.DataFrame({"a": np.zeros(0, np.int64), "b": np.zeros(0, np.int64)})

    packed = cut.select("cell", "own", "sid", "label", "n", "sketch", "asks", F.pmod(F.xxhash64("cell"), F.lit(tasks)).alias("task"))
    return packed.groupBy("task").applyInPandas(run, "a long, b long").distinct()


def tokens_of(docs: DataFrame, wanted: DataFrame, n: int = 5) -> DataFrame:
    """(sid, tokens) for the rows in ``wanted`` (row_key): six bytes of each token's hash, ascending."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, data, off in slices(batches):
            tokens, before = token_sets(data, off, n)
            sid = set_ids(tokens, before).view(np.int64)
            short = [np.sort(tokens[a:b] & _U(0xFFFFFFFFFFFF)).astype("<u8").view(np.uint8).reshape(-1, 8)[:, :6].tobytes() for a, b in zip(before[:-1], before[1:], strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(sid, pa.int64()), pa.array(short, pa.binary())], names=["sid", "tokens"])

    return thinned(texts(docs).select("row_key", "body"), wanted, "row_key").join(wanted.hint("merge"), "row_key").select("body").mapInArrow(run, "sid long, tokens binary")


def _unpacked(x: bytes) -> np.ndarray:
    out = np.zeros((len(x) // 6, 8), np.uint8)
    out[:, :6] = np.frombuffer(x, np.uint8).reshape(-1, 6)
    return out.view("<u8").ravel()


def verified(pairs: DataFrame, tokens: DataFrame, percent: int = 80) -> DataFrame:
    """Pairs (a, b) with 100 * intersection >= percent * union."""
    tokens = thinned(tokens, pairs.select(F.explode(F.array("a", "b")).alias("sid")), "sid")
    both = pairs
    for end in "ab":
        both = both.join(tokens.select(F.col("sid").alias(end), F.col("tokens").alias(f"t{end}")).hint("merge"), end)
    both = both.select("a", "b", "ta", "tb")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            good = []
            for x, y in zip(b["ta"], b["tb"], strict=True):
                z = np.concatenate((_unpacked(x), _unpacked(y)))
                z.sort(kind="stable")
                shared = int((z[1:] == z[:-1]).sum())
                good.append(100 * shared >= percent * (len(z) - shared))
            yield b[np.array(good, bool)][["a", "b"]]

    return both.mapInPandas(run, "a long, b long").distinct()


def join(docs: DataFrame, n: int = 5, scratch: Scratch | None = None) -> DataFrame:
    """(row_key, doc_id, n_shingles, set_id, root, component_id) of every row; documents link at a Jaccard similarity of 0.8.

    component_id is the smallest doc_id that links reach; root tells components apart also where they share that id, and is null without words. Documents without words (null, empty, white space) link with nothing;
    equal sets always link; null ids take part and are never the smallest; an empty table gives no rows.
    """
    spark = docs.sparkSession
    scratch = scratch or Scratch(spark)
    own, figures = observed(scratch, sets(docs, n), "sets", keys=F.sum(F.length("keys")) / 6)
    tasks = max(partitions(spark), int(figures["keys"] / BUCKET) + 1)
    reps = scratch.save(own.where("n > 0").groupBy("sid").agg(F.min("row_key").alias("row_key"), F.min("doc_id").alias("least"), F.max("n").alias("n")), "reps")
    held = scratch.save(members(keyed(own, tasks)), "members")
    some = scratch.save(reps.select("sid", "row_key").join(held.select("sid").distinct(), "sid"), "some")
    drawn = thinned(own.select("sid", "row_key", "n", "sketch"), some, "row_key").join(some.hint("merge"), ["sid", "row_key"])
    sketched = scratch.save(drawn.dropDuplicates(["sid"]).select("sid", "n", "sketch"), "sketches")
    own = scratch.save(own.select("row_key", "doc_id", "n", "sid"), "rows")
    scratch.drop("sets")
    wide = held.where("size > 2").select("grp", "size", "sid")

    def nearby(rows: DataFrame, k: int, nearest: bool) -> DataFrame:
        """Pairs in the groups of ``rows`` (grp, size, sid, label); if only nearest ones, a document asks in one group, at first its largest."""
        if nearest:
            order = F.struct(F.col("size") if k == 0 else F.xxhash64("grp", "sid", F.lit(k)), "grp")
            asked = rows.groupBy("sid").agg(F.max(order).alias("best")).select("sid", F.col("best.grp").alias("ask"))
            rows = rows.join(asked, "sid").withColumn("asks", F.col("grp") == F.col("ask"))
        else:
            rows = rows.withColumn("asks", F.lit(True))
        return across(rows.join(sketched, "sid"), tasks, nearest)

    lead = held.where("lead <> sid").select(F.col("lead").alias("a"), F.col("sid").alias("b"))
    lead = near(lead.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), sketched)
    checked, figures = observed(scratch, lead.union(nearby(wide.withColumn("label", F.col("sid")), 0, True)).distinct(), "pairs0", n=F.count(F.lit(1)))
    wanted = checked.select(F.col("a").alias("sid")).union(checked.select("b")).union(wide.select("sid")).distinct()
    wanted = scratch.save(some.join(wanted, "sid").select("row_key"), "wanted")
    tokens = scratch.save(tokens_of(docs, wanted, n), "tokens")
    links = scratch.save(verified(checked, tokens), "links0")
    labels = components(scratch, links, "labels0")
    k, nearest, open_ = 1, True, figures["n"] > 0 or not wide.isEmpty()
    while open_:  # what links between components that share a key are left
        rows = wide.join(labels.select(F.col("node").alias("sid"), "root"), "sid", "left").select("grp", "size", "sid", F.coalesce("root", "sid").alias("label"))
        rows = scratch.save(rows, f"labelled{k}")
        split = rows.groupBy("grp").agg(F.min("label").alias("x"), F.max("label").alias("y")).where("x <> y").select("grp")
        found = nearby(rows.join(split, "grp", "left_semi"), k, nearest).join(checked, ["a", "b"], "left_anti")
        pairs, figures = observed(scratch, found, f"pairs{k}", n=F.count(F.lit(1)))
        linked = 0
        if figures["n"]:
            checked = checked.union(pairs)
            links, figures = observed(scratch, verified(pairs, tokens), f"links{k}", n=F.count(F.lit(1)))
            linked = figures["n"]
        if linked:
            labels = components(scratch, labels.select(F.col("node").alias("a"), F.col("root").alias("b")).union(links), f"labels{k}")
        scratch.drop(f"labelled{k}")
        open_ = nearest
        k, nearest = k + 1, nearest and linked > 0 and k + 1 < NEAREST
    scratch.drop("tokens", "members", "sketches", *[f"pairs{i}" for i in range(k)])
    rooted = reps.join(labels.select(F.col("node").alias("sid"), "root"), "sid", "left").select("sid", "least", F.coalesce("root", "sid").alias("root"))
    least = rooted.groupBy("root").agg(F.min("least").alias("component"))
    found = rooted.join(least, "root").select("sid", "root", "component")
    return own.join(found, "sid", "left").select("row_key", "doc_id", F.col("n").alias("n_shingles"), F.col("sid").alias("set_id"), "root", F.coalesce("component", "doc_id").alias("component_id"))


def one_of_each(docs: DataFrame, n: int = 5, scratch: Scratch | None = None) -> DataFrame:
    """``docs`` less the documents whose component has one with a smaller id; repeated rows (same id, same text) are one document.

    Documents without words stay. Those with null ids go only if another of their component stays.
    """
    found = join(docs, n, scratch).where("n_shingles > 0").withColumn("rank_key", F.struct(F.coalesce("doc_id", F.lit(2**63 - 1)), "row_key"))
    best = found.groupBy("root", "set_id").agg(F.min("rank_key").alias("k"))  # sets first: copies of one text combine early
    best = best.groupBy("root").agg(F.min("k").alias("k")).select(F.col("k.row_key").alias("__key"))
    gone = found.select(F.col("row_key").alias("__key")).distinct().join(best, "__key", "left_anti")
    keyed_docs = docs.withColumn("__key", F.xxhash64("doc_id", "text"))
    rest = keyed_docs.join(gone, "__key", "left_anti")
    return rest.dropDuplicates(["__key"]).select(*docs.columns)
