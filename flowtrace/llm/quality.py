"""Quality classifier: a sparse ensemble of rules.

Statistics of a text are taken in one Arrow pass and become columns. Shallow trees are boosted on a bounded sample of labelled rows; every path of every
tree is a rule, a conjunction of thresholds on statistics; a lasso logistic regression keeps a few rules with weights; and
the kept rules are compiled into one Spark column, so scoring is a projection over the statistics.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField, StructType

from flowtrace.llm.common import slices, words

#: Labelled rows that the rules are fitted on, at most; the first by a hash of their id.
SAMPLE = 20_000
#: Byte classes whose shares are statistics.
CLASSES = {"upper": b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", "digits": b"0123456789", "bars": b"|", "bangs": b"!?", "signs": b"#$%&*@^~_=<>{}[]\\/+", "stops": b".,;:", "lines": b"\n"}
NAMES = ["bytes", "words", "word_length", "different", *CLASSES]
_CLASS = np.zeros(256, np.uint8)
for _k, _bytes in enumerate(CLASSES.values(), 1):
    _CLASS[list(_bytes)] = _k


def statistics(data: np.ndarray, off: np.ndarray) -> dict[str, np.ndarray]:
    """Statistics of whole texts; a null or empty text has zeros."""
    size = np.diff(off)
    h, _, _, before = words(data, off)
    n = np.diff(before)
    doc = np.repeat(np.arange(len(n)), n)
    order = np.lexsort((h, doc))
    new = np.ones(len(h), bool)
    new[1:] = (h[order][1:] != h[order][:-1]) | (doc[1:] != doc[:-1])
    distinct = np.bincount(doc[new], minlength=len(n))
    out = {"bytes": np.log1p(size), "words": np.log1p(n), "word_length": size / np.maximum(n, 1), "different": distinct / np.maximum(n, 1)}
    kinds = _CLASS[data]
    for k, name in enumerate(CLASSES, 1):
        total = np.concatenate(([0], np.cumsum(kinds == k)))
        out[name] = (total[off[1:]] - total[off[:-1]]) / np.maximum(size, 1)
    return out


def prefix(columns: list[str]) -> str:
    """A start that no column's name has, whatever its case."""
    out = "__s_"
    while any(c.lower().startswith(out) for c in columns):
        out = f"_{out}"
    return out


def measured(docs: DataFrame) -> tuple[DataFrame, dict[str, str]]:
    """``docs`` with the statistics of ``text`` as further columns, and their names by statistic."""
    plain, start = docs.columns, prefix(docs.columns)
    names = {k: start + k for k in NAMES}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, data, off in slices(batches, name="text"):
            stats = statistics(data, off)
            yield pa.RecordBatch.from_arrays([*batch.columns, *[pa.array(stats[k], pa.float64()) for k in NAMES]], names=[*plain, *names.values()])

    schema = StructType([*docs.schema.fields, *[StructField(x, DoubleType()) for x in names.values()]])
    return docs.mapInArrow(run, schema), names


@dataclass(frozen=True)
class Rule:
    tests: tuple[tuple[int, float, bool], ...]  # statistic, threshold, above

    def holds(self, x: np.ndarray) -> np.ndarray:
        out = np.ones(len(x), bool)
        for f, at, above in self.tests:
            out &= (x[:, f] > at) == above
        return out

    def column(self, names: list[str], get: Callable[[str], Column]) -> Column:
        out = F.lit(True)
        for f, at, above in self.tests:
            out = out & ((get(names[f]) > at) if above else (get(names[f]) <= at))
        return out


def paths(x: np.ndarray, target: np.ndarray, weight: np.ndarray, depth: int, features: np.ndarray, least: int = 20) -> list[tuple[Rule, float]]:
    """Leaves of one regression tree on ``target`` with their Newton steps, and the rules of its inner nodes with step 0."""
    out = []

    def grow(at: np.ndarray, tests: tuple, left: int) -> None:
        g, h = target[at].sum(), weight[at].sum()
        best = (1e-9, None)
        if left and len(at) >= 2 * least:
            for f in features:
                v = x[at, f]
                order = np.argsort(v, kind="stable")
                s, cg, ch = v[order], np.cumsum(target[at][order]), np.cumsum(weight[at][order])
                cut = np.flatnonzero(s[1:] > s[:-1])
                cut = cut[(cut + 1 >= least) & (len(at) - cut - 1 >= least)]
                if len(cut):
                    gain = cg[cut] ** 2 / (ch[cut] + 1) + (g - cg[cut]) ** 2 / (h - ch[cut] + 1) - g * g / (h + 1)
                    i = int(gain.argmax())
                    if gain[i] > best[0]:
                        best = (gain[i], (f, float((s[cut[i]] + s[cut[i] + 1]) / 2)))
        if best[1] is None:
            if tests:
                out.append((Rule(tests), g / (h + 1)))
            return
        f, cut = best[1]
        if tests:
            out.append((Rule(tests), 0.0))
        above = x[at, f] > cut
        grow(at[~above], (*tests, (int(f), cut, False)), left - 1)
        grow(at[above], (*tests, (int(f), cut, True)), left - 1)

    grow(np.arange(len(x)), (), depth)
    return out


@dataclass
class RuleModel:
    names: list[str]
    rules: list[Rule]
    weights: np.ndarray
    bias: float

    def column(self, get: Callable[[str], Column] = F.col) -> Column:
        """Score in 0..1; ``get`` gives the column of a statistic."""
        total = F.lit(float(self.bias))
        for rule, w in zip(self.rules, self.weights, strict=True):
            total = total + F.when(rule.column(self.names, get), F.lit(float(w))).otherwise(F.lit(0.0))
        return F.lit(1.0) / (F.lit(1.0) + F.exp(-total))


def lasso(z: np.ndarray, n: np.ndarray, ones: np.ndarray, penalty: float, rounds: int = 400) -> tuple[np.ndarray, float]:
    """Weights and bias of an L1-penalised logistic regression, by accelerated proximal steps; row i of ``z`` stands for n[i] rows, ones[i] of them marked 1."""
    total, share = n.sum(), ones.sum() / n.sum()
    w, b = np.zeros(z.shape[1]), float(np.log((share + 1e-6) / (1 - share + 1e-6)))
    full = np.c_[z, np.ones(len(z))]
    step = 4.0 / (np.linalg.eigvalsh(full.T @ (full * n[:, None]))[-1] / total + 1e-9)
    v, c, t = w.copy(), b, 1.0
    for _ in range(rounds):
        r = n / (1 + np.exp(-(z @ v + c))) - ones
        w2 = v - step * (z.T @ r) / total
        w2 = np.sign(w2) * np.maximum(0, np.abs(w2) - step * penalty)
        b2 = c - step * r.sum() / total
        t2 = (1 + np.sqrt(1 + 4 * t * t)) / 2
        v, c = w2 + (t - 1) / t2 * (w2 - w), b2 + (t - 1) / t2 * (b2 - b)
        w, b, t = w2, b2, t2
    return w, float(b)


def fit(x: np.ndarray, y: np.ndarray, names: list[str], trees: int = 24, depth: int = 3, penalty: float = 0.002, seed: int = 3) -> RuleModel:
    """Without labelled rows there are no rules and every score is 0.5; with labels of one kind it is next to that label."""
    rng, y = np.random.default_rng(seed), y.astype(float)
    if not len(y) or y.min() == y.max():
        return RuleModel(names, [], np.zeros(0), 0.0 if not len(y) else 10.0 if y.max() else -10.0)
    f, rules = np.full(len(y), np.log(y.mean() / (1 - y.mean()))), {}
    for _ in range(trees):
        p = 1 / (1 + np.exp(-f))
        some = rng.choice(len(y), max(1, int(0.7 * len(y))), replace=False)
        grown = paths(x[some], (y - p)[some], (p * (1 - p))[some], depth, rng.permutation(x.shape[1])[: max(2, int(0.7 * x.shape[1]))])
        for rule, value in grown:
            rules[rule] = None
            if value:
                f = f + 0.5 * value * rule.holds(x)
    kinds: dict[bytes, Rule] = {}
    for rule in rules:  # rules that hold on the same rows are one
        kinds.setdefault(np.packbits(rule.holds(x)).tobytes(), rule)
    made = list(kinds.values())
    bits = np.packbits(np.stack([r.holds(x) for r in made], 1), axis=1)
    rows, of = np.unique(bits, axis=0, return_inverse=True)  # rows on which the same rules hold are one
    z = np.unpackbits(rows, axis=1, count=len(made)).astype(float)
    w, b = lasso(z, np.bincount(of.ravel()).astype(float), np.bincount(of.ravel(), y), penalty)
    kept = np.flatnonzero(np.abs(w) > 1e-6)
    return RuleModel(names, [made[i] for i in kept], w[kept], b)


def held_out() -> Column:
    """A fifth of the ids, by crc32 of the id's digits; a null id is not held out."""
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0, F.lit(False))


def train(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> RuleModel:
    """Rules learnt from labelled rows outside the held-out fifth; at most ``sample`` of them, the first by hash."""
    known = labels.where(F.col("quality").isNotNull() & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max("quality").alias("quality")).where(~held_out())
    known = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    rows = docs.select("doc_id", "text").join(F.broadcast(known), "doc_id")  # at most `sample` pairs of numbers
    rows, columns = measured(rows.select("doc_id", "quality", "text"))
    rows = rows.groupBy("doc_id", "quality").agg(F.min(F.struct(*columns.values())).alias("least"))  # a repeated id is one row
    got = rows.select("quality", "least.*").toPandas()
    got = got.sort_values(got.columns.tolist())
    return fit(got[[columns[k] for k in NAMES]].to_numpy(float), got["quality"].to_numpy(), NAMES)


def scored(docs: DataFrame, model: RuleModel, out: str = "score") -> DataFrame:
    """``docs`` with a column ``out`` in 0..1, in place of one of that name; null and empty texts get the score of their (zero) statistics.

    Further columns pass through whatever their names are.
    """
    rows, columns = measured(docs.drop(out))
    return rows.withColumn(out, model.column(lambda k: F.col(columns[k]))).drop(*columns.values())


def kept(docs: DataFrame, model: RuleModel, least: float = 0.3) -> DataFrame:
    """The documents scored ``least`` or more, in their own columns, one named ``score`` included."""
    out = prefix(docs.columns) + "score"
    return scored(docs, model, out).where(F.col(out) >= least).select(*docs.columns)
