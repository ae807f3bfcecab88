"""Substring dedup with prefix-partitioned suffix trees over words.

Suffixes start at anchors and are split by variable-length prefixes into groups of bounded size (``repeats.groups``). Each task
builds the suffix tree of its groups: leaves in order, with the depth at which each branches off from the one before. Nodes
deeper than the window, less what matches on the left, are the maximal repeats whose words go.
"""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowtrace.llm.common import Scratch
from flowtrace.llm.repeats import Windows, grid, removals

WORDS = Windows("word", 35, 8)


def subtree(suffixes: list[bytes], kind: Windows) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(leaf order, branching depths, sizes) of the suffix tree of these word sequences; equal leaves stand side by side."""
    sym, size = grid(suffixes, kind, kind.length)
    order = np.lexsort(sym.T[::-1])
    s = sym[order]
    depth = np.zeros(len(s), np.int64)
    differ = s[1:] != s[:-1]
    depth[1:] = np.where(differ.any(1), differ.argmax(1), kind.length)
    depth[1:] = np.minimum(depth[1:], np.minimum(size[order][1:], size[order][:-1]))
    return order, depth, size


def _digest(words: list[bytes]) -> str:
    return hashlib.sha256(b" ".join(words)).hexdigest()


def _as_is(body: bytes) -> tuple[int, str]:
    words = body.split()
    return len(words), _digest(words)


def kept_words(body: bytes, spans: np.ndarray) -> list[bytes]:
    words, out, at = body.split(), [], 0
    for a, b in spans.tolist():
        out += words[at:a]
        at = b
    return out + words[at:]


def _final(body: bytes, spans: np.ndarray) -> tuple[int, str]:
    return int((spans[:, 1] - spans[:, 0]).sum()), _digest(kept_words(body, spans))


def dedup_digests(docs: DataFrame, kind: Windows = WORDS, scratch: Scratch | None = None) -> DataFrame:
    """(doc_id, n_words, n_removed, kept_sha256) of every row: words under a window that starts anywhere else go.

    Null and empty texts have no words; texts shorter than a window lose nothing; of repeated rows each loses what the other
    holds too; an empty table gives no rows.
    """
    base, less = removals(docs, kind, subtree, _as_is, _final, "n_removed long, kept string", scratch)
    out = base.join(less, "row_key", "left")
    return out.select("doc_id", F.col("n").alias("n_words"), F.coalesce("n_removed", F.lit(0)).cast("long").alias("n_removed"), F.coalesce("kept", "digest").alias("kept_sha256"))


def deduplicated(docs: DataFrame, kind: Windows = WORDS, scratch: Scratch | None = None) -> DataFrame:
    """``docs`` with repeated words removed from the texts that have any (kept words joined by one space); other texts stay as they are."""
    scratch = scratch or Scratch(docs.sparkSession)
    _, less = removals(docs, kind, subtree, _as_is, lambda body, spans: (b" ".join(kept_words(body, spans)).decode("utf-8", "replace"),), "__text string", scratch)
    scratch.drop("anchors")
    less = less.withColumnRenamed("row_key", "__key")
    out = docs.withColumn("__key", F.xxhash64("doc_id", "text")).join(less, "__key", "left")
    changed = {"text": F.coalesce("__text", "text")}
    if "n_chars" in docs.columns:
        changed["n_chars"] = F.when(F.col("__text").isNotNull(), F.char_length("__text")).otherwise(F.col("n_chars")).cast(docs.schema["n_chars"].dataType)
    return out.withColumns(changed).select(*docs.columns)
