"""Chat formatting by prefix-target expansion.

Every assistant turn becomes an example of its own: all turns before it are context, its text alone is trainable. Turns
after the last assistant turn would stand in no example; they close with one example without a target, so that the
output holds the whole conversation.

Template: ``### Role: text</turn>`` and a line end per turn. Inside roles and texts a backslash is doubled and the control
strings ``###`` and ``</turn>`` get one in front; reading takes one backslash off again, so any text comes back unchanged.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

HEAD, COLON, TAIL = "### ", ": ", "</turn>\n"


def escaped(text: Column, role: bool = False) -> Column:
    """A role's colons are escaped too, so that the first bare colon ends it."""
    out = F.replace(text, F.lit("\\"), F.lit("\\\\"))
    out = F.replace(F.replace(out, F.lit("###"), F.lit("\\###")), F.lit("</turn>"), F.lit("\\</turn>"))
    return F.replace(out, F.lit(":"), F.lit("\\:")) if role else out


def plain(text: str) -> str:
    return re.sub(r"\\(.)", r"\1", text, flags=re.S)


def examples(turns: DataFrame) -> DataFrame:
    """(conv_id, turn_index, text, loss_start, loss_end): examples of every conversation; the loss span counts code points.

    Rows go by (turn, role, text), nulls first; null roles and texts are empty; repeated rows are repeated turns; null
    conv_ids form one conversation; a conversation without assistant turns gives one example without a target.
    """
    role, text = F.coalesce("role", F.lit("")), F.coalesce("text", F.lit(""))
    head = F.concat(F.lit(HEAD), escaped(role, True), F.lit(COLON))
    row = F.struct(F.col("turn").alias("turn"), role.alias("role"), text.alias("text"), head.alias("head"), escaped(text).alias("body"))
    by = turns.groupBy("conv_id").agg(F.array_sort(F.collect_list(row)).alias("turns"))
    last = F.size("turns")
    marked = F.filter(F.sequence(F.lit(1), last), lambda i: (F.get("turns", i - 1)["role"] == "assistant") | (i == last))
    spread = by.select("conv_id", "turns", F.explode(marked).alias("upto"))
    whole = F.array_join(F.transform(F.slice("turns", 1, F.col("upto")), lambda t: F.concat(t["head"], t["body"], F.lit(TAIL))), "")
    end = F.get("turns", F.col("upto") - 1)
    made = spread.select("conv_id", (F.col("upto") - 1).alias("turn_index"), whole.alias("text"), end["role"].alias("role"), F.char_length(end["body"]).alias("n"))
    stop = F.char_length("text") - len(TAIL)
    start = F.when(F.col("role") == "assistant", stop - F.col("n")).otherwise(stop)
    return made.select("conv_id", "turn_index", "text", start.cast("long").alias("loss_start"), stop.cast("long").alias("loss_end"))


_TURN = re.compile(r"### ((?:[^\\:]++|\\.)*+): ((?:[^\\<]++|\\.|<(?!/turn>))*+)</turn>\n", re.S)


def read(text: str) -> list[tuple[str, str]]:
    """(role, text) of the turns of one example."""
    out, at = [], 0
    while at < len(text):
        m = _TURN.match(text, at)
        if not m:
            raise ValueError("not a formatted conversation")
        out.append((plain(m[1]), plain(m[2])))
        at = m.end()
    return out


def digests(made: DataFrame) -> DataFrame:
    """Per conversation what its examples say when read back: conv_id, n_turns, turns_sha256, loss_chars, loss_sha256, formatted_chars, n_examples."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            rows = []
            for conv, index, text, start, end in zip(b["conv_id"], b["turn_index"], b["text"], b["loss_start"], b["loss_end"], strict=True):
                turns = read(text)
                digest = hashlib.sha256("".join(f"{r}\n{t}\n" for r, t in turns).encode()).hexdigest()
                rows.append((conv, index, len(turns), digest, plain(text[start:end]), len(text)))
            yield pd.DataFrame(rows, columns=["conv_id", "turn_index", "n_turns", "sha", "loss", "chars"])

    back = made.withColumn("conv_id", F.col("conv_id").cast("string")).mapInPandas(run, "conv_id string, turn_index int, n_turns long, sha string, loss string, chars long")
    by = back.groupBy("conv_id").agg(
        F.max("n_turns").alias("n_turns"), F.max_by("sha", "turn_index").alias("turns_sha256"),
        F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("turn_index", "loss"))), lambda x: x["loss"]), "").alias("loss"),
        F.sum("chars").alias("formatted_chars"), F.count(F.lit(1)).alias("n_examples"),
    )
    return by.select(F.col("conv_id").cast("long").alias("conv_id"), "n_turns", "turns_sha256", F.char_length("loss").cast("long").alias("loss_chars"), F.sha2(F.col("loss").cast("binary"), 256).alias("loss_sha256"), "formatted_chars", "n_examples")
