"""Semi-naive fixpoints: what the last round found is joined on, what was seen before is taken out.

The state is a set of rows keyed by ``key``; a round maps the newest rows to candidate rows with one hop more. Each round is written
to the shared folder, so plans do not grow and a lost executor repeats one round. ``seen`` is the list of the rounds' tables.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowtrace.plans.scratch import Scratch


@dataclass
class Rounds:
    """States reached, with the frontier's size by round (the last one is empty)."""

    states: DataFrame
    frontier: list[int] = field(default_factory=list)

    @property
    def depth(self) -> int:
        return len(self.frontier) - 1


def fixpoint(seed: DataFrame, step: Callable[[DataFrame], DataFrame], key: list[str], scratch: Scratch, max_rounds: int | None = None, stop: Callable[[DataFrame], bool] | None = None) -> Rounds:
    """``seed`` has columns key and ``hop``; ``step`` maps newest rows to (key) rows, any number of times each."""
    newest, n = scratch.counted(seed, "round-0", release=False)
    parts, sizes = [newest], [n]
    while sizes[-1] and (max_rounds is None or len(sizes) <= max_rounds) and not (stop and stop(newest)):
        seen = parts[0].select(*key)
        for p in parts[1:]:
            seen = seen.union(p.select(*key))
        found = step(newest).select(*key).distinct().join(seen, key, "left_anti").withColumn("hop", F.lit(len(parts)).cast("int"))
        newest, n = scratch.counted(found, f"round-{len(parts)}", release=False)
        parts.append(newest)
        sizes.append(n)
    states = parts[0]
    for p in parts[1:]:
        states = states.unionByName(p)
    scratch.release()
    return Rounds(states, sizes)
