"""Order of pattern clauses: the most selective first, then always one that shares a variable with those before."""

from __future__ import annotations

from collections.abc import Sequence
from typing import TYPE_CHECKING

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

if TYPE_CHECKING:
    from flowtrace.operators.triples import Pattern

#: Predicates that a profile binds before all others.
PROFILES = {"view": ("from", "to"), "manage": ("type", "part_of")}


def estimates(tr: DataFrame, patterns: Sequence[Pattern]) -> list[int]:
    """Rows that each clause matches alone, by one aggregate pass for all clauses."""
    tests = []
    for p in patterns:
        c = F.lit(True)
        for place, term in zip("spo", (p.s, p.p, p.o), strict=True):
            if not term.startswith("?"):
                c = c & (F.col(place) == term)
        tests.append(F.sum(c.cast("long")))
    row = tr.agg(*[t.alias(f"c{i}") for i, t in enumerate(tests)]).first()
    return [int(x or 0) for x in row]


def order_patterns(tr: DataFrame, patterns: Sequence[Pattern], profile: str | None = None) -> list[Pattern]:
    size = dict(zip(range(len(patterns)), estimates(tr, patterns), strict=True))
    first = PROFILES.get(profile, ()) if profile else ()
    rank = lambda i: (patterns[i].p not in first, size[i], i)
    left, out, bound = set(size), [], set()
    while left:
        linked = [i for i in left if bound & set(patterns[i].variables())] or list(left)
        i = min(linked, key=rank)
        out.append(patterns[i])
        bound |= set(patterns[i].variables())
        left.remove(i)
    return out


def plan_table(tr: DataFrame, patterns: Sequence[Pattern], order: str = "selective") -> list[dict]:
    """(position, pattern, est_rows, rows): rows that come out after each clause, in the planned or the given order."""
    from flowtrace.operators.triples import join_all

    ordered = order_patterns(tr, patterns) if order == "selective" else list(patterns)
    est = dict(zip(ordered, estimates(tr, ordered), strict=True))
    return [{"position": k + 1, "pattern": f"{p.s} {p.p} {p.o}", "est_rows": est[p], "rows": join_all(tr, ordered[: k + 1]).count()} for k, p in enumerate(ordered)]
