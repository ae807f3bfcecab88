"""Collections of queries run together and fused into one table."""

from __future__ import annotations

from collections.abc import Sequence
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowtrace.plans.scratch import Scratch


def check(queries: Sequence[DataFrame], columns: Sequence[str]) -> None:
    """Every query must return the columns asked for."""
    for i, q in enumerate(queries):
        if missing := set(columns) - set(q.columns):
            raise ValueError(f"query {i} lacks {sorted(missing)}")


def partition(query: DataFrame, by: str = "src", n: int = 4) -> list[DataFrame]:
    """One query as n, by a hash of its producer or consumer; together they are the query."""
    return [query.where(F.pmod(F.xxhash64(by), F.lit(n)) == i) for i in range(n)]


def run(queries: Sequence[DataFrame], columns: Sequence[str], keep_non_overlapping: bool = False, how: str = "stack", parallel: bool = True, single_plan: bool = True, scratch: Scratch | None = None) -> DataFrame:
    """`stack`: rows of all, once each. `align`: rows joined on the shared columns, other columns beside them.

    A single plan runs all queries as tasks of one job; otherwise each is a job of its own, in threads or one after the other.
    ``keep_non_overlapping``: also rows (align) that not every query has.
    """
    check(queries, columns)
    if not single_plan:
        scratch = scratch or Scratch(queries[0].sparkSession)
        work = lambda iq: scratch.save(iq[1], f"part-{iq[0]}", release=False)
        if parallel:
            with ThreadPoolExecutor(len(queries)) as pool:
                queries = list(pool.map(work, enumerate(queries)))
        else:
            queries = list(map(work, enumerate(queries)))
    if how == "stack":
        out = queries[0].select(*columns)
        for q in queries[1:]:
            out = out.unionByName(q.select(*columns))
        return out.distinct()
    out = queries[0]
    for i, q in enumerate(queries[1:], 1):
        clash = [c for c in q.columns if c not in columns and c in out.columns]
        out = out.join(q.withColumnsRenamed({c: f"{c}_{i}" for c in clash}), list(columns), "full_outer" if keep_non_overlapping else "inner")
    return out.distinct()


def order_for_view(rows: DataFrame) -> DataFrame:
    """Rows in display order: hops, then ends."""
    return rows.orderBy(*[c for c in ("hop", "src", "dst", "system_id") if c in rows.columns])
