"""Combinations packed into one bigint: dense leaf numbers side by side, a fixed number of bits a dimension.

Numbers are append-only: an extended dictionary keeps those given before. No hashes are used, since a collision would invent lineage.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def numbered(leaves: DataFrame, before: DataFrame | None = None) -> DataFrame:
    """(dim, leaf_id, number): ``leaves`` (dim, leaf_id) that ``before`` has no number for follow its last one."""
    new = leaves.select("dim", "leaf_id").distinct()
    if before is not None:
        new = new.join(before, ["dim", "leaf_id"], "left_anti")
    new = new.withColumn("number", F.row_number().over(Window.partitionBy("dim").orderBy("leaf_id")) - 1)
    if before is None:
        return new
    top = before.groupBy("dim").agg((F.max("number") + 1).alias("first"))
    return before.unionByName(new.join(top, "dim", "left").select("dim", "leaf_id", (F.col("number") + F.coalesce("first", F.lit(0))).alias("number")))


@dataclass(frozen=True)
class Codec:
    dims: tuple[str, ...]
    bits: tuple[int, ...]

    def __post_init__(self) -> None:
        if sum(self.bits) > 63:
            raise ValueError("these dimensions do not fit one bigint; use the decoded form")

    @classmethod
    def of(cls, numbers: DataFrame, dims: tuple[str, ...], spare: int = 2) -> Codec:
        """Widths with room for ``spare`` doublings."""
        top = {r["dim"]: r["n"] for r in numbers.groupBy("dim").agg(F.max("number").alias("n")).collect()}
        return cls(dims, tuple(max(1, int(top.get(d, 0)).bit_length() + spare) for d in dims))

    def pack(self, **numbers: Column) -> Column:
        out = F.lit(0).cast("long")
        for d, b in zip(self.dims, self.bits, strict=True):
            out = F.shiftleft(out, b).bitwiseOR(numbers[d].cast("long"))
        return out

    def unpack(self, combo: Column) -> dict[str, Column]:
        out, shift = {}, 0
        for d, b in zip(reversed(self.dims), reversed(self.bits), strict=True):
            out[d] = F.shiftright(combo, shift).bitwiseAND((1 << b) - 1)
            shift += b
        return out

    def encode(self, rows: DataFrame, numbers: DataFrame) -> DataFrame:
        """``rows`` with ``combo`` in place of the dimensions; dictionaries are joined, the small ones by broadcast as the optimizer sees fit."""
        for d in self.dims:
            rows = rows.join(numbers.where(F.col("dim") == d).select(F.col("leaf_id").alias(d), F.col("number").alias(f"#{d}")), d)
        return rows.withColumn("combo", self.pack(**{d: F.col(f"`#{d}`") for d in self.dims})).drop(*self.dims, *[f"#{d}" for d in self.dims])

    def decode(self, rows: DataFrame, numbers: DataFrame) -> DataFrame:
        parts = self.unpack(F.col("combo"))
        rows = rows.withColumns({f"#{d}": c for d, c in parts.items()})
        for d in self.dims:
            rows = rows.join(numbers.where(F.col("dim") == d).select(F.col("number").cast("long").alias(f"#{d}"), F.col("leaf_id").alias(d)), f"#{d}")
        return rows.drop("combo", *[f"#{d}" for d in self.dims])
