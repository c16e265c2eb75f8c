"""Work-units: points of the grid over the tables' segments."""

from __future__ import annotations

from math import prod

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

UNIT = "_fj_wu"


def radix(p: list[int]) -> list[int]:
    """Step of each coordinate in the unit's number, last coordinate fastest."""
    return [prod(p[i + 1 :]) for i in range(len(p))]


def grid(spark: SparkSession, p: list[int]) -> DataFrame:
    """(wu, coord): made by executors from a range, so millions of units cost the driver nothing."""
    steps = radix(p)
    return spark.range(prod(p)).select(F.col("id").cast("int").alias("wu"), F.array(*[F.expr(f"CAST((id div {s}) % {q} AS INT)") for s, q in zip(steps, p, strict=True)]).alias("coord"))


def units_of(seg: Column, at: int, p: list[int]) -> Column:
    """All units that hold a segment of dimension ``at``: its own digit fixed, every value of the others."""
    steps = radix(p)
    others = [(s, q) for i, (s, q) in enumerate(zip(steps, p, strict=True)) if i != at and q > 1]
    base = seg * F.lit(steps[at])
    n = prod(q for _, q in others)
    if n == 1:
        return F.array(base.cast("int"))
    if n <= 10_000:
        offsets = [0]
        for s, q in others:
            offsets = [o + s * d for o in offsets for d in range(q)]
        return F.transform(F.array(*[F.lit(o) for o in offsets]), lambda o: (base + o).cast("int"))
    number = F.sequence(F.lit(0), F.lit(n - 1))

    def place(i: Column) -> Column:
        out, left = base, i
        for s, q in reversed(others):
            out = out + F.pmod(left, F.lit(q)) * F.lit(s)
            left = F.floor(left / F.lit(q))
        return out.cast("int")

    return F.transform(number, place)


def prune(units: DataFrame, ranges: dict[int, list[tuple]], a: int, b: int) -> DataFrame:
    """Units whose key ranges can meet. ``ranges[dimension]``: (low, high) of the join key in each segment."""
    pairs = [(i, j) for i, (lo, hi) in enumerate(ranges[a]) for j, (lo2, hi2) in enumerate(ranges[b]) if lo is not None and lo2 is not None and lo <= hi2 and lo2 <= hi]
    meet = F.array(*[F.lit(f"{i},{j}") for i, j in pairs]) if pairs else F.array().cast("array<string>")
    key = F.concat_ws(",", F.element_at("coord", a + 1), F.element_at("coord", b + 1))
    return units.where(F.array_contains(meet, key))
