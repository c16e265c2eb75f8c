"""Running a block over an asymmetric allocation: nested bounds in place of a grid."""

from __future__ import annotations

from math import prod

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fragjoin.operators import segment
from fragjoin.plans import allocate, execute
from fragjoin.plans.block import Block
from fragjoin.plans.workunits import UNIT, radix
from fragjoin.sources.catalog import FILE, ROW


def bounds_of(alloc: allocate.Allocation, rows: dict[str, int]) -> dict[str, list[list[int]]]:
    """For each table and each prefix of earlier coordinates (in order), the running row bounds of its segments; the cover is exact."""
    out: dict[str, list[list[int]]] = {}
    for t in alloc.order:
        out[t] = []
        for prefix in sorted(alloc.sizes[t]):
            at, own = 0, []
            for n in allocate.largest_remainder(alloc.sizes[t][prefix], rows[t]):
                at += n
                own.append(at)
            out[t].append(own)
    return out


def tag(block: Block, inputs: dict[str, DataFrame], alloc: allocate.Allocation, rows: dict[str, int]) -> dict[str, DataFrame]:
    """A row meets, under every prefix of earlier coordinates, the one segment whose bounds hold its id, and every later coordinate."""
    shape = [alloc.p[t] for t in alloc.order]
    steps, cuts = radix(shape), bounds_of(alloc, rows)
    parts = {}
    for depth, t in enumerate(alloc.order):
        df = execute.narrowed(block, t, segment.file_rids(inputs[t])).drop(FILE, ROW)
        prefixes = prod(shape[:depth])
        later = list(range(steps[depth]))
        choices = F.array(*[F.struct(F.lit(i * shape[depth] * steps[depth]).alias("base"), F.array(*[F.lit(b).cast("long") for b in own[:-1]]).cast("array<long>").alias("cuts")) for i, own in enumerate(cuts[t])])
        assert len(cuts[t]) == prefixes
        here = F.transform(choices, lambda c: c["base"] + F.size(F.filter(c["cuts"], lambda b: b <= F.col(segment.RID))) * F.lit(steps[depth]))
        units = F.flatten(F.transform(here, lambda u: F.transform(F.array(*[F.lit(x) for x in later]), lambda o: (u + o).cast("int"))))
        parts[t] = df.withColumn(UNIT, F.explode(units)).drop(segment.RID).repartitionById(prod(shape), UNIT)
    return parts


def run(block: Block, inputs: dict[str, DataFrame], alloc: allocate.Allocation, rows: dict[str, int], hint: str = "shuffle_hash") -> DataFrame:
    parts = tag(block, inputs, alloc, rows)
    most = {t: max(b - a for own in cuts for a, b in zip([0, *own], own, strict=False)) for t, cuts in bounds_of(alloc, rows).items()}
    return execute.finish(block, execute.join_all(block, parts, set(parts), execute.hints(block, inputs, most, hint)))
