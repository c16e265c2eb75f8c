"""Running a block over work-units.

``tagged`` (default): one plan. Each cut table's rows are tagged with the units that hold their segment and placed
by unit; joins and partial aggregates then run inside the unit's task with no further exchange; one small exchange
merges partials. ``union``: one filtered copy of the block a unit, for a moderate number of units and
for running units as separate jobs. ``pull``: one task a unit reads its segments from shared storage and joins them in Arrow.

Filters and column choice come before tagging, since tagged bytes are multiplied by the units that share a segment.
"""

from __future__ import annotations

import uuid
from dataclasses import dataclass
from functools import reduce
from math import prod

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fragjoin.operators import segment
from fragjoin.plans import aggregate
from fragjoin.plans.block import Block, Join
from fragjoin.plans.scratch import new_path
from fragjoin.plans.workunits import UNIT, units_of
from fragjoin.sources import catalog
from fragjoin.sources.catalog import FILE, ROW

#: A table is sent whole to every executor only below this size (rows x row width); above it is placed by unit.
BROADCAST_BYTES = 64 << 20
#: A unit's hash tables together; what goes beyond is joined by sorting, which spills where a hash table fails.
HASH_BYTES = 128 << 20
#: Bytes that a hash table needs for a row besides its values: key, lengths, pointers while it grows.
HASH_ROW = 128


@dataclass(frozen=True)
class Layout:
    """Dimensions of the grid: each has the tables that share its coordinate and its number of segments."""

    dims: tuple[tuple[tuple[str, ...], int], ...]
    pair_how: str = "range"
    weights: tuple[float, ...] | None = None

    @property
    def p(self) -> list[int]:
        return [q for _, q in self.dims]

    @property
    def m(self) -> int:
        return prod(self.p)


def ridgrid(tables, p: dict[str, int]) -> Layout:
    return Layout(tuple(((t,), p.get(t, 1)) for t in tables))


def pairgrid(tables, pair: tuple[str, str], p: dict[str, int], how: str = "range", weights=None) -> Layout:
    rest = [t for t in tables if t not in pair]
    return Layout(((pair, p[pair[0]]), *(((t,), p.get(t, 1)) for t in rest)), how, weights)


def narrowed(block: Block, t: str, df: DataFrame) -> DataFrame:
    """Only the rows and columns of a table that the block needs."""
    if t in block.filters:
        df = df.where(block.filters[t])
    keep = [c for c in df.columns if c in block.names() or c in (FILE, ROW, segment.RID)]
    return df.select(*keep) if keep else df.select(F.lit(1).alias(f"_fj_{t}"))


def condition(joins, t: str, unit: bool) -> tuple[list, list[str]]:
    on = [(a, b) if j.right == t else (b, a) for j in joins for a, b in j.on]
    return on, [j.where for j in joins if j.where]


def join_all(block: Block, parts: dict[str, DataFrame], placed: set[str], hint: str | dict[str, str] | None) -> DataFrame:
    """Join in the block's order. Tables in ``placed`` meet on the unit too, by ``hint`` (or that of each); the others are broadcast."""
    out, has_unit = None, False
    for t, joins in block.order():
        df = parts[t]
        if out is None:
            out, has_unit = df, t in placed
            continue
        on, where = condition(joins, t, t in placed)
        tests = [F.col(a) == F.col(b) for a, b in on] + [F.expr(w) for w in where]
        if t in placed:
            if has_unit:
                df = df.withColumnRenamed(UNIT, "_fj_wu_r")
                # Last: a sort compares first keys first, and the unit is the same all over a task.
                tests.append(F.col(UNIT) == F.col("_fj_wu_r"))
            how = hint.get(t, "merge") if isinstance(hint, dict) else hint
            if how and has_unit and on:
                df = df.hint(how)
        else:
            df = F.broadcast(df)
        test = reduce(lambda x, y: x & y, tests) if tests else F.lit(True)
        out = out.join(df, test) if tests else out.crossJoin(df)
        if t in placed and has_unit:
            out = out.drop("_fj_wu_r")
        has_unit = has_unit or t in placed
    return out


def within_bound(block: Block, whole: dict[str, DataFrame], rows: dict[str, int]) -> set[str]:
    """Tables of which the block's rows and columns may be broadcast. Fixed widths where known, else measured over all rows."""
    known = {t: rows[t] * catalog.WIDTHS[t] for t in whole if t in catalog.WIDTHS}
    other = catalog.measured({t: narrowed(block, t, df).drop(FILE, ROW) for t, df in whole.items() if t not in known})
    return {t for t, n in (known | other).items() if n <= BROADCAST_BYTES}


def most_rows(layout: Layout, rows: dict[str, int]) -> dict[str, int]:
    """The most rows of a table that a unit can hold: segments of record ids are even, key ranges of a pair need not be."""
    return {t: rows[t] if len(tables) == 2 else -(-rows[t] // q) for tables, q in layout.dims for t in tables if t in rows}


def hints(block: Block, inputs: dict[str, DataFrame], most: dict[str, int], hint: str, sizes: dict[str, int] | None = None) -> dict[str, str]:
    """``hint`` for each table, but ``merge`` for those whose rows of a unit (``most``) go beyond its hash tables, largest first.

    ``sizes``: bytes of whole tables without a fixed width, where the caller has measured them.
    """
    built = [t for t, _ in block.order()[1:] if t in most]
    out = dict.fromkeys(most, hint)
    if hint != "shuffle_hash":
        return out
    other = {t: (sizes or {})[t] for t in built if t not in catalog.WIDTHS and t in (sizes or {})}
    other |= catalog.measured({t: narrowed(block, t, inputs[t]).drop(FILE, ROW) for t in built if t not in catalog.WIDTHS and t not in other})
    need = {t: most[t] * (catalog.WIDTHS.get(t, 0) + HASH_ROW) + other.get(t, 0) for t in built}
    left = HASH_BYTES
    for t in sorted(built, key=need.get):
        left -= need[t]
        out[t] = hint if left >= 0 else "merge"
    return out


def tag(block: Block, inputs: dict[str, DataFrame], layout: Layout, rows: dict[str, int], order_by: dict[str, list[str]] | None = None) -> tuple[dict[str, DataFrame], set[str]]:
    """Each table with its unit column where it is cut. A whole table beyond the broadcast bound is copied to all units."""
    parts: dict[str, DataFrame] = {}
    placed: set[str] = set()
    order_by = order_by or {}
    whole = {t for tables, q in layout.dims for t in tables if q == 1 and len(layout.dims) > 1 and layout.m > 1}
    small = within_bound(block, {t: inputs[t] for t in whole if t in inputs}, rows)
    for at, (tables, q) in enumerate(layout.dims):
        if not all(t in inputs for t in tables):
            continue  # placed by the caller
        own = {t: inputs[t] for t in tables}
        if all(t in small for t in tables):
            for t in tables:
                parts[t] = narrowed(block, t, own[t]).drop(FILE, ROW)
            continue
        if len(tables) == 2:
            a, b = tables
            on = next((x, y) if j.left == a else (y, x) for j in block.joins if {j.left, j.right} == {a, b} for x, y in j.on)
            cut2 = segment.co_partition(narrowed(block, a, own[a]), narrowed(block, b, own[b]), on, q, layout.pair_how, list(layout.weights) if layout.weights else None)
            for t, df in zip(tables, cut2, strict=True):
                parts[t] = df.drop(FILE, ROW)
        else:
            t = tables[0]
            if q == 1:
                parts[t] = narrowed(block, t, own[t]).drop(FILE, ROW).withColumn(segment.SEG, F.lit(0))
            else:
                # Record ids are positions in the whole table: numbered first, filtered after.
                df = segment.ordered_rids(own[t].drop(FILE, ROW), order_by[t]) if t in order_by else segment.file_rids(own[t])
                narrow = narrowed(block, t, df)
                if len(own[t].inputFiles()) < layout.m:
                    # Fewer files than units: the copies are made by as many tasks as there are units.
                    narrow = narrow.repartition(layout.m, segment.RID)
                parts[t] = segment.by_rid(narrow, q, rows[t]).drop(segment.RID)
        for t in tables:
            parts[t] = parts[t].withColumn(UNIT, F.explode(units_of(F.col(segment.SEG), at, layout.p))).drop(segment.SEG)
            parts[t] = parts[t].repartitionById(layout.m, UNIT) if layout.m > 1 else parts[t]
            placed.add(t)
    return parts, placed


def finish(block: Block, joined: DataFrame, unit: str | None = UNIT) -> DataFrame:
    if not block.aggs:
        return joined.select(*(block.project or block.group_by or [c for c in joined.columns if not c.startswith("_fj_")]))
    unit = unit if unit and unit in joined.columns else None
    return aggregate.final(aggregate.partial(joined, block.group_by, block.aggs, unit), block.group_by, block.aggs)


def tagged(block: Block, inputs: dict[str, DataFrame], layout: Layout, rows: dict[str, int], hint: str = "shuffle_hash", order_by=None, sizes=None) -> DataFrame:
    return finish(block, joined_units(block, inputs, layout, rows, hint, order_by, sizes))


def joined_units(block: Block, inputs, layout: Layout, rows, hint: str, order_by=None, sizes=None) -> DataFrame:
    parts, placed = tag(block, inputs, layout, rows, order_by)
    most = {t: n for t, n in most_rows(layout, rows).items() if t in placed}
    return join_all(block, parts, placed, hints(block, inputs, most, hint, sizes))


def partials(block: Block, inputs, layout, rows, hint: str = "shuffle_hash", order_by=None) -> DataFrame:
    """What the units return, before the host merges it."""
    return aggregate.partial(joined_units(block, inputs, layout, rows, hint, order_by), block.group_by, block.aggs, UNIT)


def unit_frames(block: Block, inputs, layout: Layout, rows) -> list[DataFrame]:
    """Every unit's own block: its segments as filters, joined and aggregated apart from all others."""
    cuts: dict[str, tuple[int, DataFrame]] = {}
    for at, (tables, q) in enumerate(layout.dims):
        if len(tables) == 2:
            a, b = tables
            on = next((x, y) if j.left == a else (y, x) for j in block.joins if {j.left, j.right} == {a, b} for x, y in j.on)
            both = segment.co_partition(narrowed(block, a, inputs[a]), narrowed(block, b, inputs[b]), on, q, layout.pair_how)
            cuts |= {t: (at, df.drop(FILE, ROW)) for t, df in zip(tables, both, strict=True)}
        elif q == 1:
            t = tables[0]
            cuts[t] = (at, narrowed(block, t, inputs[t]).drop(FILE, ROW).withColumn(segment.SEG, F.lit(0)))
        else:
            t = tables[0]
            cuts[t] = (at, segment.by_rid(narrowed(block, t, segment.file_rids(inputs[t])), q, rows[t]).drop(segment.RID))
    out = []
    for wu in range(layout.m):
        left, coord = wu, []
        for q in reversed(layout.p):
            coord.insert(0, left % q)
            left //= q
        parts = {t: df.where(F.col(segment.SEG) == coord[at]).drop(segment.SEG).withColumn(UNIT, F.lit(wu)) for t, (at, df) in cuts.items()}
        out.append(aggregate.partial(join_all(block, parts, set(parts), None), block.group_by, block.aggs, UNIT))
    return out


def union(block: Block, inputs, layout: Layout, rows) -> DataFrame:
    frames = unit_frames(block, inputs, layout, rows)
    return aggregate.final(reduce(DataFrame.unionByName, frames), block.group_by, block.aggs)


def prepare_pair(block: Block, inputs: dict[str, DataFrame], pair: tuple[str, str], parts: int) -> dict[str, DataFrame]:
    """The pair written once as buckets sorted on its join column, filtered and narrowed; the other tables as they are.

    Partitioning is paid beforehand: blocks over the prepared tables join bucket by bucket with no exchange.
    """
    on = next((a, b) if j.left == pair[0] else (b, a) for j in block.joins if {j.left, j.right} == set(pair) for a, b in j.on)
    spark = next(iter(inputs.values())).sparkSession
    out = dict(inputs)
    for t, c in zip(pair, on, strict=True):
        name = f"fragjoin_{t}_{uuid.uuid4().hex[:12]}"
        ready = narrowed(block, t, inputs[t]).drop(FILE, ROW)
        # One task a bucket writes it, so a bucket is one sorted file.
        ready.repartition(parts, c).write.bucketBy(parts, c).sortBy(c).option("path", new_path(spark, name)).saveAsTable(name)
        out[t] = spark.table(name)
    return out


def join_prepared(block: Block, inputs: dict[str, DataFrame], pair: tuple[str, str]) -> DataFrame:
    """Joined rows over prepared tables: the pair bucket by bucket, the others by what suits their size."""
    order = [pair[0], pair[1], *[t for t, _ in block.order() if t not in pair]]
    own = Block(tuple(order), block.joins, block.group_by, block.aggs, {t: f for t, f in block.filters.items() if t not in pair}, block.project)
    out = None
    for t, joins in own.order():
        df = narrowed(own, t, inputs[t]).drop(FILE, ROW)
        if out is None:
            out = df
            continue
        on, where = condition(joins, t, False)
        tests = [F.col(a) == F.col(b) for a, b in on] + [F.expr(w) for w in where]
        df = df.hint("merge") if t in pair else df
        out = out.join(df, reduce(lambda x, y: x & y, tests)) if tests else out.crossJoin(df)
    return out


def prepared(block: Block, inputs: dict[str, DataFrame], layout: Layout, rows: dict[str, int]) -> DataFrame:
    """The pair form over tables from ``prepare_pair``: a unit is a bucket and one segment of each other cut table.

    Where no other table is cut this is the plan of perfect partitioning. Else the pair's joined rows go to the units of
    their bucket, where they meet the other tables' segments.
    """
    (pair, q), *rest = layout.dims
    if all(n == 1 for _, n in rest):
        return aggregate.direct(join_prepared(block, inputs, pair), block.group_by, block.aggs)
    inner = tuple(j for j in block.joins if {j.left, j.right} == set(pair))
    key = next(a if j.left == pair[0] else b for j in inner for a, b in j.on)
    joined = join_prepared(Block(tuple(pair), inner, tuple(block.names())), inputs, pair)
    unit = units_of(F.pmod(F.hash(key), F.lit(q)), 0, layout.p)
    joined = joined.withColumn(UNIT, F.explode(unit)).repartitionById(layout.m, UNIT)
    # From here the joined pair is one table of the block, placed like any other.
    name = "+".join(pair)
    tables = (name, *[t for ts, _ in rest for t in ts])
    joins = tuple(Join(*[name if t in pair else t for t in (j.left, j.right)], j.on, j.where) for j in block.joins if j not in inner)
    filters = {t: f for t, f in block.filters.items() if t not in pair}
    own = Block(tables, joins, block.group_by, block.aggs, filters, block.project)
    cut = Layout(((("",), q), *rest))
    parts, placed = tag(own, {t: inputs[t] for t in tables[1:]}, cut, rows)
    most = {t: n for t, n in most_rows(cut, rows).items() if t in placed}
    return finish(own, join_all(own, parts | {name: joined}, placed | {name}, hints(own, inputs, most, "shuffle_hash")))


def plain(block: Block, inputs: dict[str, DataFrame], hint: str | None = None) -> DataFrame:
    """The block as one ordinary query: the exact answer, and with ``hint`` the exchange baseline."""
    out = None
    for t, joins in block.order():
        df = narrowed(block, t, inputs[t]).drop(FILE, ROW)
        if out is None:
            out = df
            continue
        on, where = condition(joins, t, False)
        tests = [F.col(a) == F.col(b) for a, b in on] + [F.expr(w) for w in where]
        if hint and on:
            df = df.hint(hint)
        out = out.join(df, reduce(lambda x, y: x & y, tests)) if tests else out.crossJoin(df)
    return finish(block, out, None)
