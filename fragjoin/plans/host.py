"""Splitting a query into the block that is pushed out and what the host does with its rows."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame

from fragjoin.plans import aggregate, gate
from fragjoin.plans.block import Agg, Block, Join


@dataclass(frozen=True)
class HostJoin:
    """A join of a further table that the host keeps (any kind)."""

    table: str
    on: tuple[tuple[str, str], ...]
    how: str


@dataclass(frozen=True)
class Query:
    """Inner-joined tables, joins of other kinds, aggregation, then any operators in order."""

    tables: tuple[str, ...]
    joins: tuple[Join, ...] = ()
    host_joins: tuple[HostJoin, ...] = ()
    filters: dict[str, str] = field(default_factory=dict)
    group_by: tuple[str, ...] = ()
    aggs: tuple[Agg, ...] = ()
    then: tuple[Callable[[DataFrame], DataFrame], ...] = ()


def rows_out(block: Block, sizes: dict[str, float]) -> float:
    """Estimate of what comes back: groups are few, joined rows are about the largest table's."""
    return 1.0 if block.aggs else max(sizes[t] for t in block.tables)


def groups(q: Query) -> list[tuple[str, ...]]:
    """Tables that inner predicates connect."""
    left, out = list(q.tables), []
    while left:
        found = [left.pop(0)]
        grew = True
        while grew:
            near = [t for t in left if any({j.left, j.right} <= {*found, t} for j in q.joins if t in (j.left, j.right))]
            grew = bool(near)
            found += near
            left = [t for t in left if t not in near]
        out.append(tuple(found))
    return out


def plan(q: Query, sizes: dict[str, float]) -> tuple[Block, Callable[[DataFrame, dict[str, DataFrame]], DataFrame]]:
    """The largest acceptable block, and the host's part as a function of the block's rows and the other tables."""
    best = max(groups(q), key=lambda g: (sum(sizes[t] for t in g), g))
    inside = tuple(j for j in q.joins if {j.left, j.right} <= set(best))
    rest = [t for t in q.tables if t not in best]
    filters = {t: f for t, f in q.filters.items() if t in best}
    whole = Block(best, inside, q.group_by, q.aggs, filters)
    verdict = gate.classify(whole)
    pushed = bool(verdict) and not rest and not q.host_joins and bool(q.aggs)
    if verdict.ok == "no":
        raise ValueError(verdict.reason)
    needed = set(q.group_by) | {c for h in q.host_joins for p in h.on for c in p} | {c for j in q.joins if j not in inside for p in j.on for c in p}
    for a in q.aggs:
        needed |= Block((), aggs=(a,)).names()
    block = whole if pushed else Block(best, inside, (), (), filters, tuple(sorted(needed)))

    def residual(df: DataFrame, others: dict[str, DataFrame]) -> DataFrame:
        if not pushed:
            for t in rest:
                other = others[t].where(q.filters[t]) if t in q.filters else others[t]
                on = [df[a] == other[b] for j in q.joins if t in (j.left, j.right) for a, b in ((x, y) if j.right == t else (y, x) for x, y in j.on) if a in df.columns]
                df = df.join(other, on) if on else df.crossJoin(other)
            for h in q.host_joins:
                df = df.join(others[h.table], [df[a] == others[h.table][b] for a, b in h.on], h.how)
            if q.aggs:
                df = aggregate.direct(df, q.group_by, q.aggs)
        for step in q.then:
            df = step(df)
        return df

    return block, residual


def project(block: Block, columns: tuple[str, ...], have: dict[str, list[str]]) -> Block:
    """A block without aggregates whose output is those of ``columns`` that its tables have."""
    own = {c for t in block.tables for c in have[t]}
    return Block(block.tables, block.joins, (), (), block.filters, tuple(c for c in columns if c in own))
