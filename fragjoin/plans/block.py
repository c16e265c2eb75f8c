"""The block: the only shape that is handed to workers (select, project, inner join, aggregate, group)."""

from __future__ import annotations

import re
from dataclasses import dataclass, field


@dataclass(frozen=True)
class Join:
    """An inner join predicate between two tables: column pairs, and any further condition on both."""

    left: str
    right: str
    on: tuple[tuple[str, str], ...] = ()
    where: str | None = None


@dataclass(frozen=True)
class Agg:
    """``kind`` of aggregate over a SQL expression (and a second one for two-argument kinds)."""

    kind: str
    alias: str
    expr: str = "1"
    other: str | None = None


@dataclass(frozen=True)
class Block:
    tables: tuple[str, ...]
    joins: tuple[Join, ...] = ()
    group_by: tuple[str, ...] = ()
    aggs: tuple[Agg, ...] = ()
    filters: dict[str, str] = field(default_factory=dict)
    project: tuple[str, ...] = ()

    def names(self) -> set[str]:
        """Every identifier that any expression of the block mentions."""
        said = [*self.group_by, *self.filters.values(), *self.project]
        for j in self.joins:
            said += [c for pair in j.on for c in pair] + [j.where or ""]
        for a in self.aggs:
            said += [a.expr, a.other or ""]
        return set(re.findall(r"[A-Za-z_]\w*", " ".join(said)))

    def order(self) -> list[tuple[str, list[Join]]]:
        """Tables in joining order, each with the predicates that tie it to those before it."""
        placed, out, left = [self.tables[0]], [(self.tables[0], [])], list(self.tables[1:])
        while left:
            nxt = next((t for t in left if any({j.left, j.right} <= {*placed, t} and t in (j.left, j.right) for j in self.joins)), left[0])
            out.append((nxt, [j for j in self.joins if nxt in (j.left, j.right) and {j.left, j.right} <= {*placed, nxt}]))
            placed.append(nxt)
            left.remove(nxt)
        return out
