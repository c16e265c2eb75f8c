"""Aggregates below and above the union of work-units.

Each aggregate has partial columns that a unit computes, a merge for each partial column, and a
final expression over merged columns. Sums and counts merge by sums; averages and deviations
follow from them. Those without such a rule are refused and stay with the host.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from fragjoin.plans.block import Agg

class NotDecomposable(ValueError):
    pass


def _moment(n: Column, s: Column, q: Column, sample: bool) -> Column:
    n = F.nullif(n, F.lit(0))
    gap = F.when(n.isNotNull(), F.greatest(q - s * s / n, F.lit(0.0)))
    return gap / F.nullif(n - 1, F.lit(0)) if sample else gap / n


def _sum(c: str) -> Column:
    return F.sum(c)


def rule(a: Agg) -> tuple[dict[str, Column], dict[str, Column], Column]:
    """(partial columns, how each merges, final expression)."""
    x, p = F.expr(a.expr), f"_p_{a.alias}"
    col = F.col
    if a.kind == "count_star":
        return {p: F.count(F.lit(1))}, {p: _sum(p)}, F.coalesce(col(p), F.lit(0))
    if a.kind == "count":
        return {p: F.count(x)}, {p: _sum(p)}, F.coalesce(col(p), F.lit(0))
    if a.kind == "sum":
        return {p: F.sum(x)}, {p: _sum(p)}, col(p)
    if a.kind == "avg":
        return {p: F.sum(x), f"{p}_n": F.count(x)}, {p: _sum(p), f"{p}_n": _sum(f"{p}_n")}, col(p).cast("double") / F.when(col(f"{p}_n") > 0, col(f"{p}_n"))
    if a.kind in ("var_samp", "var_pop", "stddev_samp", "stddev_pop"):
        d = x.cast("double")
        made = {f"{p}_n": F.count(x), f"{p}_s": F.sum(d), f"{p}_q": F.sum(d * d)}
        out = _moment(col(f"{p}_n"), col(f"{p}_s"), col(f"{p}_q"), a.kind.endswith("samp"))
        return made, {k: _sum(k) for k in made}, F.sqrt(out) if a.kind.startswith("stddev") else out
    if a.kind in ("min", "bool_and"):
        return {p: F.min(x)}, {p: F.min(p)}, col(p)
    if a.kind in ("max", "bool_or"):
        return {p: F.max(x)}, {p: F.max(p)}, col(p)
    if a.kind in ("corr", "covar_samp", "covar_pop", "regr_slope"):
        y, z = x.cast("double"), F.expr(a.other).cast("double")
        both = lambda v: F.sum(F.when(y.isNotNull() & z.isNotNull(), v))
        made = {f"{p}_n": F.count(F.when(y.isNotNull() & z.isNotNull(), 1)), f"{p}_x": both(y), f"{p}_y": both(z), f"{p}_xy": both(y * z), f"{p}_xx": both(y * y), f"{p}_yy": both(z * z)}
        n, sx, sy, sxy, sxx, syy = (col(k) for k in made)
        n = F.nullif(n, F.lit(0))
        some = lambda v: F.nullif(v, F.lit(0.0))
        cov, vx, vy = sxy - sx * sy / n, sxx - sx * sx / n, syy - sy * sy / n
        final = {"corr": cov / some(F.sqrt(vx * vy)), "covar_samp": cov / F.nullif(n - 1, F.lit(0)), "covar_pop": cov / n, "regr_slope": cov / some(vy)}[a.kind]
        return made, {k: _sum(k) for k in made}, final
    if a.kind == "approx_distinct":
        return {p: F.hll_sketch_agg(x.cast("string"), F.lit(12))}, {p: F.hll_union_agg(p)}, F.hll_sketch_estimate(p)
    if a.kind == "count_distinct":
        # The value is part of the partial's key (see ``partial``), so no task holds a group's domain.
        return {}, {p: F.count_distinct(col(_value(a)))}, col(p)
    raise NotDecomposable(a.kind)


def _value(a: Agg) -> str:
    return f"_d_{a.alias}"


def partial(df: DataFrame, keys, aggs, unit: str | None = None) -> DataFrame:
    """Partial columns for each group (and unit, if its column is given); values to be counted once are keys of their own."""
    by = [*([unit] if unit else []), *keys, *[F.expr(a.expr).alias(_value(a)) for a in aggs if a.kind == "count_distinct"]]
    made = {k: v for a in aggs for k, v in rule(a)[0].items()}
    return df.groupBy(*by).agg(*[v.alias(k) for k, v in made.items()]) if made else df.select(*by).distinct()


def final(df: DataFrame, keys, aggs) -> DataFrame:
    """Merge partials of all units. A global aggregate (no keys) has one row, an empty unit adds nothing."""
    merged = {k: v for a in aggs for k, v in rule(a)[1].items()}
    rows = df.groupBy(*keys).agg(*[v.alias(k) for k, v in merged.items()])
    return rows.select(*keys, *[rule(a)[2].alias(a.alias) for a in aggs])


def direct(df: DataFrame, keys, aggs) -> DataFrame:
    """One-level form of the same aggregates, for rows that no unit has touched."""
    return final(partial(df, keys, aggs), keys, aggs)
