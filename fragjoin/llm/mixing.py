"""Mixing sources to target weights by entropy balancing (DataFrame functions only).

Among all document rates r >= 0 with ``sum(size * r) = target`` in every source and r at most
``cap``, the one nearest to taking each document once (least relative entropy) is
``r = min(cap, exp(lam * size))``, one multiplier a source. The multipliers solve a convex dual;
each Newton step is one aggregation of gradient and curvature over the histogram
(source, size) -> count, all sources at once, kept inside a bracket that halves when a step leaves it.
The histogram has a row for each distinct size of a source: it does not grow with copies.

Rates are then fixed to millionths (so that reruns agree whatever the order of summing) and
rounded into copies by systematic rounding along falling sizes: the words taken from a source miss
its target by at most about half of its largest document. Ranks inside a class of equal size
come from sub-classes of ids, so that one class may hold any share of the rows.

Defined results: null text has size 0 and rate 1; the null source is a source of its own, last
in order; repeated rows are separate rows; an empty table gives an empty result; a source
without words has target 0; null ids come first in their class; other columns pass.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fragjoin.llm.common import WORD, cut, table, whole

UNIT = 1_000_000
#: Prime, so that ids with a stride still spread.
SUBCLASSES = 61
STEPS_A_CUT, MOST_STEPS = 6, 96


def word_count(text: str) -> Column:
    return F.regexp_count(whole(text), F.lit(WORD)).cast("long")


def source_targets(hist: DataFrame, weights: tuple[float, ...], share: float, cap: float) -> DataFrame:
    """(_fj_src, _fj_total, _fj_target): the weighted shares, filled up to ``cap`` times each source.

    A source is full exactly when its weight times the common level reaches its cap; ordering
    by cap/weight, the level is found from running sums. One row a source.
    """
    order = Window.orderBy(F.col("_fj_src").isNull(), "_fj_src")
    turn = F.pmod(F.row_number().over(order) - 1, F.lit(len(weights)))
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (turn + 1).cast("int"))
    per = hist.groupBy("_fj_src").agg(F.sum(F.col("_fj_size") * F.col("_fj_n")).alias("_fj_total")).withColumn("_fj_w", weight)
    per = per.withColumns({"_fj_cap": F.lit(float(cap)) * F.col("_fj_total"), "_fj_key": F.lit(float(cap)) * F.col("_fj_total") / F.col("_fj_w")})
    before = Window.orderBy("_fj_key", F.col("_fj_src").isNull(), "_fj_src").rowsBetween(Window.unboundedPreceding, -1)
    every = Window.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    level = (F.lit(float(share)) * F.sum("_fj_total").over(every) - F.coalesce(F.sum("_fj_cap").over(before), F.lit(0.0))) / (F.sum("_fj_w").over(every) - F.coalesce(F.sum("_fj_w").over(before), F.lit(0.0)))
    per = per.withColumn("_fj_level", level)
    chosen = F.min(F.when(F.col("_fj_level") <= F.col("_fj_key"), F.struct("_fj_key", "_fj_level"))).over(every)["_fj_level"]
    per = per.withColumn("_fj_common", chosen)
    return per.select("_fj_src", "_fj_total", F.when(F.col("_fj_common").isNull(), F.col("_fj_cap")).otherwise(F.least("_fj_cap", F.col("_fj_w") * F.col("_fj_common"))).alias("_fj_target"))


def solve_dual(hist: DataFrame, targets: DataFrame, cap: float, tolerance: float = 1e-10) -> DataFrame:
    """(_fj_src, _fj_total, _fj_target, _fj_lam): safeguarded Newton steps, two more once all sources have converged."""
    top = math.log(cap)
    full = F.col("_fj_target") >= F.lit(cap) * F.col("_fj_total") * (1 - 1e-12)
    state = targets.select("*", F.when(full, F.lit(top)).otherwise(F.lit(0.0)).alias("_fj_lam"), F.lit(-60.0).alias("_fj_lo"), F.lit(top).alias("_fj_hi"), full.alias("_fj_done"), F.lit(float("inf")).alias("_fj_miss"))
    state = cut(state, "mix-state")
    names = state.columns
    right = hist.where("_fj_size > 0").select(F.col("_fj_src").alias("_fj_hs"), "_fj_size", "_fj_n")
    done, steps = False, 0
    while steps < MOST_STEPS:
        for _ in range(STEPS_A_CUT if not done else 2):
            steps += 1
            x = F.col("_fj_lam") * F.col("_fj_size")
            rate = F.exp(F.least(x, F.lit(top)))
            words = F.col("_fj_n").cast("double") * F.col("_fj_size")
            both = state.join(right, F.col("_fj_src").eqNullSafe(F.col("_fj_hs")))
            got = both.groupBy(*names).agg(F.sum(words * rate).alias("_fj_got"), F.sum(F.when(x < top, words * F.col("_fj_size") * rate).otherwise(0.0)).alias("_fj_curve"))
            gap = F.col("_fj_got") - F.col("_fj_target")
            got = got.withColumns({"_fj_lo": F.when(gap < 0, F.col("_fj_lam")).otherwise(F.col("_fj_lo")), "_fj_hi": F.when(gap > 0, F.col("_fj_lam")).otherwise(F.col("_fj_hi")), "_fj_miss": F.abs(gap) / F.greatest(F.col("_fj_target"), F.lit(1.0))})
            step = F.col("_fj_lam") - gap / F.col("_fj_curve")
            inside = F.col("_fj_curve").isNotNull() & (F.col("_fj_curve") > 0) & (step > F.col("_fj_lo")) & (step < F.col("_fj_hi"))
            moved = F.when(F.col("_fj_done") | (gap == 0), F.col("_fj_lam")).when(inside, step).otherwise((F.col("_fj_lo") + F.col("_fj_hi")) / 2)
            state = got.withColumn("_fj_lam", moved).select(*names)
        state = cut(state, "mix-state")
        if done:
            break
        left = state.where(~F.col("_fj_done") & (F.col("_fj_miss") > tolerance)).limit(1).count()
        done = left == 0
    return state.select(*[F.col(c) for c in ("_fj_src", "_fj_total", "_fj_target", "_fj_lam")])


def mix(docs: DataFrame, weights: tuple[float, ...] = (5.0, 2.0, 1.0), share: float = 1.5, cap: float = 2.0, text: str = "text", source: str = "source", id_col: str = "doc_id") -> DataFrame:
    """``docs`` and ``_fj_size``, ``_fj_source_size``, ``_fj_target``, ``_fj_copies``."""
    rows = docs.withColumns({"_fj_size": word_count(text), "_fj_src": F.col(source), "_fj_sub": F.coalesce(F.pmod(F.col(id_col).cast("long"), F.lit(SUBCLASSES)), F.lit(-1).cast("long"))})
    classes = cut(rows.groupBy("_fj_src", "_fj_size", "_fj_sub").agg(F.count(F.lit(1)).alias("_fj_n")), "mix-classes")
    hist = cut(classes.groupBy("_fj_src", "_fj_size").agg(F.sum("_fj_n").alias("_fj_n")), "mix-hist")
    solved = solve_dual(hist, cut(source_targets(hist, weights, share, cap), "mix-targets"), cap)
    # A source without words has no row in the dual; its documents keep rate 1.
    totals = hist.groupBy("_fj_src").agg(F.sum(F.col("_fj_size") * F.col("_fj_n")).alias("_fj_total0"))
    known = totals.join(solved, totals["_fj_src"].eqNullSafe(solved["_fj_src"]), "left").select(totals["_fj_src"], F.col("_fj_total0").alias("_fj_total"), F.coalesce("_fj_target", F.lit(0.0)).alias("_fj_target"), F.coalesce("_fj_lam", F.lit(0.0)).alias("_fj_lam"))
    rate = F.round(F.exp(F.least(F.col("_fj_lam") * F.col("_fj_size"), F.lit(math.log(cap)))) * UNIT).cast("long")
    rated = hist.join(known.withColumnRenamed("_fj_src", "_fj_ks"), F.col("_fj_src").eqNullSafe(F.col("_fj_ks"))).withColumn("_fj_rate", rate)
    falling = Window.partitionBy("_fj_src").orderBy(F.desc("_fj_size")).rowsBetween(Window.unboundedPreceding, -1)
    rated = rated.withColumn("_fj_sofar", F.coalesce(F.sum(F.col("_fj_n") * F.col("_fj_rate")).over(falling), F.lit(0)))
    rated = rated.select(F.col("_fj_src").alias("_fj_rs"), F.col("_fj_size").alias("_fj_rz"), "_fj_total", "_fj_target", "_fj_rate", "_fj_sofar")
    inner = Window.partitionBy("_fj_src", "_fj_size").orderBy("_fj_sub").rowsBetween(Window.unboundedPreceding, -1)
    places = classes.withColumn("_fj_off", F.coalesce(F.sum("_fj_n").over(inner), F.lit(0)))
    places = places.join(rated, F.col("_fj_src").eqNullSafe(F.col("_fj_rs")) & (F.col("_fj_size") == F.col("_fj_rz")))
    places = places.select(F.col("_fj_src").alias("_fj_ps"), F.col("_fj_size").alias("_fj_pz"), F.col("_fj_sub").alias("_fj_pb"), "_fj_total", "_fj_target", "_fj_rate", (F.col("_fj_sofar") + F.col("_fj_off") * F.col("_fj_rate")).alias("_fj_start"))
    ranked = rows.withColumn("_fj_at", F.row_number().over(Window.partitionBy("_fj_src", "_fj_size", "_fj_sub").orderBy(F.asc_nulls_first(id_col))))
    joined = ranked.join(places, F.col("_fj_src").eqNullSafe(F.col("_fj_ps")) & (F.col("_fj_size") == F.col("_fj_pz")) & (F.col("_fj_sub") == F.col("_fj_pb")))
    upto = F.col("_fj_start") + F.col("_fj_at") * F.col("_fj_rate") + F.lit(UNIT // 2)
    joined = joined.withColumns({"_fj_upto": upto}).withColumn("_fj_copies", F.expr(f"(_fj_upto div {UNIT}) - ((_fj_upto - _fj_rate) div {UNIT})"))
    return joined.select(*[F.col(f"`{c}`") for c in docs.columns], "_fj_size", F.col("_fj_total").alias("_fj_source_size"), "_fj_target", "_fj_copies")


def mixed_rows(docs: DataFrame, **how) -> DataFrame:
    """The mix itself: every row of ``docs`` as often as the mix takes it."""
    found = mix(docs, **how)
    return found.where("_fj_copies > 0").withColumn("_fj_copy", F.explode(F.sequence(F.lit(1).cast("long"), F.col("_fj_copies")))).select(*[F.col(f"`{c}`") for c in docs.columns])


def op1_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = mix(table(spark, sf_dir, "documents").select("doc_id", "text", "source"))
    return found.select("doc_id", F.col("_fj_size").alias("size"), F.col("_fj_source_size").alias("source_size"), F.col("_fj_target").alias("target"), (F.col("_fj_size") * F.col("_fj_copies")).alias("taken"))


OP1_SQL = r"""
WITH RECURSIVE
docs AS (SELECT doc_id, source AS src, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS size FROM documents),
hist AS (SELECT src, size, count(*) AS n FROM docs GROUP BY ALL),
per AS (SELECT src, sum(size * n)::BIGINT AS total, [5.0, 2.0, 1.0][((row_number() OVER (ORDER BY src IS NULL, src COLLATE "C") - 1) % 3 + 1)::INT]::DOUBLE AS w FROM hist GROUP BY src),
lev AS (SELECT *, 2.0::DOUBLE * total / w AS k,
  (1.5::DOUBLE * sum(total) OVER () - coalesce(sum(2.0::DOUBLE * total) OVER b, 0)) / (sum(w) OVER () - coalesce(sum(w) OVER b, 0)) AS level
  FROM per WINDOW b AS (ORDER BY 2.0::DOUBLE * total / w, src IS NULL, src ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
goal AS (SELECT src, total, least(2.0::DOUBLE * total, coalesce(w * (SELECT arg_min(level, k) FROM lev WHERE level <= k), 2.0::DOUBLE * total)) AS target FROM lev),
bis(src, lo, hi, i) AS (
  SELECT src, -60.0::DOUBLE, ln(2.0::DOUBLE), 0 FROM goal
  UNION ALL
  SELECT src, CASE WHEN got < target THEN (lo + hi) / 2 ELSE lo END, CASE WHEN got < target THEN hi ELSE (lo + hi) / 2 END, i + 1
  FROM (SELECT b.src, b.lo, b.hi, b.i, g.target, sum(h.n * h.size * exp(least((b.lo + b.hi) / 2 * h.size, ln(2.0::DOUBLE)))) AS got
        FROM bis b JOIN goal g ON b.src IS NOT DISTINCT FROM g.src JOIN hist h ON h.src IS NOT DISTINCT FROM b.src
        WHERE b.i < 64 GROUP BY ALL) s),
lam AS (SELECT b.src, CASE WHEN g.target >= 2.0::DOUBLE * g.total * (1 - 1e-12) THEN ln(2.0::DOUBLE) ELSE (lo + hi) / 2 END AS lam, g.total, g.target
        FROM bis b JOIN goal g ON b.src IS NOT DISTINCT FROM g.src WHERE i = 64),
rated AS (SELECT h.*, l.total, l.target, round(exp(least(l.lam * h.size, ln(2.0::DOUBLE))) * 1000000)::BIGINT AS rate
          FROM hist h JOIN lam l ON h.src IS NOT DISTINCT FROM l.src),
run AS (SELECT *, coalesce(sum(n * rate) OVER (PARTITION BY src ORDER BY size DESC ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS sofar FROM rated),
rk AS (SELECT d.doc_id, d.size, r.total, r.target, r.rate,
  r.sofar + r.rate * row_number() OVER (PARTITION BY d.src, d.size ORDER BY coalesce(((d.doc_id % 61) + 61) % 61, -1), d.doc_id) + 500000 AS upto
  FROM docs d JOIN run r ON d.src IS NOT DISTINCT FROM r.src AND d.size = r.size)
SELECT doc_id, size::BIGINT AS size, total AS source_size, target, (size * (upto // 1000000 - (upto - rate) // 1000000))::BIGINT AS taken FROM rk
"""
