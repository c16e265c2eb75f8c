"""Cutting a table into segments: by record id, by clustering column, by co-partitioned key."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from fragjoin.plans.scratch import cut
from fragjoin.sources.catalog import FILE, ROW

RID, SEG = "_fj_rid", "_fj_seg"
#: Files whose offsets (a path and a number each) are broadcast.
BROADCAST_FILES = 100_000
#: Quantiles a segment from which hot keys are read, and rows drawn a segment for weighted boundaries.
FINE, DRAWN = 8, 5_000


def file_rids(df: DataFrame) -> DataFrame:
    """Record ids in the files' existing clustering: row index plus the rows of the files before it.

    ``df`` comes from ``catalog.load(..., with_rid=True)``. One row a file is broadcast; nothing is shuffled.
    """
    listed = len(df.inputFiles())
    if listed == 1:
        return df.withColumnRenamed(ROW, RID).drop(FILE)
    # One row a file, ordered by name; a file's rows are its largest index plus one.
    files = df.groupBy(FILE).agg((F.max(ROW) + 1).alias("_fj_rows"))
    before = F.sum("_fj_rows").over(Window.orderBy(FILE).rowsBetween(Window.unboundedPreceding, -1))
    starts = files.select(FILE, F.coalesce(before, F.lit(0)).alias("_fj_start"))
    # The listing is known to the driver; beyond the bound the few columns are merged.
    starts = F.broadcast(starts) if listed <= BROADCAST_FILES else starts.hint("merge")
    return df.join(starts, FILE).withColumn(RID, F.col("_fj_start") + F.col(ROW)).drop(FILE, ROW, "_fj_start")


def ordered_rids(df: DataFrame, order_by: list[str], parts: int | None = None) -> DataFrame:
    """Record ids along a total order: range partitions, ranks inside, offsets of partitions.

    The sorted rows are written once, so that a lost task reads the same cut again. No task sees more than its range.
    """
    n = parts or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ranged = df.repartitionByRange(n, *order_by).sortWithinPartitions(*order_by).withColumn("_fj_id", F.monotonically_increasing_id())
    ranged = cut(ranged, "rids").withColumns({"_fj_part": F.shiftright("_fj_id", 33), "_fj_at": F.col("_fj_id").bitwiseAND(F.lit((1 << 33) - 1))})
    counts = ranged.groupBy("_fj_part").agg(F.count("*").alias("_fj_n"))
    before = F.sum("_fj_n").over(Window.orderBy("_fj_part").rowsBetween(Window.unboundedPreceding, -1))
    starts = counts.select("_fj_part", F.coalesce(before, F.lit(0)).alias("_fj_start"))
    return ranged.join(F.broadcast(starts), "_fj_part").withColumn(RID, F.col("_fj_start") + F.col("_fj_at")).drop("_fj_id", "_fj_part", "_fj_at", "_fj_start")


def by_rid(df: DataFrame, p: int, n: int) -> DataFrame:
    """Segment ``floor(rid * p / n)``, on integers: sizes differ by one row at most."""
    return df.withColumn(SEG, F.expr(f"CAST(({RID} * {p}L) div {max(n, 1)}L AS INT)"))


def by_bytes(df: DataFrame, p: int, width, total: int) -> DataFrame:
    """Segments of equal bytes in the order of record ids.

    ``width``: bytes of a row. Ranges of ids are summed first, so that running offsets of rows
    come from their own range only.
    """
    size = (F.expr(width) if isinstance(width, str) else width).cast("long")
    spans = df.withColumns({"_fj_w": size, "_fj_r": F.shiftright(RID, 12), "_fj_rr": F.shiftright(RID, 24)})
    # Offsets of wide ranges, of ranges inside a wide one, of rows inside a range: 2^12 entries or fewer follow each
    # other, and only the wide ranges (one in 2^24 rows) pass through one task.
    sums = spans.groupBy("_fj_rr", "_fj_r").agg(F.sum("_fj_w").alias("_fj_b"))

    def before(what: str, by: Window, at: str) -> Column:
        return F.coalesce(F.sum(what).over(by.orderBy(at).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))

    wide = sums.groupBy("_fj_rr").agg(F.sum("_fj_b").alias("_fj_bb"))
    wide = wide.select("_fj_rr", before("_fj_bb", Window, "_fj_rr").alias("_fj_far"))
    starts = sums.join(wide, "_fj_rr").select("_fj_r", (F.col("_fj_far") + before("_fj_b", Window.partitionBy("_fj_rr"), "_fj_r")).alias("_fj_start"))
    placed = spans.join(starts, "_fj_r").withColumn("_fj_off", F.col("_fj_start") + before("_fj_w", Window.partitionBy("_fj_r"), RID))
    return placed.withColumn(SEG, F.expr(f"CAST((_fj_off * {p}L) div {max(total, 1)}L AS INT)")).drop("_fj_w", "_fj_r", "_fj_rr", "_fj_start", "_fj_off")


def by_predicate(df: DataFrame, column: str, low, high) -> DataFrame:
    """One segment as a range of a clustering column (low inclusive, high exclusive): files prune it by their statistics."""
    keep = F.lit(True)
    if low is not None:
        keep = keep & (F.col(column) >= F.lit(low))
    if high is not None:
        keep = keep & (F.col(column) < F.lit(high))
    return df.where(keep)


def range_bounds(df: DataFrame, column: str, parts: int, weight: str | None = None, weights: list[float] | None = None) -> list:
    """Inner boundaries of key ranges with equal weight (or in proportion to ``weights``), by approximate quantiles.

    With a row ``weight``, quantiles are those of about ``DRAWN`` draws a part, each row drawn in proportion to its weight
    by a hash of its place or values: boundaries only steer, every row still has its segment.
    """
    shares = weights or [1.0] * parts
    at = [sum(shares[: i + 1]) / sum(shares) for i in range(parts - 1)]
    if not at:
        return []
    if weight is None:
        return _quantiles(df, column, at)
    sized = df.where(F.col(column).isNotNull()).withColumn("_fj_w", F.greatest(F.expr(weight).cast("double"), F.lit(0.0)))
    total = sized.agg(F.sum("_fj_w")).first()[0]
    if not total:
        return _quantiles(df, column, at)
    times, luck = F.col("_fj_w") * (DRAWN * parts / total), salt_of(df, 1 << 20) / float(1 << 20)
    drawn = sized.withColumn("_fj_n", (times + luck).cast("int")).where("_fj_n > 0")
    return _quantiles(drawn.select(column, F.explode(F.sequence(F.lit(1), F.col("_fj_n")))), column, at)


def _quantiles(df: DataFrame, column: str, at: list[float]) -> list:
    found = df.agg(F.percentile_approx(column, F.array(*[F.lit(a) for a in at]), F.lit(max(2_000, 20 * len(at))))).first()[0]
    return list(found or [])


def by_bounds(df: DataFrame, column: str, bounds: list) -> DataFrame:
    """Segment: how many inner boundaries are at most the value. ``bounds`` has one entry a segment less one."""
    seg = F.lit(0)
    if bounds:
        seg = F.size(F.filter(F.array(*[F.lit(b) for b in bounds]), lambda b: b <= F.col(column)))
    return df.withColumn(SEG, seg.cast("int"))


def co_partition(big: DataFrame, second: DataFrame, on: tuple[str, str], parts: int, how: str = "range", weights: list[float] | None = None) -> tuple[DataFrame, DataFrame]:
    """The same segment for equal keys of both tables: equal-weight ranges of the larger table's keys, or hashes.

    A key that fills several fine quantiles is hot: the larger table's rows of it are dealt over all segments, and the
    second table's rows of it go to each, so every pair of rows still meets once. Keys without an order that
    quantiles know (strings) are hashed.
    """
    numeric = big.schema[on[0]].dataType.typeName() not in ("string", "binary", "boolean", "array", "struct", "map")
    if how == "hash" or not numeric:
        return tuple(df.withColumn(SEG, F.pmod(F.xxhash64(c), F.lit(parts)).cast("int")) for df, c in zip((big, second), on, strict=True))
    shares = weights or [1.0] * parts
    ends = [sum(shares[: i + 1]) / sum(shares) for i in range(parts - 1)]
    fine = [i / (FINE * parts) for i in range(1, FINE * parts)] if parts > 1 else []
    found = _quantiles(big, on[0], ends + fine) if parts > 1 else []
    bounds, steps = found[: len(ends)], found[len(ends) :]
    heavy = sorted({a for a, b, c in zip(steps, steps[1:], steps[2:], strict=False) if a == b == c})
    big, second = by_bounds(big, on[0], bounds), by_bounds(second, on[1], bounds)
    if heavy:
        big = big.withColumn(SEG, F.when(F.col(on[0]).isin(heavy), salt_of(big, parts)).otherwise(F.col(SEG)))
        every = F.sequence(F.lit(0), F.lit(parts - 1))
        second = second.withColumn(SEG, F.explode(F.when(F.col(on[1]).isin(heavy), every).otherwise(F.array(SEG))))
    return big, second


def salt_of(df: DataFrame, salts: int) -> Column:
    """A number below ``salts`` that a recomputed task deals again: from the row's place in its file, else from its values."""
    by = [FILE, ROW] if FILE in df.columns else [c for c in df.columns if c != SEG]
    return F.pmod(F.xxhash64(*[F.col(f"`{c}`") for c in by]), F.lit(salts)).cast("int")


def salted(big: DataFrame, second: DataFrame, on: tuple[str, str], salts: int, share: float = 0.01) -> tuple[DataFrame, DataFrame, list]:
    """Spread keys that hold over ``share`` of the larger table over ``salts`` values; the other side is repeated for those keys only.

    At most 1/share keys qualify, so the list that travels has a fixed bound.
    """
    names = big.columns
    if FILE not in names:  # equal rows have no place of their own: written once, they get one
        big = cut(big, "salted").select("*", F.col("_metadata.file_path").alias(FILE), F.col("_metadata.row_index").alias(ROW))
    total = big.count()
    heavy = [r[0] for r in big.groupBy(on[0]).count().where(F.col("count") > share * total).collect()]
    salt = F.when(F.col(on[0]).isin(heavy), salt_of(big, salts)).otherwise(F.lit(0)) if heavy else F.lit(0)
    copies = F.when(F.col(on[1]).isin(heavy), F.sequence(F.lit(0), F.lit(salts - 1))).otherwise(F.array(F.lit(0))) if heavy else F.array(F.lit(0))
    return big.withColumn("_fj_salt", salt.cast("int")).select(*names, "_fj_salt"), second.withColumn("_fj_salt", F.explode(copies)), heavy
