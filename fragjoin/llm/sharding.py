"""Sharding by minimax contiguous partition.

Atomic groups (equal texts) are ordered by a 63-bit digest of the text and the ordered line is cut into
contiguous shards so that the largest shard is as small as can be. The smallest feasible capacity is found by binary
search; a capacity is checked greedily (fill each shard as far as it goes). Among all cuts that
keep that capacity, those nearest to equal shares are taken.

The driver never sees the groups: it holds totals of 4096 cells of the digest's range and asks
for finer cells only where a cut can fall (one aggregation for all such places), so what
it holds depends on the number of shards and the largest group and not on the number of groups. Two texts with
one digest form one group, which keeps every group whole.

Slots count from 0 in each shard: ids are dealt over ``UNITS`` units, whose counts (shards x
``UNITS`` rows) give each unit's offset.

Defined results: null text weighs 1 byte and groups with the empty text; repeated rows are rows of
one group with slots of their own; a null id gets a slot; an empty table gives an empty result; other columns pass.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from itertools import accumulate

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fragjoin.llm.common import cut, shuffle_width, table, whole

UNITS = 1024
KEY_BITS = 63
CELL_BITS = 12
FETCH = 50_000


class OrderedGroups:
    """Prefix sums over (key, bytes) rows, as fine as asked for. A cell is (first key, last key, bytes, largest, rows)."""

    def __init__(self, groups: DataFrame):
        self.groups = groups
        self.cells = self._split([(0, (1 << KEY_BITS) - 1)], 1 << CELL_BITS)
        self._sum()

    def _sum(self) -> None:
        self.ends = list(accumulate((c[2] for c in self.cells), initial=0))
        self.total = self.ends[-1]
        self.largest = max((c[3] for c in self.cells), default=0)

    def _split(self, ranges: list[tuple[int, int]], ways: int) -> list[tuple]:
        """One aggregation: each key range in ``ways`` equal cells, the empty ones left out."""
        which, found = None, []
        for i, (a, b) in enumerate(ranges):
            inside = F.col("_fj_key").between(a, b)
            which = F.when(inside, F.lit(i)) if which is None else which.when(inside, F.lit(i))
        width = [max(1, -(-(b - a + 1) // ways)) for a, b in ranges]
        rows = self.groups.withColumn("_fj_r", which).where(F.col("_fj_r").isNotNull())
        low = F.element_at(F.array(*[F.lit(a).cast("long") for a, _ in ranges]), F.col("_fj_r") + 1)
        step = F.element_at(F.array(*[F.lit(w).cast("long") for w in width]), F.col("_fj_r") + 1)
        rows = rows.withColumns({"_fj_low": low, "_fj_step": step}).withColumn("_fj_c", F.expr("(_fj_key - _fj_low) div _fj_step"))
        for r in rows.groupBy("_fj_r", "_fj_c").agg(F.sum("_fj_bytes").alias("b"), F.max("_fj_bytes").alias("m"), F.count("*").alias("n"), F.min("_fj_key").alias("lo"), F.max("_fj_key").alias("hi")).collect():
            found.append((r["lo"], r["hi"], r["b"], r["m"], r["n"]))
        return sorted(found)

    def refine(self, wanted: list[int]) -> None:
        """Make the numbered cells finer, to single groups where that is few rows."""
        coarse = [self.cells[i] for i in sorted(set(wanted)) if self.cells[i][4] > 1]
        if not coarse:
            return
        runs: list[list[int]] = []  # neighbouring cells make one range
        for c in coarse:
            if runs and bisect_left(self.cells, c) == runs[-1][2] + 1:
                runs[-1][1:] = [c[1], bisect_left(self.cells, c)]
            else:
                runs.append([c[0], c[1], bisect_left(self.cells, c)])
        inside = {c[:2] for c in coarse}
        ranges = [(a, b) for a, b, _ in runs]
        if sum(c[4] for c in coarse) <= FETCH:
            test = F.lit(False)
            for a, b in ranges:
                test = test | F.col("_fj_key").between(a, b)
            new = sorted((r["_fj_key"], r["_fj_key"], r["_fj_bytes"], r["_fj_bytes"], 1) for r in self.groups.where(test).collect())
        else:
            new = self._split(ranges, 256)
        self.cells = sorted([c for c in self.cells if c[:2] not in inside] + new)
        self._sum()

    def floor(self, x: int) -> int:
        """The largest boundary between groups that is at most ``x`` bytes from the start."""
        while True:
            i = bisect_right(self.ends, x) - 1
            if i >= len(self.cells) or self.ends[i] == x or self.cells[i][4] == 1:
                return self.ends[min(i, len(self.cells))]
            self.refine([i])

    def ceil(self, x: int) -> int:
        """The smallest boundary that is at least ``x``."""
        while True:
            i = bisect_left(self.ends, x)
            if i == 0 or self.ends[i] == x or self.cells[i - 1][4] == 1:
                return self.ends[i]
            self.refine([i - 1])

    def near(self, low: int, high: int) -> list[int]:
        return list(range(max(0, bisect_right(self.ends, low) - 1), min(len(self.cells), bisect_left(self.ends, high) + 1)))

    def first_key(self, boundary: int) -> int:
        """Key of the first group after a boundary."""
        i = bisect_left(self.ends, boundary)
        return self.cells[i][0] if i < len(self.cells) else 1 << KEY_BITS


def feasible(groups: OrderedGroups, shards: int, capacity: int) -> bool:
    at = 0
    for _ in range(shards):
        if groups.total - at <= capacity:
            return True
        at = groups.floor(at + capacity)
    return at >= groups.total


def smallest_capacity(groups: OrderedGroups, shards: int) -> int:
    low = max(-(-groups.total // shards), groups.largest)
    high = -(-groups.total // shards) + groups.largest
    # Greedy shards of any capacity in [low, high] hold over low - largest: cut j lies in this stretch.
    wanted: set[int] = set()
    for j in range(1, shards):
        wanted.update(groups.near(j * max(0, low - groups.largest), min(groups.total, j * high)))
    if sum(groups.cells[i][4] for i in wanted) <= FETCH:
        groups.refine(list(wanted))
    while low < high:
        middle = (low + high) // 2
        if feasible(groups, shards, middle):
            high = middle
        else:
            low = middle + 1
    return low


def balanced_cuts(groups: OrderedGroups, shards: int, capacity: int) -> list[int]:
    """Boundaries after shards 1..shards-1, each as near to an equal share of the rest as the capacity allows."""
    latest = [groups.total] * (shards + 1)  # latest[j]: from here on, shards j.. have room
    for j in range(shards - 1, -1, -1):
        latest[j] = groups.ceil(max(0, latest[j + 1] - capacity))
    cuts, at = [], 0
    for j in range(1, shards):
        ideal = at + (groups.total - at) // (shards - j + 1)
        below, above = groups.floor(ideal), groups.ceil(ideal)
        best = below if ideal - below <= above - ideal else above
        best = min(best, groups.floor(min(groups.total, at + capacity)))
        at = max(best, latest[j])
        cuts.append(at)
    return cuts


def shard(docs: DataFrame, shards: int = 8, text: str = "text", id_col: str = "doc_id") -> DataFrame:
    """``docs`` and ``_fj_size``, ``_fj_shard``, ``_fj_slot``."""
    rows = docs.withColumns({"_fj_size": (F.octet_length(whole(text)) + 1).cast("long"), "_fj_key": F.shiftrightunsigned(F.xxhash64(whole(text)), 1)})
    sums = rows.groupBy("_fj_key").agg(F.sum("_fj_size").alias("_fj_bytes"))
    groups = OrderedGroups(cut(sums.repartitionByRange(shuffle_width(docs.sparkSession), "_fj_key").sortWithinPartitions("_fj_key"), "shard-groups"))
    capacity = smallest_capacity(groups, shards)
    keys = [groups.first_key(b) for b in balanced_cuts(groups, shards, capacity)]
    number = F.lit(0)
    for k in keys:
        number = number + (F.col("_fj_key") >= F.lit(str(k)).cast("decimal(20,0)")).cast("int")
    placed = rows.withColumns({"_fj_shard": number, "_fj_unit": F.pmod(F.xxhash64(id_col), F.lit(UNITS)).cast("int")})
    counts = placed.groupBy("_fj_shard", "_fj_unit").agg(F.count(F.lit(1)).alias("_fj_n"))
    before = Window.partitionBy("_fj_shard").orderBy("_fj_unit").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select(F.col("_fj_shard").alias("_fj_s"), F.col("_fj_unit").alias("_fj_u"), F.coalesce(F.sum("_fj_n").over(before), F.lit(0)).alias("_fj_off"))
    ranked = placed.withColumn("_fj_at", F.row_number().over(Window.partitionBy("_fj_shard", "_fj_unit").orderBy(id_col, "_fj_key")))
    # shards x UNITS rows of three numbers: a bound that no input changes.
    both = ranked.join(F.broadcast(offsets), (F.col("_fj_shard") == F.col("_fj_s")) & (F.col("_fj_unit") == F.col("_fj_u")))
    return both.select(*[F.col(f"`{c}`") for c in docs.columns], "_fj_size", "_fj_shard", (F.col("_fj_off") + F.col("_fj_at") - 1).alias("_fj_slot"))


def write_shards(docs: DataFrame, path: str, shards: int = 8, **how) -> None:
    """The rows as Parquet, one folder a shard, each in slot order within its files."""
    found = shard(docs, shards, **how)
    found.repartition("_fj_shard", F.expr(f"_fj_slot div {1 << 16}")).sortWithinPartitions("_fj_shard", "_fj_slot").withColumnRenamed("_fj_shard", "shard").drop("_fj_size").write.partitionBy("shard").parquet(path)


def op2_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text").withColumn("_crc", F.crc32(F.coalesce("text", F.lit("")).cast("binary")))
    found = shard(docs)
    return found.select("doc_id", F.col("_fj_size").alias("size"), F.col("_crc").alias("text_crc32"), F.lit("bytes").alias("law"), F.col("_fj_shard").alias("shard"), F.col("_fj_slot").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))
