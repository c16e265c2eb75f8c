"""Running units on workers that may be slow or fail: a deterministic model and the real thing."""

from __future__ import annotations

import threading
import time
from collections.abc import Callable, Iterator
from concurrent.futures import FIRST_COMPLETED, Future, ThreadPoolExecutor, wait
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fragjoin.plans.scratch import new_path

INF = float("inf")


def slow_down(load: Column) -> Column:
    """How much longer a worker with this imposed load takes: 1 / (1 - load), endless at 1."""
    return F.when(load >= 1, F.lit(INF)).otherwise(1 / (1 - load))


def simulate(units: DataFrame, workers: DataFrame, slack: float = 0.5, max_late: int = 1, policy: str = "reassign", slowdown_fn=slow_down) -> DataFrame:
    """Finish times of (scenario, wu, worker, bytes) on (scenario, worker, lambda, load).

    When all but ``max_late`` units have ended, at F, and ``slack * F`` more has passed, each unit still running is copied to a
    distinct finisher, fastest first; the earlier of original and copy counts. ``policy`` ``static``: nothing is copied.
    """
    t = units.join(workers, ["scenario", "worker"]).withColumn("slow", slowdown_fn(F.col("load"))).withColumn("t", F.col("lambda") * F.col("bytes") * F.col("slow"))
    by = Window.partitionBy("scenario").orderBy(F.desc("t"), "wu")
    every = Window.partitionBy("scenario")
    t = t.withColumns({"rank": F.row_number().over(by), "m": F.count("*").over(every)})
    t = t.withColumn("others_end", F.max(F.when(F.col("rank") > max_late, F.col("t"))).over(every))
    t = t.withColumn("deadline", F.when(F.col("others_end") < INF, F.col("others_end") * (1 + slack)))
    late = (F.col("rank") <= max_late) & F.col("deadline").isNotNull() & (F.col("t") > F.col("deadline"))
    t = t.withColumn("late", late if policy != "static" else F.lit(False))
    pace = F.col("lambda") * F.col("slow")
    t = t.withColumns({"pace": pace, "late_no": F.when(F.col("late"), F.row_number().over(Window.partitionBy("scenario", "late").orderBy("wu"))), "free_no": F.when(~F.col("late"), F.row_number().over(Window.partitionBy("scenario", "late").orderBy(pace, "worker")))})
    free = t.where("NOT late").select(F.col("scenario").alias("s2"), F.col("free_no").alias("n2"), F.col("worker").alias("backup"), F.col("pace").alias("pace2"))
    out = t.join(free, (F.col("scenario") == F.col("s2")) & (F.col("late_no") == F.col("n2")), "left")
    copied = F.col("deadline") + F.col("pace2") * F.col("bytes")
    return out.select("scenario", "wu", "worker", "bytes", "t", "late", "deadline", "backup", F.least("t", F.coalesce(copied, F.col("t"))).alias("end_time"))


def simulate_series(spark: SparkSession, iterations: int, loads: DataFrame, m: int, unit_cost: float, policy: str, lag: int = 1) -> DataFrame:
    """(iteration, rt): loads (iteration, worker, lambda, load) of all workers. ``dynamic`` picks the m fastest by the load seen ``lag``
    iterations ago, ``static`` the first m by name."""
    seen = F.coalesce(F.lag("load", lag).over(Window.partitionBy("worker").orderBy("iteration")), F.lit(0.0)) if policy == "dynamic" else F.lit(0.0)
    pace = F.col("lambda") * slow_down(seen) if policy == "dynamic" else F.lit(1.0)
    ranked = loads.where(F.col("iteration") <= iterations).withColumn("_seen", pace).withColumn("_r", F.row_number().over(Window.partitionBy("iteration").orderBy("_seen", "worker")))
    return ranked.where(F.col("_r") <= m).groupBy("iteration").agg(F.max(F.col("lambda") * F.lit(unit_cost) * slow_down(F.col("load"))).alias("rt"))


def speculation_conf(m: int, slack: float = 0.5, max_late: int = 1) -> dict[str, str]:
    """Settings that make the engine's own speculation follow the same rule (set before the context starts)."""
    return {"spark.speculation": "true", "spark.speculation.quantile": str((m - max_late) / m), "spark.speculation.multiplier": str(1 + slack)}


@dataclass
class Attempt:
    wu: int
    worker: str
    number: int
    path: str
    began: float
    tag: str
    future: Future | None = None


@dataclass
class Report:
    frame: DataFrame
    winners: dict[int, Attempt]
    copies: list[tuple[int, str]] = field(default_factory=list)
    failures: list[tuple[int, str]] = field(default_factory=list)


def run_units(spark: SparkSession, units: list[DataFrame], workers: list[str], slack: float = 0.5, max_late: int = 1, fault: Callable[[int, int, threading.Event], None] | None = None, name: str = "units", most_attempts: int = 4) -> Report:
    """One Spark job a unit, each under its own tag, results staged by unit and attempt.

    A unit that fails starts again at once on the fastest free worker. When all but ``max_late`` have ended and the slack
    has passed, each late unit is copied to a finisher; the first result counts and the other attempt's job is cancelled. The driver
    chooses exactly one attempt a unit, so no row is read twice. ``fault(wu, attempt, stop)`` may sleep or raise in place of a slow or lost worker.
    """
    base = new_path(spark, name)
    stop: dict[str, threading.Event] = {}
    winners: dict[int, Attempt] = {}
    finished: list[tuple[float, str]] = []
    live: dict[Future, Attempt] = {}
    tries = dict.fromkeys(range(len(units)), 0)
    report = Report(None, winners)  # type: ignore[arg-type]
    start = time.monotonic()

    def work(a: Attempt) -> None:
        if fault:
            fault(a.wu, a.number, stop[a.tag])
        if stop[a.tag].is_set():
            raise RuntimeError("cancelled")
        spark.sparkContext.addJobTag(a.tag)
        try:
            units[a.wu].write.parquet(a.path)
        finally:
            spark.sparkContext.removeJobTag(a.tag)

    with ThreadPoolExecutor(max_workers=2 * len(units) + 1) as pool:

        def launch(wu: int, worker: str) -> None:
            number = tries[wu]
            tries[wu] += 1
            a = Attempt(wu, worker, number, f"{base}/wu={wu}-{number}", time.monotonic(), f"{name}-{wu}-{number}-{id(winners)}")
            stop[a.tag] = threading.Event()
            a.future = pool.submit(work, a)
            live[a.future] = a

        def fastest(busy: set[str]) -> str:
            free = [w for _, w in sorted(finished) if w not in busy]
            return free[0] if free else workers[len(report.copies) % len(workers)]

        for wu in range(len(units)):
            launch(wu, workers[wu % len(workers)])
        quorum_at: float | None = None
        while len(winners) < len(units):
            timeout = None
            if quorum_at is not None:
                timeout = max(0.01, start + (quorum_at - start) * (1 + slack) - time.monotonic())
            copied = {wu for wu, _ in report.copies}
            waiting = [w for w in tries if w not in winners and w not in copied]
            done, _ = wait(list(live), timeout=timeout if waiting else None, return_when=FIRST_COMPLETED)
            for f in done:
                a = live.pop(f)
                if a.wu in winners:
                    continue
                if f.exception() is None:
                    winners[a.wu] = a
                    finished.append((time.monotonic() - a.began, a.worker))
                    for other in [o for o in live.values() if o.wu == a.wu]:
                        stop[other.tag].set()
                        spark.sparkContext.cancelJobsWithTag(other.tag)
                else:
                    report.failures.append((a.wu, str(f.exception())[:200]))
                    if any(o.wu == a.wu for o in live.values()):
                        continue
                    if tries[a.wu] >= most_attempts:
                        raise RuntimeError(f"unit {a.wu} failed {tries[a.wu]} times") from f.exception()
                    launch(a.wu, fastest({o.worker for o in live.values()}))
            if quorum_at is None and len(winners) >= len(units) - max_late:
                quorum_at = time.monotonic()
            if quorum_at is not None and time.monotonic() >= start + (quorum_at - start) * (1 + slack):
                busy = {o.worker for o in live.values()}
                for wu in [w for w in tries if w not in winners and w not in {c for c, _ in report.copies}]:
                    worker = fastest(busy)
                    busy.add(worker)
                    report.copies.append((wu, worker))
                    launch(wu, worker)
        for a in live.values():
            stop[a.tag].set()
            spark.sparkContext.cancelJobsWithTag(a.tag)
    report.frame = spark.read.schema(units[0].schema).parquet(*[winners[w].path for w in sorted(winners)])
    return report


class Cursor:
    """open, fetch, close over a result: lazy until opened, unordered, cancelled by its tag."""

    def __init__(self, df: DataFrame):
        self.df, self.spark = df, df.sparkSession
        self.tag = f"cursor-{id(self)}"
        self._rows: Iterator | None = None

    def open(self) -> Cursor:
        self.spark.sparkContext.addJobTag(self.tag)
        self._rows = self.df.toLocalIterator(prefetchPartitions=True)
        return self

    def fetch(self, n: int) -> list:
        if self._rows is None:
            raise RuntimeError("not open")
        out = []
        for row in self._rows:
            out.append(row)
            if len(out) == n:
                break
        return out

    def close(self) -> None:
        self._rows = None
        self.spark.sparkContext.removeJobTag(self.tag)
        self.spark.sparkContext.cancelJobsWithTag(self.tag)
