"""Cost measures: time by phase, bytes of lists and bitmaps, modelled disk time, tree and candidate counters."""

from __future__ import annotations

import os
import time
from collections.abc import Callable
from contextlib import contextmanager
from dataclasses import dataclass, field
from pathlib import Path

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

DISK_RATE = 8_000_000  # bytes a second, of the published experiments


@dataclass
class RunCost:
    phases: dict[str, float] = field(default_factory=dict)

    @contextmanager
    def phase(self, name: str):
        began = time.perf_counter()
        try:
            yield
        finally:
            self.phases[name] = self.phases.get(name, 0.0) + time.perf_counter() - began

    @property
    def wall_s(self) -> float:
        return sum(self.phases.values())

    def share(self, name: str) -> float:
        return self.phases.get(name, 0.0) / self.wall_s if self.wall_s else 0.0


def timed(run: Callable[[], DataFrame]) -> tuple[RunCost, int]:
    """Wall seconds of building and counting a frame, and its number of rows."""
    cost = RunCost()
    with cost.phase("run"):
        rows = run().count()
    return cost, rows


def event_costs(spark, log_path: str) -> DataFrame:
    """(cpu_s, gc_s, input_bytes, shuffle_bytes, spill_bytes) of all tasks in an event log."""
    m = "`Task Metrics`"
    events = spark.read.schema(
        "Event string, `Task Metrics` struct<`Executor CPU Time`: long, `JVM GC Time`: long, `Disk Bytes Spilled`: long, "
        "`Input Metrics`: struct<`Bytes Read`: long>, `Shuffle Write Metrics`: struct<`Shuffle Bytes Written`: long>>"
    ).json(log_path)
    ended = events.where("Event = 'SparkListenerTaskEnd'")
    total = lambda path, scale=1: F.coalesce(F.sum(F.expr(f"{m}.{path}")), F.lit(0)) / scale
    return ended.agg(
        total("`Executor CPU Time`", 1e9).alias("cpu_s"), total("`JVM GC Time`", 1e3).alias("gc_s"), total("`Input Metrics`.`Bytes Read`").alias("input_bytes"),
        total("`Shuffle Write Metrics`.`Shuffle Bytes Written`").alias("shuffle_bytes"), total("`Disk Bytes Spilled`").alias("spill_bytes"),
    )


def modelled_io_seconds(bytes_: int, scans: int = 1, rate: int = DISK_RATE) -> float:
    return bytes_ * scans / rate


def cpu_seconds() -> float:
    """User and system seconds of this process and of all below it: the JVM and Python workers of a local master."""
    parent, ticks = {}, {}
    for p in Path("/proc").glob("[0-9]*"):
        try:
            fields = (p / "stat").read_text().rpartition(")")[2].split()
        except OSError:
            continue
        parent[int(p.name)], ticks[int(p.name)] = int(fields[1]), sum(map(int, fields[11:13]))
    mine, found = {os.getpid()}, {os.getpid()}
    while found:
        found = {p for p, up in parent.items() if up in mine} - mine
        mine |= found
    return sum(ticks.get(p, 0) for p in mine) / os.sysconf("SC_CLK_TCK")


def list_bytes(members: DataFrame, itemset: str = "itemset") -> DataFrame:
    """Bytes of sparse tid-lists: 16 for each entry (tid and count)."""
    return members.agg((F.count("*") * 16).cast("long").alias("list_bytes"))


def bitmap_bytes(members: DataFrame, tids: int) -> DataFrame:
    """Bytes of fixed-size bitmaps, one for each itemset, and one array of counts."""
    return members.agg((F.count_distinct("itemset") * ((tids + 7) // 8) + 8 * tids).cast("long").alias("bitmap_bytes"))


def speedup(ours: RunCost, baseline: RunCost) -> float:
    return baseline.wall_s / ours.wall_s if ours.wall_s else float("inf")


def sweep(runs: dict[object, Callable[[], DataFrame]]) -> list[dict]:
    out = []
    for value, run in runs.items():
        cost, rows = timed(run)
        out.append({"value": value, "seconds": round(cost.wall_s, 3), "rows": rows})
    return out


def exactness(ours: DataFrame, other: DataFrame) -> DataFrame:
    """(only_ours, only_other): rows of either result that the other lacks; both 0 for exact methods."""
    a, b = ours.exceptAll(other), other.exceptAll(ours)
    return a.select(F.lit(1).alias("a"), F.lit(0).alias("b")).unionByName(b.select(F.lit(0).alias("a"), F.lit(1).alias("b"))).agg(
        F.coalesce(F.sum("a"), F.lit(0)).cast("long").alias("only_ours"), F.coalesce(F.sum("b"), F.lit(0)).cast("long").alias("only_other")
    )


def planted_recall(truth: DataFrame, found: DataFrame) -> float:
    """Share of planted itemsets (itemset) that were found."""
    n = truth.count()
    return truth.join(found.select("itemset"), "itemset", "left_semi").count() / n if n else 1.0
