"""What to keep and what to drop: insertion in two phases, cost-to-benefit eviction, leases, mark and sweep."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


@dataclass(frozen=True)
class InsertPolicy:
    """Finals are always kept.  Others must be asked for often enough before the run, and be worth their space after it.

    mode: adaptive (both phases, eased by free space), finals, all."""

    mode: str = "adaptive"
    theta_lookups: float = 2.0
    theta_benefit: float = 1e-3  # machine milliseconds saved a byte
    read_bytes_ms: float = 200_000.0  # bytes read in a millisecond
    phase1: bool = True
    phase2: bool = True

    def thresholds(self, free_fraction: float) -> tuple[float, float]:
        """Lookups and benefit to ask for: both fall to nothing as space is free."""
        tight = min(1.0, max(0.0, 1.0 - free_fraction))
        return self.theta_lookups * tight, self.theta_benefit * tight

    def should_place(self, lookups: int, free_fraction: float) -> bool:
        if self.mode != "adaptive":
            return self.mode == "all"
        return not self.phase1 or lookups > self.thresholds(free_fraction)[0]

    @staticmethod
    def benefit(machine_ms: float, size_bytes: int) -> float:
        return machine_ms / max(1, size_bytes)

    def should_keep(self, machine_ms: float, size_bytes: int, free_fraction: float) -> bool:
        if self.mode != "adaptive" or not self.phase2:
            return True
        # with space to spare whatever saves machine time stays: it must take longer to make than to read
        return machine_ms > size_bytes / self.read_bytes_ms and self.benefit(machine_ms, size_bytes) >= self.thresholds(free_fraction)[1]


def cb_ratio(entries: DataFrame) -> DataFrame:
    """entries (fp, size, idle_s, uses, machine_s, ...) with ratio: space times idleness over uses times machine time; what
    was never used or cost nothing has an infinite one."""
    worth = F.col("uses").cast("double") * F.col("machine_s").cast("double")
    return entries.withColumn("ratio", F.when(worth > 0, F.col("size").cast("double") * F.col("idle_s").cast("double") / worth).otherwise(F.lit(float("inf"))))


RANKS = {
    "cost_benefit": lambda: [F.desc("ratio"), F.asc("fp")],
    "lru": lambda: [F.desc("idle_s"), F.asc("fp")],
    "lfu": lambda: [F.asc("uses"), F.asc("fp")],
    "size": lambda: [F.desc("size"), F.asc("fp")],
}


def evict_until(entries: DataFrame, need: float, policy: str = "cost_benefit") -> DataFrame:
    """Entries to drop, worst first, until their sizes reach `need`; leased ones stay.

    A running sum over all entries without a window in one task: entries are sorted by range, each range's total is
    summed first, and a small table of totals gives each range its start."""
    order = RANKS[policy]()
    free = cb_ratio(entries.where("not leased"))
    ranged = free.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_p", F.spark_partition_id()).withColumn("_k", F.monotonically_increasing_id())
    w = Window.partitionBy("_p").orderBy("_k")
    ranged = ranged.withColumn("_run", F.sum("size").over(w))
    totals = ranged.groupBy("_p").agg(F.sum("size").alias("_t"))
    # a row for each range
    starts = totals.alias("x").join(totals.alias("y"), F.col("y._p") < F.col("x._p"), "left").groupBy("x._p").agg(F.coalesce(F.sum("y._t"), F.lit(0)).alias("_s"))
    return ranged.join(F.broadcast(starts), "_p").where(F.col("_s") + F.col("_run") - F.col("size") < need).drop("_p", "_k", "_run", "_s")


def garbage(datasets: DataFrame, entries: DataFrame, now: float) -> DataFrame:
    """Datasets that are neither leased nor referenced: two anti joins."""
    leased = datasets.where(F.col("lease_until") > now).select("dataset_id")
    return datasets.join(leased, "dataset_id", "left_anti").join(entries.select("dataset_id"), "dataset_id", "left_anti")
