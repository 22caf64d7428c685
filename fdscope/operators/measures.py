"""Cost measures of runs and comparisons between them."""

from __future__ import annotations

import resource

from pyspark.sql import SparkSession

from fdscope.discover.result import FDResult


def pir(seconds_old: float, seconds_new: float) -> float:
    """Performance increase: the share of the old run's time that the new one saves; negative if it is slower."""
    return (seconds_old - seconds_new) / seconds_old if seconds_old else 0.0


def mir(memory_new: float, memory_old: float) -> float:
    """Memory increase: the share of the new run's memory that comes on top of the old one's."""
    return (memory_new - memory_old) / memory_new if memory_new else 0.0


def speed_up(seconds_old: float, seconds_new: float) -> float:
    return seconds_old / seconds_new if seconds_new else float("inf")


def sampling_yield(fresh: int, pairs: int) -> float:
    """New non-FDs per pair compared."""
    return fresh / pairs if pairs else 0.0


def persisted_bytes(spark: SparkSession) -> int:
    """Bytes of persisted partitions, in memory and on disk, over all executors."""
    infos = spark.sparkContext._jsc.sc().getRDDStorageInfo()
    return sum(i.memSize() + i.diskSize() for i in infos)


def driver_mb() -> float:
    return resource.getrusage(resource.RUSAGE_SELF).ru_maxrss / 1024


def precision_recall(found: set, truth: set) -> tuple[float, float]:
    """1 and 1 for every exact algorithm."""
    both = len(found & truth)
    return both / len(found) if found else 1.0, both / len(truth) if truth else 1.0


def cost_rows(name: str, result: FDResult) -> list[tuple[str, str, int]]:
    counters = result.metrics.counters
    kinds = ("pairs_compared", "non_fds", "useless_non_fds", "validated", "invalidated", "partitions_built", "shuffles_avoided", "tree_labels", "switches")
    return [(name, k, counters.get(k, 0)) for k in kinds] + [(name, "fds", len(result.fds))]
