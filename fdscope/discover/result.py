"""What a discovery returns."""

from __future__ import annotations

import threading
import time
import uuid
from collections.abc import Iterable, Iterator
from contextlib import contextmanager
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from fdscope.functions.attrset import bits, names_of

FD_SCHEMA = "lhs string, rhs string, lhs_size bigint"
TRACE_SCHEMA = "level int, total bigint, valid bigint, efficiency double, reusable bigint, remaining bigint, inefficiency double, ratio double, refined boolean"


class OutOfTime(Exception):
    pass


@dataclass
class Metrics:
    started: float = field(default_factory=time.perf_counter)
    limit: float | None = None
    seconds: float = 0.0
    phases: dict[str, float] = field(default_factory=dict)
    counters: dict[str, int] = field(default_factory=dict)
    trace: list[tuple] = field(default_factory=list)
    memory: int = 0  # most bytes of persisted partitions at a time

    def count(self, name: str, by: int = 1) -> None:
        self.counters[name] = self.counters.get(name, 0) + by

    def phase(self, name: str, since: float) -> None:
        self.phases[name] = self.phases.get(name, 0.0) + time.perf_counter() - since

    def check(self) -> None:
        if self.limit is not None and time.perf_counter() - self.started > self.limit:
            raise OutOfTime

    @contextmanager
    def limited(self, spark: SparkSession) -> Iterator[None]:
        """Jobs inside are cancelled when the time is over, and OutOfTime is raised."""
        if self.limit is None:
            yield
            return
        context, group = spark.sparkContext, f"limited-{uuid.uuid4().hex}"
        timer = threading.Timer(max(0.0, self.limit - (time.perf_counter() - self.started)), lambda: context.cancelJobGroup(group))
        context.setJobGroup(group, "dependency discovery under a time limit", interruptOnCancel=False)
        timer.start()
        try:
            self.check()
            yield
        except OutOfTime:
            raise
        except Exception as e:
            if time.perf_counter() - self.started > self.limit:  # a cancelled job fails
                raise OutOfTime from e
            raise
        finally:
            timer.cancel()
            for key in ("spark.jobGroup.id", "spark.job.description", "spark.job.interruptOnCancel"):
                context.setLocalProperty(key, None)

    def stop(self) -> None:
        self.seconds = time.perf_counter() - self.started


@dataclass
class FDResult:
    """fds: minimal dependencies as (left mask, one right attribute); complete: False if a limit of time or left-side size cut the search."""

    names: list[str]
    fds: list[tuple[int, int]]
    algorithm: str
    metrics: Metrics
    complete: bool = True

    @classmethod
    def of(cls, names: list[str], grouped: Iterable[tuple[int, int]], algorithm: str, metrics: Metrics, complete: bool = True, max_lhs: int | None = None) -> FDResult:
        singles = sorted({(lhs, b) for lhs, rhs in grouped for b in bits(rhs & ~lhs) if max_lhs is None or lhs.bit_count() <= max_lhs}, key=lambda f: (f[0].bit_count(), f[0], f[1]))
        metrics.stop()
        return cls(names, singles, algorithm, metrics, complete)

    @classmethod
    def validated(cls, names: list[str], grouped: Iterable[tuple[int, int]], algorithm: str, metrics: Metrics, level: int, complete: bool) -> FDResult:
        """Of a tree's labels those up to the last validated level; further ones are candidates that a limit has left open."""
        grouped = list(grouped)
        closed = [f for f in grouped if f[0].bit_count() <= level]
        return cls.of(names, closed, algorithm, metrics, complete and len(closed) == len(grouped))

    def left_reduced(self) -> list[tuple[int, int]]:
        """The left-reduced cover with single right sides, as (left mask, right mask)."""
        return [(lhs, 1 << b) for lhs, b in self.fds]

    def to_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(names_of(lhs, self.names), self.names[b], lhs.bit_count()) for lhs, b in self.fds], FD_SCHEMA)

    def trace_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.metrics.trace, TRACE_SCHEMA)
