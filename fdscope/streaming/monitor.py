"""Dependencies over streams: fixed dependencies watched per key, windowed checks under a watermark, and incremental refutation of a found set.

On insert-only input dependencies can only die. `IncrementalCover` keeps the minimal set valid for everything seen: each micro-batch is appended to a
history table, and only while some dependency is violated there are its replacements induced and validated on the history.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.query import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from fdscope.discover.result import FDResult, Metrics
from fdscope.operators.fdtree import FDTree
from fdscope.operators.induction import sort_non_fds, synergized
from fdscope.plans import validate
from fdscope.plans.relation import encode


def file_stream(spark: SparkSession, path: str, schema, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def timed(stream: DataFrame, time: str, late: str) -> DataFrame:
    """The stream with a watermark; times without a zone are taken as UTC."""
    return stream.withColumn(time, F.col(time).cast("timestamp")).withWatermark(time, late)


def windowed_violations(stream: DataFrame, time: str, lhs: Sequence[str], rhs: str, width: str = "1 hour", slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    """Classes that hold two values of rhs within one window; rows later than the watermark are left out."""
    window = F.window(time, width, slide) if slide else F.window(time, width)
    per = timed(stream, time, late).groupBy(window.alias("w"), *lhs).agg(F.min(rhs).alias("least"), F.max(rhs).alias("greatest"), F.count(F.lit(1)).alias("n"))
    return per.where("least <> greatest").select(F.col("w.start").alias("start"), *lhs, "least", "greatest", "n")


def session_violations(stream: DataFrame, time: str, key: str, lhs: Sequence[str], rhs: str, gap: str = "5 minutes", late: str = "10 minutes") -> DataFrame:
    per = timed(stream, time, late).groupBy(F.session_window(time, gap).alias("w"), key, *lhs).agg(F.min(rhs).alias("least"), F.max(rhs).alias("greatest"))
    return per.where("least <> greatest").select(F.col("w.start").alias("start"), key, *lhs, "least", "greatest")


def distinct_rows(stream: DataFrame, time: str, columns: Sequence[str], late: str = "10 minutes") -> DataFrame:
    """Set semantics on a stream, within the watermark."""
    return timed(stream, time, late).dropDuplicatesWithinWatermark(list(columns))


def conflicts(stream: DataFrame, lhs: str, rhs: str, ttl_ms: int | None = None) -> DataFrame:
    """lhs, kept, came: a row for every value that contradicts the first one of its left side.

    ttl_ms: the state of a left side ends after so long without news. Spark then runs batches for ever to watch the clock, so leave it None to drain what is there.
    """

    def run(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        first = state.get[0] if state.exists else None
        bad = []
        for frame in frames:
            for value in frame[rhs]:
                if first is None:
                    first = str(value)
                elif str(value) != first:
                    bad.append(str(value))
        state.update((first,))
        if ttl_ms is not None:
            state.setTimeoutDuration(ttl_ms)
        if bad:
            yield pd.DataFrame({lhs: [key[0]] * len(bad), "kept": first, "came": bad})

    kind = dict(stream.dtypes)[lhs]
    return stream.select(lhs, rhs).groupBy(lhs).applyInPandasWithState(run, f"{lhs} {kind}, kept string, came string", "first string", "append", GroupStateTimeout.NoTimeout if ttl_ms is None else GroupStateTimeout.ProcessingTimeTimeout)


class IncrementalCover:
    """The minimal dependencies of all rows seen so far, kept up by foreachBatch."""

    def __init__(self, spark: SparkSession, columns: Sequence[str], history: str):
        self.spark, self.columns, self.history = spark, list(columns), history
        self.tree = FDTree(len(self.columns))
        self.tree.add(0, (1 << len(self.columns)) - 1)
        self.batches = self.refuted = 0

    def absorb(self, batch: DataFrame, _: int = 0) -> None:
        batch.select(*self.columns).write.mode("append").parquet(self.history)
        self.batches += 1
        rel = encode(self.spark.read.parquet(self.history))
        if rel.n_rows < 2:
            return
        full = (1 << rel.n) - 1
        level = 0
        while level <= self.tree.depth():
            nodes = [n for n in self.tree.nodes_at(level) if n.rhs]
            verdicts = ([validate.root(rel)] if level == 0 else validate.candidates(rel, [(n.path, n.rhs) for n in nodes])) if nodes else []
            masks = {z for v in verdicts for z in v.witnesses}
            for z in sort_non_fds(masks):
                self.refuted += synergized(self.tree, z, full & ~z)
            level += 1

    def result(self) -> FDResult:
        return FDResult.of(self.columns, self.tree.fds(), "incremental", Metrics())

    def start(self, stream: DataFrame, checkpoint: str) -> StreamingQuery:
        return stream.writeStream.foreachBatch(self.absorb).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
