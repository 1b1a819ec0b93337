"""Sketches over streams. They depend on the set of keys alone, so order and repeats do not matter."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from tallysieve.functions.seeds import HashSpec
from tallysieve.operators.samples import hashed, threshold_sample
from tallysieve.operators.sketches import merge_sketch_table, sketch_table


def run_available(stream: DataFrame, checkpoint: str, each_batch) -> None:
    """Process what is there, then stop."""
    stream.writeStream.foreachBatch(each_batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


class SketchTable:
    """Sketches of the batches of a stream in one folder; a batch that is run again replaces itself."""

    def __init__(self, spark: SparkSession, folder: str, groups: list[str], k: int):
        self.spark, self.folder, self.groups, self.k = spark, folder, groups, k

    def put(self, sketches: DataFrame, batch: int) -> None:
        sketches.write.mode("overwrite").parquet(f"{self.folder}/batch={batch}")

    def merged(self) -> DataFrame:
        """(groups, hs); sketches of different functions in the folder are refused."""
        return merge_sketch_table(self.spark.read.parquet(self.folder), self.groups).select(*self.groups, "sketch.hs")


def bottom_k_by_batches(stream: DataFrame, groups: list[str], key: str, k: int, spec: HashSpec, table: SketchTable, checkpoint: str) -> None:
    run_available(stream, checkpoint, lambda batch, number: table.put(sketch_table(batch, groups, key, k, spec), number))


def bottom_k_with_state(stream: DataFrame, group: str, key: str, k: int, spec: HashSpec) -> DataFrame:
    """(group, hs) updated with each batch; the state of a group is its list of at most k values."""

    def fold(name: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        held = np.array(state.get[0] if state.exists else [], np.int64)
        for frame in frames:
            held = np.unique(np.concatenate([held, frame["h"].to_numpy(np.int64)]))[:k]
        state.update((held.tolist(),))
        yield pd.DataFrame({group: [name[0]], "hs": [held.tolist()]})

    rows = hashed(stream, key, spec).select(group, "h")
    return rows.groupBy(group).applyInPandasWithState(fold, f"{group} string, hs array<bigint>", "hs array<bigint>", "update", GroupStateTimeout.NoTimeout)


def timed(stream: DataFrame, time: str, late: str) -> DataFrame:
    """The stream with a watermark; a time without a zone is one of the session's zone."""
    return stream.withColumn(time, F.col(time).cast("timestamp")).withWatermark(time, late)


def windowed_distinct(stream: DataFrame, time: str, key: str, p: float, spec: HashSpec, width: str, late: str, slide: str | None = None) -> DataFrame:
    """Distinct keys of each window, estimated from the threshold sample, whose keys are counted exactly; rows later than the watermark are dropped."""
    sample = threshold_sample(timed(stream, time, late), key, p, spec)
    span = F.window(time, width, slide) if slide else F.window(time, width)
    return sample.groupBy(span.alias("window")).agg(F.size(F.collect_set("h")).cast("bigint").alias("stored")).withColumn("estimate", F.col("stored") / F.lit(p))


def sampled_sessions(stream: DataFrame, time: str, key: str, p: float, spec: HashSpec, gap: str, late: str) -> DataFrame:
    """Sessions of the sampled keys only."""
    sample = threshold_sample(timed(stream, time, late), key, p, spec)
    return sample.groupBy(F.session_window(time, gap).alias("session"), key).agg(F.count("*").alias("rows"))


def first_seen(stream: DataFrame, time: str, key: str, p: float, spec: HashSpec, late: str) -> DataFrame:
    """One row for each sampled key within the watermark."""
    return threshold_sample(timed(stream, time, late), key, p, spec).dropDuplicatesWithinWatermark(["h"])
