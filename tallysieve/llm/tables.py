"""Reading the given tables, also from stores that only Spark opens, and what is kept on the way to a result."""

from __future__ import annotations

import gc
import os
import tempfile
import uuid

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession, purpose: str) -> str:
    """A new folder in the one the cluster names for checkpoints. Where none is named, a temporary
    one if all runs in this process (tests); on a cluster that is an error, since no executor
    would see what another has written."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        if held.isDefined():
            root = held.get()
        elif spark.sparkContext.master.split("[")[0] == "local":
            root = tempfile.mkdtemp(prefix="tallysieve-")
        else:
            raise RuntimeError("name a folder that the driver and all executors share in spark.checkpoint.dir")
    return f"{root.rstrip('/')}/{purpose}-{uuid.uuid4().hex}"


def public_vocabulary(name: str) -> str:
    """Place of a public vocabulary file; a parameter of the operators, used by their queries."""
    from tallysieve import _tokenizer_assets

    return os.fspath(_tokenizer_assets.path(name))


def delete(spark: SparkSession, path: str) -> None:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def few(df: DataFrame) -> DataFrame:
    """Fewer, larger partitions for a table that is much smaller than what it was made of: one for
    each of the cluster's cores, or a thirty-second part of the shuffle partitions if that is more."""
    spark = df.sparkSession
    return df.coalesce(max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")) // 32))


class Scratch:
    """What an operator keeps while it works, so that it can be given back.

    ``held`` frames lie on the executors' disks; what a lost executor held is made again from
    its source. ``written`` ones are Parquet in the shared folder: their lineage ends there, and
    so does their plan, which that of a held frame does not: hold only what comes straight from
    tables and written frames, and write in loops.
    A result that is still to be read may need some of them, so the caller closes the scratch
    (the pipeline does after each stage); without a caller's scratch they last as long as the
    session and the shared folder.
    """

    def __init__(self, spark: SparkSession):
        self.spark = spark
        self.frames: list[DataFrame] = []
        self.folders: dict[int, tuple[DataFrame, str]] = {}

    def held(self, df: DataFrame) -> DataFrame:
        self.frames.append(df.persist(StorageLevel.DISK_ONLY))
        return df

    def written(self, df: DataFrame, purpose: str) -> DataFrame:
        path = shared_folder(self.spark, purpose)
        df.write.parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        self.folders[id(out)] = (out, path)
        return out

    def drop(self, *done: DataFrame) -> None:
        """Give these back, and with them the exchanges that no frame needs any more: executors keep
        an exchange's files until the driver has collected the plan that it belongs to as garbage."""
        for df in done:
            if id(df) in self.folders:
                delete(self.spark, self.folders.pop(id(df))[1])
            elif any(df is x for x in self.frames):
                df.unpersist()
                self.frames = [x for x in self.frames if x is not df]
        gc.collect()
        self.spark._jvm.System.gc()

    def close(self) -> None:
        self.drop(*self.frames, *[df for df, _ in self.folders.values()])


def kept(df: DataFrame, purpose: str) -> DataFrame:
    """Write a frame to the shared folder and read it back: its lineage ends there."""
    return Scratch(df.sparkSession).written(df, purpose)
