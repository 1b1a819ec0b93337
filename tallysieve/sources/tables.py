"""Tables, key sets and streams that the workloads read, and where they may write."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tallysieve.functions.keys import packed_pair, text_key


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def key_list(spark: SparkSession, path: str, kind: str, column: str = "key") -> DataFrame:
    """Keys from a CSV (one column, no header) or JSON file."""
    if kind == "csv":
        return spark.read.schema(f"{column} bigint").csv(path)
    return spark.read.schema(f"{column} bigint").json(path)


def file_stream(spark: SparkSession, path: str, like: DataFrame, files_at_once: int = 1) -> DataFrame:
    return spark.readStream.schema(like.schema).option("maxFilesPerTrigger", files_at_once).parquet(path)


def rate_stream(spark: SparkSession, rows_a_second: int) -> DataFrame:
    return spark.readStream.format("rate").option("rowsPerSecond", rows_a_second).load()


def shared_folder(spark: SparkSession, purpose: str) -> str:
    """A new folder in the one the cluster names for checkpoints. Where none is named, a temporary
    one if all runs in this process; on a cluster that is an error."""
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


def forget(spark: SparkSession, path: str) -> None:
    """Delete a folder that is no longer of use."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


#: Key sets by name: a frame with one column, key.
def key_set(spark: SparkSession, sf_dir: str, name: str, times: int = 1) -> DataFrame:
    """consecutive orders, events, customers, parts; repeats; pairs; floats; words; random (digests of orders); enlarged."""
    read = lambda t: table(spark, sf_dir, t)
    if name == "pairs":
        return read("lineitem").select(packed_pair(F.col("l_partkey"), F.col("l_suppkey")).alias("key")).distinct()
    if name == "floats":
        value = F.explode("embedding").alias("v")
        return read("embeddings").select(value).select((F.floor(F.col("v").cast("double") * float(1 << 40)).cast("bigint") + F.lit(1 << 50)).alias("key")).distinct()
    if name == "words":
        words = F.explode(F.split(F.lower("text"), r"\s+")).alias("w")
        return read("documents").select(words).where("w != ''").select(text_key(F.col("w")).alias("key")).distinct()
    if name == "random":
        return read("orders").select(text_key(F.col("o_orderkey").cast("string")).alias("key"))
    if name == "enlarged":
        orders = read("orders").select(F.col("o_orderkey").alias("k"))
        n = orders.count()  # from the files' footers
        return orders.select(F.explode(F.sequence(F.lit(0), F.lit(times - 1))).alias("j"), "k").select((F.col("k") + F.col("j").cast("bigint") * F.lit(n)).alias("key"))
    source = {"orders": ("orders", "o_orderkey"), "events": ("events", "event_id"), "customers": ("customer", "c_custkey"), "parts": ("part", "p_partkey"), "repeats": ("lineitem", "l_orderkey"), "visitors": ("events", "user_id")}[name]
    return read(source[0]).select(F.col(source[1]).cast("bigint").alias("key"))
