"""Tables, scratch tables in the shared folder, and sinks."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession, name: str) -> str:
    """A new path below spark.checkpoint.dir, or, in local mode alone, below a temporary folder where the session names none."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        found = spark.sparkContext._jsc.sc().getCheckpointDir()
        base = found.get() if found.isDefined() else None
    if not base:
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        base = tempfile.mkdtemp(prefix="lanemine-")
        spark.sparkContext.setCheckpointDir(base)
    return f"{base.rstrip('/')}/lanemine-{spark.sparkContext.applicationId}/{name}-{uuid.uuid4().hex}"


def drop_scratch(spark: SparkSession) -> None:
    """Deletes every scratch table of this application; results that still read them must be written before."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext._jsc.sc().getCheckpointDir().get()
    at = spark._jvm.org.apache.hadoop.fs.Path(f"{base.rstrip('/')}/lanemine-{spark.sparkContext.applicationId}")
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


def settled(df: DataFrame) -> DataFrame:
    """``df`` written once and read back, so that later plans start from files: iteration never replays its lineage."""
    path = shared_dir(df.sparkSession, "settled")
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def write_daily(edges: DataFrame, path: str, by: str = "day") -> None:
    """Parquet partitioned by day (or label), so that a period reads only its folders."""
    edges.repartition(by).write.mode("overwrite").partitionBy(by).parquet(path)


def write_bucketed(edges: DataFrame, name: str, buckets: int = 64, by: str = "src") -> None:
    """A table bucketed by source vertex, in a new shared folder: growth joins on it need no shuffle of that side."""
    edges.write.mode("overwrite").option("path", shared_dir(edges.sparkSession, name)).bucketBy(buckets, by).sortBy(by).saveAsTable(name)


def timed_sink(df: DataFrame) -> None:
    """Runs the whole plan and keeps nothing."""
    df.write.format("noop").mode("overwrite").save()
