"""Writing relations and rule sets and reading them back."""

from __future__ import annotations

import gc
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared(spark: SparkSession) -> str:
    """The folder that driver and executors share, from spark.checkpoint.dir. Only on one machine is one set here, where the session has none."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir is not set; it must name a folder that driver and executors share")
        found = "file:///tmp/pdq-shared"
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def scratch(spark: SparkSession) -> str:
    """A new folder under the shared one."""
    return f"{shared(spark)}/pdq-{uuid.uuid4().hex}"


def discard(spark: SparkSession, paths: list[str]) -> None:
    """Frees folders of scratch() that nothing reads any more, and what their writing shuffled, which goes once the driver's memory is collected."""
    sc = spark.sparkContext
    for path in paths:
        at = sc._jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(sc._jsc.hadoopConfiguration()).delete(at, True)
    swept(spark)


def swept(spark: SparkSession) -> None:
    """Frees the shuffles of frames that nothing holds any more; else they stay until the driver's memory happens to be collected."""
    gc.collect()  # frames lie in cycles with their methods
    spark.sparkContext._jvm.System.gc()


#: Options by which values come back as they were: blanks at their ends, quotes, line ends and empty text too, which isn't NULL.
AS_WRITTEN = {"csv": {"header": "true", "nullValue": "\x01", "multiLine": "true", "escape": '"', "ignoreLeadingWhiteSpace": "false", "ignoreTrailingWhiteSpace": "false"}, "xml": {"rowTag": "row"}}


def round_trip(df: DataFrame, fmt: str) -> DataFrame:
    spark, path, options = df.sparkSession, scratch(df.sparkSession), AS_WRITTEN.get(fmt, {})
    df.write.format(fmt).options(**options).save(path)
    return spark.read.format(fmt).options(**options).schema(df.schema).load(path)


def partitioned(df: DataFrame, columns: list[str]) -> DataFrame:
    """Written by partition values, so that readers prune; the rows of a value may lie in several files, so no value has a task of its own."""
    path = scratch(df.sparkSession)
    df.write.partitionBy(*columns).parquet(path)
    return df.sparkSession.read.parquet(path)
