"""What the corpus operators share: sessions, shared folders, sizes and the dealing of documents into chunks."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from pdq.packaging import ship
from pdq.sources.storage import shared as shared_dir

#: Text bytes of a chunk of documents, the unit that one Python call holds in memory.
CHUNK_BYTES = 8 << 20


def prepare(spark: SparkSession) -> None:
    """Sends the package to the executors, and bounds what one Arrow batch holds; both settings may change in a running session."""
    ship(spark)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "1000")
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(32 << 20))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def written(df: DataFrame, what: str) -> DataFrame:
    """Writes df to a table of its own in the shared folder and reads it again; cuts the lineage and survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/pdq-{what}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def text_bytes(docs: DataFrame, column: str = "text") -> int:
    """UTF-8 bytes of a whole text column."""
    return docs.agg(F.sum(F.octet_length(column)).alias("b")).first()["b"] or 0


def chunk_count(total: int, spark: SparkSession, size: int = CHUNK_BYTES) -> int:
    return max(-(-total // size), 2 * spark.sparkContext.defaultParallelism)


def chunk_of(n: int, *columns: str) -> Column:
    """A chunk by the contents of a row, so that a task that runs again gets the same rows."""
    return F.pmod(F.xxhash64(*columns), F.lit(n)).cast("int")


def struct(columns: list[tuple[str, str]]) -> T.StructType:
    """A schema from pairs of name and SQL type."""
    return T.StructType([T.StructField(n, T.DataType.fromDDL(t)) for n, t in columns])
