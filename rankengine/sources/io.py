"""Tables, files with a declared schema, file streams, and stored summaries."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType


def table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def column(df: DataFrame, name: str, domain=None) -> DataFrame:
    """One column, or its code; the scan reads nothing else."""
    return df.select(name) if domain is None else domain.checked(df, name).select("item")


def read(spark: SparkSession, fmt: str, path: str, schema: StructType | str, **options) -> DataFrame:
    """csv, json, orc, parquet or text with a declared schema: no inference scan."""
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def stream(spark: SparkSession, folder: str, name: str, schema: StructType | str, max_files: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("pathGlobFilter", f"{name}.parquet").option("maxFilesPerTrigger", max_files).parquet(folder)


def save(summary: DataFrame, path: str, mode: str = "errorifexists") -> None:
    summary.write.mode(mode).parquet(path)


def load(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def file_order(df: DataFrame) -> DataFrame:
    """Adds `arrival`, the row's position in its parquet file."""
    return df.withColumn("arrival", F.col("_metadata.row_index"))


def ticking(spark: SparkSession, rows_per_second: int = 1000) -> DataFrame:
    """A stream (timestamp, value) that counts upwards, for trials without files."""
    return spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()


def run_available(frame: DataFrame, mode: str = "append", folder: str | None = None) -> DataFrame:
    """All input that a stream has now, through a memory table; for results as bounded as the stream's state."""
    import uuid

    name = f"rankengine_{uuid.uuid4().hex}"
    writer = frame.writeStream.outputMode(mode).format("memory").queryName(name).trigger(availableNow=True)
    (writer.option("checkpointLocation", folder) if folder else writer).start().awaitTermination()
    return frame.sparkSession.table(name)
