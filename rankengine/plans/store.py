"""Written intermediate tables in the folder that driver and executors share."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """`spark.checkpoint.dir` of the session; only a single-machine session may do without it."""
    found = spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    if not getattr(shared_dir, "own", None):
        shared_dir.own = tempfile.mkdtemp(prefix="rankengine_")
        atexit.register(shutil.rmtree, shared_dir.own, ignore_errors=True)
    return shared_dir.own


def written(df: DataFrame, tag: str) -> DataFrame:
    """`df` as Parquet in the shared folder, read back: computed once, and lost executors don't matter."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/rankengine/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)
