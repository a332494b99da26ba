"""Sources and sinks: tables of a directory, CSV and JSON with explicit schemas, a stream of files, results."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir, which all machines share. Where that is unset, a temporary one, but only if driver and executors are one machine; else an error."""
    if found := spark.conf.get("spark.checkpoint.dir", None):
        return found
    if not spark.sparkContext.master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that all machines share")
    return os.path.join(tempfile.gettempdir(), "tilefathom-work")


def work_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}"


def read_text(spark: SparkSession, path: str, schema: StructType | str, kind: str = "csv") -> DataFrame:
    """CSV (with a header) or JSON lines; the schema is never inferred."""
    reader = spark.read.schema(schema)
    return reader.option("header", True).option("mode", "FAILFAST").csv(path) if kind == "csv" else reader.option("mode", "FAILFAST").json(path)


def write_text(df: DataFrame, path: str, kind: str = "csv") -> str:
    writer = df.write.mode("overwrite")
    writer.option("header", True).csv(path) if kind == "csv" else writer.json(path)
    return path


def stream_files(spark: SparkSession, path: str, schema: StructType, files_a_batch: int = 1) -> DataFrame:
    """A stream of the Parquet files of a folder, or of one file of a folder when path names it."""
    folder, name = (path, None) if not path.endswith(".parquet") else path.rsplit("/", 1)
    reader = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_a_batch)
    if name:
        reader = reader.option("pathGlobFilter", name)
    return reader.parquet(folder)
