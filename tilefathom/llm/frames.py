"""Shared plumbing of the operators: tables in the folder that all machines share, schemas, id filters of fixed size."""

from __future__ import annotations

import os
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from . import caches


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session. Where that is unset, a temporary folder, but only if driver and executors are one machine; else an error."""
    if found := spark.conf.get("spark.checkpoint.dir", None):
        return found
    if not spark.sparkContext.master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that all machines share")
    return os.path.join(tempfile.gettempdir(), "tilefathom-shared")


def stash(df: DataFrame, name: str) -> DataFrame:
    """Write df to the shared folder and read it again: cuts the lineage, and a lost executor loses nothing."""
    path = f"{shared_dir(df.sparkSession).rstrip('/')}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def partitions_for(spark: SparkSession, size: int = 0, size_each: int = 1) -> int:
    """The session's shuffle partitions, or more if so much (rows, bytes) needs more."""
    return max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-size // size_each))


def text_bytes(docs: DataFrame) -> int:
    """UTF-8 bytes of the texts of docs, by one pass over that column."""
    return docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0


def map_arrow(df: DataFrame, fn: Callable[[pa.RecordBatch], Iterator[pa.RecordBatch]], schema: str | StructType, owner: str | None = None) -> DataFrame:
    """mapInArrow with a function of one batch; empty batches are passed over. owner: whose caches stay in the worker."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        caches.keep_only(owner)
        for batch in batches:
            if batch.num_rows:
                yield from fn(batch)
        caches.trim()

    return df.mapInArrow(run, schema)


FILTER_BITS = 1 << 23


def maybe_among(df: DataFrame, ids: DataFrame, key: str = "doc_id", split: bool = False):
    """Rows of df whose key may be among ids (one column of that name): all that are, and few others. split: also the rest of df.

    A bit map of FILTER_BITS is broadcast as at most FILTER_BITS / 64 rows, a bound that doesn't depend on the data. With far more
    ids than bits it lets all rows through, which costs a shuffle of them and changes no result: an exact join must follow.
    """
    place = F.pmod(F.xxhash64(key), F.lit(FILTER_BITS))
    bits = ids.select(place.alias("__p")).groupBy(F.shiftright("__p", 6).alias("__slot")).agg(F.bit_or(F.expr("shiftleft(1L, cast(__p & 63 as int))")).alias("__bits"))
    joined = df.withColumn("__p", place).join(F.broadcast(bits), F.shiftright("__p", 6) == F.col("__slot"), "left" if split else "inner")
    hit = F.expr("coalesce(shiftright(__bits, cast(__p & 63 as int)) & 1L, 0L) = 1")
    found = joined.filter(hit).select(*df.columns)
    return (found, joined.filter(~hit).select(*df.columns)) if split else found


#: from so many rows of one key on, a lookup deals them over HOT_TASKS tasks
HOT_ROWS = 1000
HOT_TASKS = 64
#: places (hashes of keys) that a condition lists at most; with more hot keys all keys are dealt
MOST_HOT = 1000


def spread_join(rows: DataFrame, per_key: DataFrame, keys: list[str], count: str, hot_rows: int = HOT_ROWS, most_rows: int | None = None) -> DataFrame:
    """rows joined with per_key, which has one row for each key and, in `count`, how many rows have it; the column is dropped.

    The rows of keys with over hot_rows rows are dealt over HOT_TASKS tasks by a hash of the whole row, and their row of per_key is copied to each, so no task gets all rows of a
    key. Hot keys are told by the place of their hash, at most MOST_HOT of them; a cold key in such a place costs a little and changes nothing. most_rows: a known bound of the number of
    rows; up to hot_rows of them a plain join does the same.
    """
    if most_rows is not None and most_rows <= hot_rows:
        return rows.join(per_key.drop(count), keys)
    per_key = stash(per_key, "per-key")
    place = F.pmod(F.xxhash64(*keys), F.lit(FILTER_BITS))
    places = [r[0] for r in per_key.filter(F.col(count) > hot_rows).select(place).distinct().limit(MOST_HOT + 1).collect()]
    if not places:
        return rows.join(per_key.drop(count), keys)
    hot = place.isin(places) if len(places) <= MOST_HOT else F.lit(True)
    dealt = rows.withColumn("__salt", F.when(hot, F.pmod(F.xxhash64(*rows.columns), F.lit(HOT_TASKS)).cast("int")).otherwise(0))
    copied = per_key.drop(count).withColumn("__salt", F.explode(F.when(hot, F.sequence(F.lit(0), F.lit(HOT_TASKS - 1))).otherwise(F.array(F.lit(0)))))
    return dealt.join(copied, [*keys, "__salt"]).drop("__salt")
