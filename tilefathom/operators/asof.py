"""As-of joins on sorted range partitions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..sources.tables import work_path


def as_of(left: DataFrame, right: DataFrame, key: str, at: str, left_id: str, right_id: str) -> DataFrame:
    """(left_id, right_id): for each row of left the last row of right with its key at or before its time, the largest id among equal times; null if there is none.

    Both tables are united and sorted by key, time and side over range partitions, so a key of any size is spread. Inside a partition the last row of right is carried on; what a
    partition takes over from those before it is one row for each partition.
    """
    spark, path = left.sparkSession, work_path(left.sparkSession, "as-of")
    rows = right.select(F.col(key).alias("k"), F.col(at).alias("t"), F.lit(0).alias("asks"), F.col(right_id).alias("id")).unionByName(left.select(F.col(key).alias("k"), F.col(at).alias("t"), F.lit(1).alias("asks"), F.col(left_id).alias("id")))
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    order = ["k", "t", "asks", "id"]
    rows.repartitionByRange(n, *order).sortWithinPartitions(*order).withColumn("place", F.monotonically_increasing_id()).withColumn("part", F.shiftright("place", 33)).write.parquet(path)
    placed = spark.read.parquet(path)
    given = F.when(F.col("asks") == 0, F.struct("k", "id"))
    ends = placed.groupBy("part").agg(F.max_by("id", F.when(F.col("asks") == 0, F.col("place"))).alias("id"), F.max_by("k", F.when(F.col("asks") == 0, F.col("place"))).alias("k"))
    before = ends.withColumn("taken", F.last(F.when(F.col("id").isNotNull(), F.struct("k", "id")), ignorenulls=True).over(W.partitionBy(F.lit(0)).orderBy("part").rowsBetween(W.unboundedPreceding, -1))).select("part", "taken")  # a row for each partition
    own = placed.withColumn("own", F.last(given, ignorenulls=True).over(W.partitionBy("part").orderBy("place").rowsBetween(W.unboundedPreceding, 0)))
    found = own.filter("asks = 1").join(F.broadcast(before), "part").withColumn("last", F.coalesce("own", "taken"))
    return found.select(F.col("id").alias(left_id), F.when(F.col("last.k") == F.col("k"), F.col("last.id")).alias(right_id))
