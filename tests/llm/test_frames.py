import pytest
from pyspark.sql import functions as F

from tilefathom.llm import frames
from tilefathom.llm.frames import spread_join


@pytest.mark.parametrize("most_hot", [1000, 1])
def test_spread_join_deals_hot_keys(spark, monkeypatch, most_hot):
    """The rows of hot keys lie in many partitions, and the result is that of a plain join."""
    monkeypatch.setattr(frames, "MOST_HOT", most_hot)
    rows = spark.range(6000).select(F.when(F.col("id") < 4000, 7).when(F.col("id") < 5500, 8).otherwise(F.col("id")).alias("k"), "id").withColumn("extra", F.lit("x"))
    per_key = rows.groupBy("k").agg(F.min("id").alias("least"), F.count("*").alias("n"))
    found = spread_join(rows, per_key, ["k"], "n", hot_rows=1000)
    plain = rows.join(per_key.drop("n"), "k")
    assert sorted(map(tuple, found.collect())) == sorted(map(tuple, plain.collect()))
    assert sorted(map(tuple, spread_join(rows, per_key, ["k"], "n", hot_rows=10_000).collect())) == sorted(map(tuple, plain.collect()))
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", -1)
    spark.conf.set("spark.sql.adaptive.enabled", False)
    try:
        most = spread_join(rows, per_key, ["k"], "n", hot_rows=1000).groupBy(F.spark_partition_id()).count().agg(F.max("count")).first()[0]
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        spark.conf.unset("spark.sql.adaptive.enabled")
    assert most < 2000
