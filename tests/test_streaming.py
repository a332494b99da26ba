import datetime

import numpy as np
from pyspark.sql import functions as F

from tilefathom.operators import histogram as H
from tilefathom.operators.asof import as_of
from tilefathom.sources.tables import stream_files
from tilefathom.streaming import histograms as S

START = datetime.datetime(2024, 1, 1, tzinfo=datetime.timezone.utc)
SCHEMA = "id long, ts timestamp, x double, y double"


def write(spark, path, name, rows):
    frame = spark.createDataFrame([(i, START + datetime.timedelta(minutes=m), x, y) for i, m, x, y in rows], SCHEMA)
    frame.coalesce(1).write.mode("append").parquet(path)


def test_stream_equals_batch_and_versions_grow(spark, tmp_path):
    path = str(tmp_path / "in")
    for part in range(3):
        write(spark, path, part, [(i, i, (i * 37 % 100) / 100, (i * 53 % 100) / 100) for i in range(part * 50, part * 50 + 50)])
    schema = spark.read.parquet(path).schema
    out = S.run_to_versions(S.stream_cells(stream_files(spark, path, schema), [F.col("x"), F.col("y")], F.col("ts"), 4), path=str(tmp_path / "out"))
    versions = spark.read.parquet(f"{out}/versions").select("version").distinct().count()
    assert versions == 3
    batch = H.cells_of(spark.read.parquet(path).select(F.col("x").alias("c0"), F.col("y").alias("c1")), ["c0", "c1"], 4)
    columns = ["cell", "cnt", "lo0", "hi0", "lo1", "hi1"]
    assert sorted(map(tuple, S.latest(spark, out).select(columns).collect())) == sorted(map(tuple, batch.select(columns).collect()))


def test_late_rows_are_dropped(spark, tmp_path):
    path = str(tmp_path / "in")
    write(spark, path, 0, [(0, 0, 0.1, 0.1)])
    write(spark, path, 1, [(1, 600, 0.1, 0.1)])
    write(spark, path, 2, [(5, 602, 0.1, 0.1)])  # late rows are judged by the watermark of the batch before
    write(spark, path, 3, [(2, 1, 0.1, 0.1), (3, 601, 0.1, 0.1)])  # minute 1 is ten hours late
    write(spark, path, 4, [(4, 1200, 0.1, 0.1)])
    schema = spark.read.parquet(path).schema
    cells = S.stream_cells(stream_files(spark, path, schema), [F.col("x"), F.col("y")], F.col("ts"), 2, "1 hour", "1 hour")
    late = []
    out = S.run_to_versions(cells, "update", str(tmp_path / "out"), late)
    found = S.latest(spark, out, ("window", "cell"), complete=False)
    assert found.agg(F.sum("cnt")).first()[0] == 5 and sum(late) == 1


def test_as_of(spark):
    """The last right row at or before, across partitions, with a key that holds most rows."""
    rng = np.random.default_rng(3)
    right = [(int(k), int(t), i) for i, (k, t) in enumerate(zip(rng.choice([1, 1, 1, 1, 2, 3], 400), rng.integers(0, 500, 400), strict=True))] + [(None, 5, 900)]
    left = [(int(k), int(t), i) for i, (k, t) in enumerate(zip(rng.choice([1, 1, 1, 2, 9], 300), rng.integers(-20, 520, 300), strict=True))]
    found = as_of(spark.createDataFrame(left, "k long, t long, q long"), spark.createDataFrame(right, "k long, t long, v long"), "k", "t", "q", "v")
    want = {q: max(((s, v) for j, s, v in right if j == k and s <= t), default=(None, None))[1] for k, t, q in left}
    assert {r.q: r.v for r in found.collect()} == want and None in want.values()


def test_merged_histograms(spark):
    frame = spark.createDataFrame([(i / 50, i * 7 % 50 / 50, i % 2) for i in range(50)], "c0 double, c1 double, half int")
    halves = [H.cells_of(frame.filter(F.col("half") == h), ["c0", "c1"], 4) for h in (0, 1)]
    columns = ["cell", "cnt", "lo0", "hi0", "lo1", "hi1"]
    assert sorted(map(tuple, H.merged(halves, 2).select(columns).collect())) == sorted(map(tuple, H.cells_of(frame, ["c0", "c1"], 4).select(columns).collect()))
