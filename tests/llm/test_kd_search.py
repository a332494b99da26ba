import numpy as np
from pyspark.sql import functions as F

from tilefathom.llm.kd_search import NONE, Tree, top_k
from tilefathom.llm.queries import op8_kd_search


TOP = 2**63 - 1


def brute(rows, k, query):
    out = []
    usable = [(i, np.floor(np.array(v, float) * 64).astype(object)) for i, v in rows if i is not None and v is not None and len(v) and all(x is not None and np.isfinite(x) for x in v)]
    for q, v in usable:
        if query(q):
            best = sorted((-max(-TOP, min(TOP, int((v * w).sum()))), i) for i, w in usable if i != q and len(w) == len(v))[:k]
            out += [(q, r + 1, i, -s) for r, (s, i) in enumerate(best)]
    return sorted(out)


def test_query(spark, sf):
    got = sorted(tuple(r) for r in op8_kd_search(spark, sf).collect())
    rows = [(r.vec_id, r.embedding) for r in spark.read.parquet(f"{sf}/embeddings.parquet").collect()]
    assert got == brute(rows, 20, lambda q: q % 20 == 0)


def test_many_shards_ties_and_nulls(spark):
    rng = np.random.default_rng(4)
    rows = [(i, [float(x) for x in rng.integers(-2, 3, 3) / 32]) for i in range(150)] + [(200, None), (201, []), (202, [1.0, None, 2.0]), (203, [float("nan"), 0.0, 0.0]), (204, [float("inf"), 0.0, 1.0]), (205, [0.5, 0.25]), (210, [0.25, 0.25]), (None, [0.1, 0.1, 0.1]), (300, [3e6, 1e6, 2e6]), (310, [1e7, 1e7, 1e7])]
    frame = spark.createDataFrame([(i, v, 1) for i, v in rows], "vec_id long, embedding array<float>, score int")
    exact = [(i, None if v is None else [None if x is None else float(np.float32(x)) for x in v]) for i, v in rows]
    got = top_k(frame, F.col("vec_id") % 10 == 0, 7, shard_rows=20, block_rows=4, leaf_rows=4)
    assert sorted(tuple(r) for r in got.collect()) == brute(exact, 7, lambda q: q % 10 == 0)
    assert top_k(frame.limit(0), F.col("vec_id") % 10 == 0, 7).count() == 0


def test_tree_prunes_and_boxes_are_tight():
    rng = np.random.default_rng(5)
    points = np.floor(rng.normal(size=(4000, 2)) * 64)
    tree = Tree(np.arange(4000), points, 32)
    for node in range(len(tree.left)):
        rows = tree.points[tree.begin[node] : tree.end[node]]
        assert (rows.min(axis=0) == tree.low[node]).all() and (rows.max(axis=0) == tree.high[node]).all()
    tree = Tree.read(tree.stored())
    q, ids, scores, scored = tree.search(np.array([-1]), np.array([[3.0, -1.0]]), 5, np.array([NONE]))
    assert scored[0] < 400
    assert sorted(scores, reverse=True) == sorted((points @ [3, -1]).tolist(), reverse=True)[:5]


def test_scores_beyond_64_bits_and_repeated_ids(spark):
    """Products past 2**63 end at the largest number; equal ids are queries of their own and never each other's candidates."""
    rows = [(i, [float(np.float32(x)) for x in v]) for i, v in [(0, [3e9, 1.0]), (1, [2e9, 5e9]), (2, [-4e9, 1e9]), (10, [1e30, -1e30]), (11, [1e38, 3e38]), (20, [0.5, 2.0]), (20, [1.5, -2.0]), (20, [0.5, 2.0]), (30, [4e5, 3e7])]]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = top_k(frame, F.col("vec_id") % 10 == 0, 4, shard_rows=3, block_rows=2, leaf_rows=2)
    assert sorted(tuple(r) for r in got.collect()) == brute(rows, 4, lambda q: q % 10 == 0)


def test_clustered_shards_are_pruned(spark):
    """Vectors in clusters: most shards and leaves are never scored, and the answers are those of brute force."""
    rng = np.random.default_rng(9)
    centres = rng.normal(size=(24, 16)) * 4
    rows = [(i, [float(np.float32(x)) for x in centres[i % 24] + rng.normal(size=16) * 0.1]) for i in range(6000)]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<float>").repartition(4)
    report = {}
    got = sorted(tuple(r) for r in top_k(frame, F.col("vec_id") % 500 == 0, 5, shard_rows=250, leaf_rows=32, report=report).collect())
    assert got == brute(rows, 5, lambda q: q % 500 == 0)
    assert report["pairs"] == 12 * 6000 and report["scored"] <= 0.2 * report["pairs"] and report["shards"] >= 24


def test_equal_vectors_fill_several_shards(spark):
    frame = spark.createDataFrame([(i, [1.0, 2.0, 3.0]) for i in range(400)] + [(1000 + i, [float(i % 7), 1.0, 0.0]) for i in range(200)], "vec_id long, embedding array<float>")
    report = {}
    rows = [tuple(r) for r in frame.collect()]
    assert sorted(tuple(r) for r in top_k(frame, F.col("vec_id") % 100 == 0, 3, shard_rows=20, report=report).collect()) == brute(rows, 3, lambda q: q % 100 == 0)
    assert report["shards"] >= 10
