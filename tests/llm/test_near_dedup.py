import random

import pyarrow as pa
import pytest

from tilefathom.llm.components import components
from tilefathom.llm.near_dedup import deduplicated, near_duplicates, shingle_sets, signatures
from tilefathom.llm.queries import op10_near_dedup

from . import brute


def rows(frame):
    return sorted(tuple(r) for r in frame.collect())


def test_query_equals_brute_force(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").collect()
    got = rows(op10_near_dedup(spark, sf))
    assert got == sorted(brute.near([(r.doc_id, r.text) for r in docs]))
    assert sum(not r[3] for r in got) > 20


def variants(seed, n, size, edits, base=0):
    rnd = random.Random(seed)
    words = [f"w{seed}x{i}" for i in range(size)]
    out = []
    for i in range(n):
        own = words.copy()
        for j in range(rnd.randrange(edits + 1)):
            own[rnd.randrange(size)] = f"e{i}y{j}"
        out.append((base + i, " ".join(own)))
    return out


@pytest.mark.parametrize("limits", [{"node_rows": 1000, "cluster_rows": 1000}, {"node_rows": 8, "cluster_rows": 10, "depth": 1}, {"node_rows": 3, "cluster_rows": 4, "depth": 2}])
def test_large_groups_in_small_blocks(spark, limits):
    docs = [*variants(1, 60, 60, 3), *variants(2, 25, 40, 2, 100), *variants(3, 30, 30, 6, 200), (300, "same text here for all of us"), (301, "Same TEXT here for all of us"), (302, "short"), (303, "SHORT"), (304, None), (305, ""), (306, " \n"), (307, "q" * 80_000), (308, "q" * 80_000 + " ")]
    frame = spark.createDataFrame([(i, t, "x") for i, t in docs], "doc_id long, text string, kept string").repartition(3)
    assert rows(near_duplicates(frame, **limits)) == sorted(brute.near(docs))


def test_pairs_with_a_low_estimate(spark):
    """Similar pairs (31 of 41 shingles) of which at most 34 of 64 minwise values agree."""
    docs = []
    for s in (714, 4812, 6120):
        words = [f"s{s}w{i}" for i in range(40)]
        docs += [(2 * s, " ".join(words)), (2 * s + 1, " ".join(words[:35] + [f"e{i}" for i in range(5)]))]
    ((_, _, sizes, hashes),) = shingle_sets(pa.array([t for _, t in docs]), 5)
    signature = signatures(sizes, hashes, 64)
    assert all((signature[i] == signature[i + 1]).sum() <= 34 for i in (0, 2, 4))
    got = rows(near_duplicates(spark.createDataFrame(docs, "doc_id long, text string")))
    assert got == sorted(brute.near(docs)) and sum(not r[3] for r in got) == 3


def test_empty_null_and_repeated(spark):
    empty = spark.createDataFrame([], "doc_id long, text string")
    assert near_duplicates(empty).count() == 0
    frame = spark.createDataFrame([(None, "a b c d e f", 1), (4, "a b c d e f", 2), (4, "a b c d e f", 2), (5, "a b c d e f", 3)], "doc_id long, text string, n int")
    got = sorted(map(tuple, near_duplicates(frame).collect()), key=str)
    assert got == sorted([(None, 2, None, None), (4, 2, 4, True), (4, 2, 4, True), (5, 2, 4, False)], key=str)
    assert sorted(map(tuple, deduplicated(frame).collect()), key=str) == sorted([(None, "a b c d e f", 1), (4, "a b c d e f", 2), (4, "a b c d e f", 2)], key=str)


def test_components(spark):
    links = [(i, i + 1) for i in range(40)] + [(100, 90), (90, 95), (7, 7), (None, 3), (200, 201), (201, 200)] + [(500, 501 + i) for i in range(50)]
    got = {r.node: r.root for r in components(spark.createDataFrame(links, "a long, b long")).collect()}
    assert got == {**{i: 0 for i in range(41)}, 90: 90, 95: 90, 100: 90, 200: 200, 201: 200, **{i: 500 for i in range(500, 551)}}
