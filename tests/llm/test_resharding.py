import itertools
import zlib
from collections import Counter, defaultdict

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from tilefathom.llm.queries import op3_resharding
from tilefathom.llm.resharding import Flow, plan_transfers, reshard, rewrite_affected


def check_shards(rows, n):
    slots = defaultdict(list)
    for r in rows:
        slots[r.shard].append(r.slot)
    assert all(sorted(x) == list(range(len(x))) for x in slots.values())
    counts = [len(slots.get(s, [])) for s in range(n)]
    assert max(counts) - min(counts) <= 1 and set(slots) <= set(range(n))


def fewest_bytes(rows, n):
    """Least bytes that must move: each shard loses its smallest rows, and the places left over go where they save the most."""
    sizes = defaultdict(list)
    for old, size in rows:
        sizes[old].append(size)
    low, over = divmod(len(rows), n)
    moved, saved = 0, []
    for old, own in sizes.items():
        gone = sorted(own)[: max(0, len(own) - low) if old < n else len(own)]
        moved += sum(gone)
        if old < n and gone:
            saved.append(gone[-1])
    return moved - sum(sorted(saved)[len(saved) - min(over, len(saved)) :])


def test_query(spark, sf):
    rows = op3_resharding(spark, sf).collect()
    docs = {d.doc_id: (d.text or "").encode() for d in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    assert len(rows) == len(docs)
    for r in rows:
        assert (r["size"], r.text_crc32, r.law, r.grown_shard) == (len(docs[r.doc_id]) + 16, zlib.crc32(docs[r.doc_id]), "rows", None)
        assert r.old_shard == zlib.crc32(str(r.doc_id).encode()) % 32 and r.moved == (r.shard != r.old_shard)
    check_shards(rows, 40)
    # nothing moves out of a shard that has room, and no shard both loses and gains rows
    gains, losses = {r.shard for r in rows if r.moved}, {r.old_shard for r in rows if r.moved}
    assert not gains & losses
    assert sum(r["size"] for r in rows if r.moved) == fewest_bytes([(r.old_shard, r["size"]) for r in rows], 40)


@settings(max_examples=40, deadline=None)
@given(st.dictionaries(st.tuples(st.integers(0, 3), st.integers(4, 6)), st.integers(1, 6), min_size=1, max_size=7), st.integers(1, 4))
def test_flow_moves_the_fewest_bytes(rows, n):
    blocks = {k: (c, c * 2 ** k[1]) for k, c in rows.items()}
    total = sum(rows.values())
    plan = plan_transfers(blocks, n)
    assert sum(b - a for _, _, a, b, _ in plan) == total
    counts = Counter()
    cost = 0
    for old, cls, a, b, new in plan:
        counts[new] += b - a
        cost += (old != new) * (b - a) * 2**cls
    assert max(counts[s] for s in range(n)) - min(counts[s] for s in range(n)) <= 1
    low, over = divmod(total, n)
    best = None
    for extra in itertools.combinations(range(n), over):
        moved = 0
        for s in range(4):
            sizes = sorted(itertools.chain.from_iterable([2 ** k[1]] * c for k, c in rows.items() if k[0] == s))
            keep = (low + (s in extra)) if s < n else 0
            moved += sum(sizes[: max(0, len(sizes) - keep)])
        best = moved if best is None else min(best, moved)
    assert cost == best


def test_mixed_sizes_in_a_class(spark):
    """Shard 0 has the larger mean in its class, but shard 1 the larger row at the edge."""
    lengths = [(0, [50, 51, 52, *[110] * 7]), (1, [60, 70, 80, *[81] * 7]), (2, [50, 50])]
    docs = spark.createDataFrame([(100 * s + i, "x" * k, s) for s, own in lengths for i, k in enumerate(own)], "doc_id long, text string, s int")
    rows = reshard(docs, F.col("s"), 3).collect()
    check_shards(rows, 3)
    moved = [r["size"] - 16 for r in rows if r.moved]
    assert sorted(moved) == [50, 51, 52, 60, 70]
    assert sum(moved) + 16 * len(moved) == fewest_bytes([(r.old_shard, r["size"]) for r in rows], 3)


def test_flow_small():
    f = Flow(4)
    a, b = f.arc(0, 1, 5, 1), f.arc(0, 2, 5, 3)
    f.arc(1, 3, 3, 0), f.arc(2, 3, 9, 0), f.arc(1, 2, 9, 1)
    assert f.solve(0, 3) == (10, 3 * 1 + 2 * 2 + 5 * 3)
    assert (f.sent(a), f.sent(b)) == (5, 5)


def test_edges_and_rewrite(spark, tmp_path):
    docs = spark.createDataFrame([(i, "é" * (i % 5) if i % 7 else None, "s") for i in range(53)] + [(None, "n", "s"), (3, "é" * 3, "s")], "doc_id long, text string, slot string")
    rows = reshard(docs, F.col("doc_id") % 3, 4).collect()
    assert len(rows) == 55
    check_shards(rows, 4)
    assert reshard(docs.limit(0), F.lit(0), 4).count() == 0
    unique = docs.filter("doc_id is not null").dropDuplicates(["doc_id"]).drop("slot")
    plan = reshard(unique, F.when(F.col("doc_id") < 13, 0).when(F.col("doc_id") < 26, 1).otherwise(2), 4)
    done = {r.shard: r.affected for r in rewrite_affected(unique, plan, str(tmp_path / "out")).collect()}
    touched = {r.old_shard for r in plan.collect() if r.moved} | {r.shard for r in plan.collect() if r.moved}
    assert done == {s: s in touched for s in range(4)} and sum(done.values()) >= 2
    back = spark.read.parquet(str(tmp_path / "out"))
    assert {(r.doc_id, r.shard) for r in back.collect()} == {(r.doc_id, r.shard) for r in plan.collect() if done[r.shard]}


@pytest.mark.parametrize("in_place", [False, True])
def test_rewrite_leaves_unaffected_shards(spark, tmp_path, in_place):
    """On the folder of the layout: files of other shards stay as they are, and folders of shards that end go."""
    path = tmp_path / "layout"
    docs = spark.createDataFrame([(i, f"text {i}") for i in range(40)], "doc_id long, text string")
    old = F.when(F.col("doc_id") < 10, 0).when(F.col("doc_id") < 24, 1).when(F.col("doc_id") < 30, 2).when(F.col("doc_id") < 36, 3).otherwise(4)
    docs.withColumns({"shard": old, "slot": F.col("doc_id")}).write.partitionBy("shard").parquet(str(path))
    before = {f: f.read_bytes() for f in path.glob("shard=0/*.parquet")}
    plan = reshard(docs, old, 4)
    done = {r.shard: r.affected for r in rewrite_affected(spark.read.parquet(str(path)) if in_place else docs, plan, str(path)).collect()}
    assert done == {0: False, 1: True, 2: True, 3: True}
    assert before and {f: f.read_bytes() for f in path.glob("shard=0/*.parquet")} == before
    assert sorted(f.name for f in path.glob("shard=*")) == [f"shard={s}" for s in range(4)]
    back = [(r.doc_id, r.text, r.shard) for r in spark.read.parquet(str(path)).collect()]
    assert sorted(back) == sorted((r.doc_id, f"text {r.doc_id}", r.shard) for r in plan.collect())
