import pytest
from pyspark.sql import functions as F

from tilefathom.llm.decontaminate import contamination, decontaminated
from tilefathom.llm.queries import op2_decontamination

from . import brute


def test_query_equals_brute_force(spark, sf):
    got = sorted(tuple(r) for r in op2_decontamination(spark, sf).collect())
    docs, items = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "benchmark"))
    assert got == sorted(brute.decontaminate([(r.doc_id, r.text) for r in docs.collect()], [(r.item_id, r.text) for r in items.collect()]))
    assert any(r[-1] for r in got)


LINE = "One two three four five six seven eight nine ten eleven twelve thirteen fourteen fifteen"


@pytest.mark.parametrize("strategy", ["broadcast", "shuffle"])
def test_edges(spark, strategy):
    items = [(1, LINE), (1, LINE), (2, "short ITEM"), (None, "only three words"), (3, None), (4, "..!"), (10, " ".join(LINE.split()[1:])), (11, "a " * 30), (5, "é")]
    docs = [(0, None), (1, ""), (2, LINE.upper() + "."), (3, "x " * 200 + LINE), (4, "a short-item here; " * 3), (5, "nine only three words"), (6, "a " * 50), (7, LINE.replace(" ", " ")), (8, "w" * 70_000 + " " + LINE), (9, " ".join(LINE.split()[:12])), (12, "É é é")]
    d = spark.createDataFrame([(i, t, "z") for i, t in docs], "doc_id long, text string, n_hit string")
    b = spark.createDataFrame(items, "item_id long, text string")
    found = contamination(d, b, strategy=strategy).select("doc_id", "n_words", "n_hit", F.size("item_ids"), F.sha2(F.array_join("item_ids", ","), 256), "contaminated")
    assert sorted(tuple(r) for r in found.collect()) == sorted(brute.decontaminate(docs, items))


@pytest.mark.parametrize("strategy", ["broadcast", "shuffle"])
def test_empty_tables(spark, strategy):
    d = spark.createDataFrame([(1, "a b")], "doc_id long, text string")
    b = spark.createDataFrame([], "item_id long, text string")
    assert [tuple(r) for r in contamination(d, b, strategy=strategy).collect()] == [(1, 2, 0, [], False)]
    assert contamination(d.limit(0), b, strategy=strategy).count() == 0


def test_strategies_agree(spark, sf):
    docs, items = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "benchmark"))
    one, two = (sorted(map(str, contamination(docs, items, strategy=s).collect())) for s in ("broadcast", "shuffle"))
    assert one == two


@pytest.mark.parametrize("strategy", ["broadcast", "shuffle"])
def test_repeated_and_null_ids(spark, strategy):
    """Rows that share an id, or have none, are judged by their own texts."""
    other = " ".join(f"w{i}" for i in range(60))
    docs = [(1, LINE), (1, other), (1, LINE), (None, LINE + " tail"), (None, None), (None, other + " " + LINE), (2, "x " * 900 + LINE), (3, "")] + [(4, LINE)] * 40
    items = [(7, LINE), (8, " ".join(LINE.split()[1:14])), (8, "another text of the same item that has fourteen words in a row to be hit")]
    d = spark.createDataFrame([(i, t, n, {"a": n}) for n, (i, t) in enumerate(docs)], "doc_id long, text string, n_words int, __key2 map<string,int>").repartition(3)
    b = spark.createDataFrame(items, "item_id long, text string")
    want = brute.decontaminate(docs, items)
    found = contamination(d, b, strategy=strategy).select("doc_id", "n_words", "n_hit", F.size("item_ids"), F.sha2(F.array_join("item_ids", ","), 256), "contaminated")
    assert sorted(map(str, map(tuple, found.collect()))) == sorted(map(str, want))
    kept = decontaminated(d, b, strategy=strategy)
    assert kept.columns == d.columns
    assert sorted(r.n_words for r in kept.collect()) == [n for n, w in enumerate(want) if not w[5]]
