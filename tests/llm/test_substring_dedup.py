import hashlib

from hypothesis import given, settings
from hypothesis import strategies as st

from tilefathom.llm.queries import op5_substring_dedup
from tilefathom.llm.substring_dedup import deduplicated, removal, repeats

from . import brute


def digest(rows):
    return sorted((d, n, gone, hashlib.sha256(kept.encode()).hexdigest()) for d, n, gone, kept in rows)


def test_query_equals_brute_force(spark, sf):
    got = sorted(tuple(r) for r in op5_substring_dedup(spark, sf).collect())
    docs = spark.read.parquet(f"{sf}/documents.parquet").collect()
    assert got == digest(brute.substring([(r.doc_id, r.text) for r in docs]))
    assert any(r[2] for r in got)


PASSAGE = " ".join(f"w{i}" for i in range(30))
CASES = [(1, PASSAGE), (2, "a b " + PASSAGE + " c"), (3, "x\n" + PASSAGE[:90] + " y"), (4, None), (5, ""), (6, "one two"), (7, "a " * 60), (8, "a " * 25), (9, PASSAGE.upper()), (10, PASSAGE + " " + PASSAGE), (11, "z " * 19), (12, "q" * 70_000 + " " + PASSAGE), (13, PASSAGE.replace(" ", "\t\n")), (14, "n " + " ".join(PASSAGE.split()[4:25]) + " m")]


def test_edges(spark):
    docs = spark.createDataFrame([(i, t, i) for i, t in reversed(CASES)], "doc_id long, text string, kept int")
    assert sorted(tuple(r) for r in removal(docs).collect()) == sorted(brute.substring(CASES))
    assert removal(docs.limit(0)).count() == 0
    spans = {(r.doc_id, r.start, r.n_words) for r in repeats(docs).collect()}
    assert (2, 2, 30) in spans and (10, 0, 60) in spans


def test_short_length_and_hot_group(spark):
    docs = [(i, f"h{i} " + PASSAGE + f" t{i % 3} " + " ".join(f"v{j % (i % 4 + 2)}" for j in range(40))) for i in range(300)]
    frame = spark.createDataFrame(docs, "doc_id long, text string").repartition(5)
    assert sorted(tuple(r) for r in removal(frame, length=8, k=3).collect()) == sorted(brute.substring(docs, 8))


@settings(max_examples=6, deadline=None)
@given(st.lists(st.text("ab c", max_size=60), max_size=6))
def test_random(spark, texts):
    docs = list(enumerate(texts))
    got = removal(spark.createDataFrame(docs, "doc_id long, text string"), length=4, k=2)
    assert sorted(tuple(r) for r in got.collect()) == sorted(brute.substring(docs, 4))


def test_null_and_repeated_ids_and_effect(spark):
    docs = spark.createDataFrame([(None, PASSAGE, 9), (1, PASSAGE, 8), (1, PASSAGE, 8), (2, "u  v " + PASSAGE, 7), (3, "s  t", 4), (4, None, None)], "doc_id long, text string, n_chars long")
    got = sorted(((r.doc_id or -1, r.text, r.n_chars) for r in deduplicated(docs).collect()), key=str)
    assert got == sorted([(-1, PASSAGE, 9), (1, PASSAGE, 8), (1, PASSAGE, 8), (2, "u v", 3), (3, "s  t", 4), (4, None, None)], key=str)
