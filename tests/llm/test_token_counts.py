import pytest
from pyspark.sql import functions as F

from tilefathom.llm.queries import _vocabulary, op4_token_counts
from tilefathom.llm.token_counts import Counter, load_tokenizer, token_counts


@pytest.fixture(scope="module")
def library():
    return load_tokenizer(_vocabulary("byte_bpe_50k.json"))


def test_query_equals_library(spark, sf, library):
    got = {r.doc_id: r for r in op4_token_counts(spark, sf).collect()}
    docs = spark.read.parquet(f"{sf}/documents.parquet").collect()
    assert len(got) == len(docs)
    for d in docs:
        n = len(library.encode(d.text or "", add_special_tokens=False).ids)
        assert (got[d.doc_id].n_bytes, got[d.doc_id].n_tokens, got[d.doc_id].over_limit) == (len((d.text or "").encode()), n, n > 512)


ODD = ["", " ", "a", "  lead and  double   spaces \n\n trail  ", "x  y  z", "<|endoftext|>", "a <|endoftext|> b<|endoftext|>  c", "tab\tnew\nline\r\nend\n", "é è  ç　日本 語", "don't it's we'll", "\x1c a \x1d", "zero\x00byte", "no_break" * 300, "\U0001f600 \U0001f600\U0001f680" * 40]


@pytest.mark.parametrize("chunk,overlap", [(32_768, 512), (64, 8), (7, 2)])
def test_odd_texts(spark, library, chunk, overlap):
    texts = [*ODD, None, ODD[3], " ".join(ODD), "ab  cd\n ef gh " * 200, "y" * 500 + " z" * 50]
    docs = spark.createDataFrame([(i, t, i) for i, t in enumerate(texts)], "doc_id long, text string, n_tokens int")
    got = {r.doc_id: r.n_tokens for r in token_counts(docs, _vocabulary("byte_bpe_50k.json"), chunk_chars=chunk, overlap_chars=overlap).collect()}
    assert got == {i: len(library.encode(t or "", add_special_tokens=False).ids) for i, t in enumerate(texts)}


def test_long_starts_are_the_librarys_offsets(library):
    text = "Some words, and some more; here we go on. " * 500
    found = list(Counter(_vocabulary("byte_bpe_50k.json"), 300, 16).long_starts(text))
    assert found == [a for a, _ in library.encode(text, add_special_tokens=False).offsets]


def test_empty_table(spark):
    docs = spark.createDataFrame([], "doc_id long, text string")
    assert token_counts(docs, _vocabulary("byte_bpe_50k.json")).count() == 0
    assert token_counts(docs.withColumn("chunked", F.lit(1)), _vocabulary("byte_bpe_50k.json")).columns[-1] == "chunked"
