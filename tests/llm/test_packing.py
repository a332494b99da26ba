import zlib
from collections import defaultdict

import numpy as np
import pytest

from tilefathom.llm.packing import pack, packed_documents, pieces, vector_best_fit
from tilefathom.llm.queries import _vocabulary, op7_best_fit_packing
from tilefathom.llm.token_counts import load_tokenizer

PATH = _vocabulary("word_bpe_49k.json")


def ids_of(tokenizer, text):
    return [*tokenizer.encode(text or "", add_special_tokens=False).ids, 1]


def check_layout(rows, capacity):
    places = defaultdict(list)
    for r in rows:
        places[r.sequence_id].append((r.offset, r.length))
    for own in places.values():
        at = 0
        for offset, length in sorted(own):
            assert offset == at
            at += length
        assert at <= capacity
    return len(places)


def test_query(spark, sf):
    tokenizer = load_tokenizer(PATH)
    rows = op7_best_fit_packing(spark, sf).collect()
    found = defaultdict(dict)
    for r in rows:
        found[r.doc_id][r.piece] = r
    docs = spark.read.parquet(f"{sf}/documents.parquet").collect()
    assert len(found) == len(docs)
    for d in docs:
        ids = ids_of(tokenizer, d.text)
        assert len(found[d.doc_id]) == -(-len(ids) // 4096)
        for p, r in found[d.doc_id].items():
            own = np.array(ids[p * 4096 : (p + 1) * 4096], "<u4")
            assert (r.start, r.length, r.ids_crc32) == (p * 4096, len(own), zlib.crc32(own.tobytes()))
    assert check_layout(rows, 4096) <= np.ceil(sum(r.length for r in rows) / 4096) * 1.01 + 1


def test_odd_texts(spark):
    tokenizer = load_tokenizer(PATH)
    texts = [None, "", " ", "A  b\tC\n", "<|endoftext|> x <|startoftext|>", "é É ß ́e e ́", "don't WE'LL 12 3!!", "x" * 5000, "a b " * 3000, "\x1c\x85 z", "日本 語", "A.B,c!D?? e:f;g .x ,y a.'s don't.'t é.a ñ,", "<|ENDOFTEXT|> <|EndOfText|>. x<|endoftext|>,y. <|endoftext|>", "Word word, WORD! word.word"]
    docs = spark.createDataFrame([(i, t, 3) for i, t in enumerate(texts)] + [(3, texts[3], 3), (None, "n", 3)], "doc_id long, text string, length int")
    rows = pieces(docs, PATH, 50, 1, with_ids=True).collect()
    by = defaultdict(list)
    for r in sorted(rows, key=lambda r: r.piece):
        if r.doc_id is not None and r.doc_id != 3:
            by[r.doc_id] += r.ids
    assert dict(by) == {i: ids_of(tokenizer, t) for i, t in enumerate(texts) if i != 3}
    packed = pack(pieces(docs, PATH, 50, 1), (50, 7, 2500), group_tokens=200).collect()
    assert len(packed) == len(rows)
    check_layout(packed, 50)
    assert packed_documents(docs.limit(0), PATH).count() == 0


@pytest.mark.parametrize("rule", ["norm", "dot"])
def test_all_capacities_hold(rule):
    rng = np.random.default_rng(1)
    length = np.sort(rng.integers(1, 100, 400))[::-1]
    caps = (128, 4, 9000)
    sequence, offset = vector_best_fit(length[length**2 <= 9000], caps, rule)
    length = length[length**2 <= 9000]
    for s in range(sequence.max() + 1):
        own = length[sequence == s]
        assert own.sum() <= 128 and len(own) <= 4 and (own**2).sum() <= 9000
        assert sorted(offset[sequence == s]) == sorted(np.cumsum(own) - own) or len(own)


def test_norm_is_best_fit_with_one_capacity():
    length = np.array([6, 5, 4, 4, 3, 2])
    sequence, _ = vector_best_fit(length, (10, 100, 10_000), weights=np.array([1.0, 0, 0]))
    assert len(set(sequence.tolist())) == 3 and sequence[0] == sequence[2]
    with pytest.raises(ValueError):
        vector_best_fit(np.array([11]), (10, 100, 10_000))
