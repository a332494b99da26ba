import importlib

from tilefathom.llm import near_dedup, substring_dedup, toxicity
from tilefathom.llm.queries import _vocabulary
from tilefathom.llm.samples import crc_fold
from tilefathom.llm.token_counts import load_tokenizer

from . import brute


def test_stages_one_by_one(spark, sf, monkeypatch):
    """Each stage against a plain version on what the one before has kept; the pipeline's rows against the last."""
    pipeline = importlib.import_module("corpus_pipeline")
    seen = []

    def watch(name, stage):
        def run(spark, docs, sf_dir):
            out = stage(spark, docs, sf_dir)
            seen.append((name, docs, out))
            return out

        return run

    monkeypatch.setattr(pipeline, "STAGES", [(n, watch(n, f)) for n, f in pipeline.STAGES])
    last = pipeline.run(spark, sf).collect()
    documents = spark.read.parquet(f"{sf}/documents.parquet")
    tables = [(n, {r.doc_id: r for r in docs.collect()}) for n, docs, _ in seen]
    assert [n for n, _ in tables] == ["toxicity", "near_dedup", "substring_dedup", "decontamination", "packing"]
    assert all(docs.columns == documents.columns for _, docs, _ in seen)
    original, clean, single, cut, fit = (t for _, t in tables)
    toxic = {r.doc_id for r in spark.read.parquet(f"{sf}/labels.parquet").filter("toxic = 0").collect()}
    assert all(r == original[d] for d, r in clean.items()) and len(toxic - set(clean)) <= 0.02 * len(toxic)
    assert set(single) == {d for d, _, _, kept in brute.near([(d, r.text) for d, r in clean.items()]) if kept}
    for d, n, gone, kept in brute.substring([(d, r.text) for d, r in single.items()]):
        assert cut[d].text == (kept if gone else single[d].text) and cut[d].n_chars == (len(kept) if gone else single[d].n_chars)
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    assert set(fit) == {r[0] for r in brute.decontaminate([(d, r.text) for d, r in cut.items()], items) if not r[5]}
    tokenizer = load_tokenizer(_vocabulary("word_bpe_49k.json"))
    sizes = {d: len(tokenizer.encode(r.text or "", add_special_tokens=False).ids) + 1 for d, r in fit.items()}
    got = {}
    for r in last:
        got[r.doc_id] = got.get(r.doc_id, 0) + r.length
    assert got == sizes


def test_toxic_rows_are_gone(spark, monkeypatch):
    """What the network scores at 0.7 and above leaves the pipeline, and that holds most held-out toxic texts."""
    pipeline, sf = importlib.import_module("corpus_pipeline"), "/root/testdata/sf0.1"
    docs, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    network = toxicity.train(docs, labels, crc_fold("doc_id", 3) != 1)
    monkeypatch.setattr(toxicity, "train", lambda *a: network)
    kept = {r.doc_id for r in pipeline.drop_toxic(spark, docs, sf).select("doc_id").collect()}
    high = {r.doc_id: r.score >= 0.7 for r in toxicity.score(docs, network).collect()}
    assert kept == {d for d, above in high.items() if not above}
    toxic = {r.doc_id for r in labels.filter("toxic = 1").filter(crc_fold("doc_id", 3) == 1).collect()} & set(high)
    assert len(toxic - kept) >= 0.8 * len(toxic) > 0


def test_effects_keep_extra_columns(spark):
    docs = spark.createDataFrame([(1, "a b c d e", {"k": 1}), (2, "A b c d e", None)], "doc_id long, text string, extra map<string,int>")
    assert [tuple(r) for r in near_dedup.deduplicated(docs).collect()] == [(1, "a b c d e", {"k": 1})]
    assert substring_dedup.deduplicated(docs, length=2, k=1).columns == docs.columns


def test_edges_of_every_stage(spark, sf, monkeypatch):
    """Empty tables, null ids and texts, repeated ids and further columns go through all stages; clean rows stay."""
    pipeline = importlib.import_module("corpus_pipeline")
    monkeypatch.setattr(toxicity, "train", lambda *a: None)  # without labels of both kinds nothing is toxic
    schema = spark.read.parquet(f"{sf}/documents.parquet").schema.simpleString().removeprefix("struct<").removesuffix(">").replace(":", " ") + ", __key string, n_hit int, cluster long"
    texts = [(1, "a clean text of a few words"), (2, None), (3, ""), (None, "a text without an id"), (None, None), (5, "first row of five here now"), (5, "second row of five is another text"), (6, "A clean text of a FEW words")]
    docs = spark.createDataFrame([(i, t, "en", "s", len(t or ""), "k", 1, 2) for i, t in texts], schema)
    for rows in (docs, docs.limit(0)):
        kept = rows
        for name, stage in pipeline.STAGES[:-1]:
            kept = stage(spark, kept, sf)
            assert kept.columns == docs.columns, name
        assert sorted(((r.doc_id, r.text) for r in kept.collect()), key=str) == sorted(texts[:-1] if rows is docs else [], key=str)
        packed = pipeline.STAGES[-1][1](spark, kept, sf).collect()
        assert len(packed) == (len(texts) - 1 if rows is docs else 0)
