"""The thin queries of the ten operators, with production parameters, over their whole tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _vocabulary(name: str) -> str:
    from tilefathom import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _held_out(folds: int, fold: int):
    """True for ids of the fold that nothing is learned from; false for a null id, which has no remainder (and isn't learned from either)."""
    from .samples import crc_fold

    return F.coalesce(crc_fold("doc_id", folds) == fold, F.lit(False)).alias("held_out")


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .language_id import identify, train
    from .samples import crc_fold

    docs = _table(spark, sf_dir, "documents")
    found = identify(docs, train(docs, crc_fold("doc_id", 5) != 0))
    return found.select("doc_id", _held_out(5, 0), "lang_pred", "score")


def op2_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .decontaminate import contamination

    found = contamination(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "n_words", "n_hit", F.size("item_ids").cast("long").alias("n_items"), F.sha2(F.array_join("item_ids", ","), 256).alias("items_sha256"), "contaminated")


def op3_resharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .resharding import reshard

    old = F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(32))  # the layout before: 32 shards by a hash of the id
    found = reshard(_table(spark, sf_dir, "documents"), old, 40)
    return found.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), "old_shard", "moved")


def op4_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .token_counts import token_counts

    return token_counts(_table(spark, sf_dir, "documents"), _vocabulary("byte_bpe_50k.json"))


def op5_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .substring_dedup import removal

    found = removal(_table(spark, sf_dir, "documents"))
    return found.select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .samples import crc_fold
    from .toxicity import score, train

    docs = _table(spark, sf_dir, "documents")
    found = score(docs, train(docs, _table(spark, sf_dir, "labels"), crc_fold("doc_id", 3) != 1))
    return found.select("doc_id", _held_out(3, 1), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))


def op7_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .packing import packed_documents

    return packed_documents(_table(spark, sf_dir, "documents"), _vocabulary("word_bpe_49k.json"))


def op8_kd_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .kd_search import top_k

    return top_k(_table(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0, 20)


def op9_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality import score, train
    from .samples import crc_fold

    docs = _table(spark, sf_dir, "documents")
    found = score(docs, train(docs, _table(spark, sf_dir, "labels"), crc_fold("doc_id", 5) != 0))
    return found.select("doc_id", _held_out(5, 0), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))


def op10_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .near_dedup import near_duplicates

    return near_duplicates(_table(spark, sf_dir, "documents"))


def queries() -> dict:
    return {k: v for k, v in globals().items() if k.startswith("op") and callable(v)}


def oracle_sql() -> dict[str, str]:
    """SQL of the operators that SQL can express; the other queries are tested against plain versions, round trips or held-out labels."""
    from .oracles import ORACLE

    return dict(ORACLE)
