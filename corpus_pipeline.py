"""A corpus pipeline of five stages: toxicity, near-dedup, substring dedup, decontamination, packing.

Every stage takes (spark, docs, sf_dir) and returns a table that is written and read again as the next one's docs. All but the last return the columns of `documents`.

Cases, the same in all stages. An empty table stays empty. A null or empty text is kept by every stage but toxicity's threshold, which scores it like any text, and packs as one
end mark. Rows with a null doc_id are kept by near-dedup and keep their words in substring dedup; the other stages judge them by their text. Rows that repeat a doc_id are judged
each by its own text, but by near-dedup, where they are one document: all stay or all go. Ties between documents go to the smaller doc_id. Further columns are carried along, whatever
their names, and the last stage leaves them out.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from tilefathom.llm import decontaminate, near_dedup, packing, substring_dedup, toxicity
from tilefathom.llm.frames import stash
from tilefathom.llm.queries import _vocabulary
from tilefathom.llm.samples import crc_fold


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the toxicity network scores below 0.7; it learns from the labels of two folds of three."""
    network = toxicity.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"), crc_fold("doc_id", 3) != 1)
    return toxicity.without_toxic(docs, network)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The smallest document of each group of near copies (five-word shingles, similarity 0.75)."""
    return near_dedup.deduplicated(docs)


def cut_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without passages of 20 words that have started earlier."""
    return substring_dedup.deduplicated(docs)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents of which benchmark windows cover less than a twentieth of the words."""
    return decontaminate.decontaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents in sequences of 4096 tokens."""
    return packing.packed_documents(docs, _vocabulary("word_bpe_49k.json"))


STAGES = [
    ("toxicity", drop_toxic),
    ("near_dedup", drop_near_copies),
    ("substring_dedup", cut_repeats),
    ("decontamination", drop_contaminated),
    ("packing", pack_sequences),
]

#: The toxicity network and the tokens of the packer aren't SQL; tests hold the pipeline against a plain version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on documents."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = stash(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs
