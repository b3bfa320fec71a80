"""A training corpus in four stages: toxicity, near-duplicates, mixing, packing.

Each stage takes the documents that its predecessor kept, as written, and all but
the last return the columns of ``documents``.  SQL can't express the first two.
The operators are tested against brute force, the whole for columns and fill only.
"""

from __future__ import annotations

from spgraph import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from spgraph.llm import mixing, packing, simhash, toxicity
from spgraph.llm.common import table
from spgraph.storage import materialize


def clean(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Leave out the documents that the toxicity machine rejects."""
    return toxicity.drop_toxic(docs, table(spark, sf_dir, "labels"))


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep one document of each group of near-duplicates, the one with the smallest id.

    Documents are near-duplicates if their 64-bit fingerprints over four words
    differ in at most four bits, or if their sets of five-word shingles have a
    Jaccard similarity of at least 0.8.
    """
    return simhash.keep_one(docs, (simhash.NARROW, simhash.wide(similarity=0.8, width=5)))


def target_weights(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeat or leave out documents until every source has its target."""
    return mixing.mix(docs, weights=(5, 2, 1), max_epochs=3, seed=42)


def sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pack the mix into sequences of 4096 tokens."""
    return packing.pack_documents(docs, _tokenizer_assets.path("word_bpe_49k.json"), capacity=4096, end_id=1)


STAGES = [("clean", clean), ("near_dedup", near_dedup), ("target_weights", target_weights), ("sequences", sequences)]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages, one after the other, each on the written result of the one before."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = materialize(docs, name)
    return docs
