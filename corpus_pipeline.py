"""Corpus pipeline: quality rules, near duplicates, decontamination, mixing, packed ids.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; it works on all that the
stage before it kept. All but the last return the columns of ``documents``. Between stages
the rows are written as Parquet in the shared folder and read again.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from spanvalue.llm import decontaminate, jaccard, mixing, packing, quality
from spanvalue.llm.common import remove, table
from spanvalue.llm.registry import vocabulary_path


def keep_good_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose posterior quality reaches one half; the others go."""
    return quality.keep_good(docs)


def keep_one_of_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each component of five-word shingles at a Jaccard similarity of 0.8."""
    return jaccard.keep_one(docs, size=5, threshold=(8, 10))


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which no ten-word benchmark window occurs."""
    return decontaminate.clean_documents(docs, table(spark, sf_dir, "benchmark"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mixture of the registered query, over what is left."""
    return mixing.select(docs, mixing.DEFAULT)


def pack_token_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Packed files, read back: doc_id, start, n_tokens, ids_crc32."""
    return packing.round_trip(docs, vocabulary_path())


STAGES = [
    ("quality rules", keep_good_documents),
    ("n-gram Jaccard join", keep_one_of_near_copies),
    ("benchmark decontamination", drop_contaminated),
    ("mixing sources", mix_sources),
    ("packed token ids", pack_token_ids),
]

#: Expectation-maximisation, components and the tokenizer are beyond SQL; a test holds all stages in turn against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the table; each stage's table is deleted once the next one is written (the last one writes its own)."""
    docs, before = table(spark, sf_dir, "documents"), None
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        path = None
        if k < len(STAGES) - 1:
            path = packing.shared_path(spark, f"stage-{k}")
            docs.write.parquet(path)
            docs = spark.read.parquet(path)
        if before is not None:
            remove(spark, before)
        before = path
    return docs
