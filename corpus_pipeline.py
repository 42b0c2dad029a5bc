"""The corpus pipeline: stages over documents, each written as Parquet and read again as the next one's input.

Every stage works on all rows that its predecessor kept. All but the last return the columns of documents, with n_chars
recounted where a stage changes texts; the last returns the packed pieces.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from evenkeel.llm import jaccard_join, line_dedup, packing, private_data, quality
from evenkeel.llm.common import table, written
from evenkeel.llm.queries import public_tokenizer


def _counted(found: DataFrame, docs: DataFrame) -> DataFrame:
    if "n_chars" in found.columns:
        found = found.withColumn("n_chars", F.length("text").cast("long"))
    return found.select(docs.columns)


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality rules reject go."""
    return quality.kept_documents(docs, public_tokenizer("piece_bpe_32k.model"))


def line_deduplication(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that an earlier document has go; documents left without a word stay, as empty ones."""
    return _counted(line_dedup.dedup_lines(docs), docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group linked by five-word shingles at a similarity of 0.8 stays."""
    return jaccard_join.one_of_each(docs, n=5, percent=80)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data and terms that disclose it are generalised or removed."""
    return _counted(private_data.sanitised(docs), docs)


def best_fit_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of token sequences; ids are left to the reader of the texts, who has each piece's start and checksum."""
    return packing.pack_documents(docs, public_tokenizer("word_bpe_49k.json"), with_ids=False)


STAGES = [
    ("quality rules", quality_rules),
    ("line dedup", line_deduplication),
    ("n-gram Jaccard join", near_duplicates),
    ("private data", personal_data),
    ("best-fit packing", best_fit_packing),
]

#: The first stage depends on a subword vocabulary and the last on a tokenizer, which SQL can't express.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Applies STAGES to documents; each stage's rows go through the shared folder."""
    docs = table(spark, sf_dir, "documents")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = written(docs)
    return docs
