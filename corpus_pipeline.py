"""From raw documents to token ids, in five stages.

Every stage takes (spark, docs, sf_dir), works on all rows that the one before kept, and returns
the columns of documents (the last: token ids).  run() writes each stage's rows to the shared
folder and reads them again, so that a lost executor costs no more than one stage.

Odd rows, in every stage: extra columns pass through whatever their names; an empty table gives an
empty one; a null or empty text is kept as it is (it has no near duplicates, passages or spans, and
no tokens); null language or source counts as a value of its own; rows without doc_id are kept but
for bad quality or leaks; texts of any length are worked whole.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from graphalign.llm import decontaminate, jaccard_join, pii, quality, sentencepiece_bpe
from graphalign.llm.common import Scratch, table


def reject_bad(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents that the co-trained classifier rejects.  Repeated rows fare alike; without labels of both classes all fare alike."""
    return quality.keep_good(docs, table(spark, sf_dir, "labels"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Leaves one row of each group of near duplicates, of the smallest doc_id; of rows that repeat a doc_id, each is judged by its text."""
    return jaccard_join.keep_one(docs)


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents that hold a passage of the benchmark; items without words match nothing."""
    return decontaminate.keep_clean(docs, table(spark, sf_dir, "benchmark"))


def hide_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replaces personal data by its kind; of spans that overlap, the one that begins first."""
    return pii.redact(docs)


def token_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Encodes the texts, each row for itself."""
    return sentencepiece_bpe.tokenize(docs, sentencepiece_bpe.default_model())


STAGES = [
    ("quality", reject_bad),
    ("near_duplicates", near_duplicates),
    ("decontamination", drop_leaks),
    ("personal_data", hide_personal_data),
    ("tokens", token_ids),
]
#: Classifiers and the tokenizer are beyond SQL; tests/llm compares the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch, docs = Scratch(spark), table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = scratch.put(stage(spark, docs, sf_dir), name)
    return docs
