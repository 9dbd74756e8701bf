"""From raw documents to packed sequences: quality rules, toxicity, near-duplicates, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame, which ``run`` writes to the shared folder and reads again
as the next stage's documents. All but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from slicewise.llm import neardup, packing, quality, toxicity
from slicewise.llm.common import staged, table
from slicewise.llm.entry import WORD_BPE


def _where(docs: DataFrame, rate, condition: str) -> DataFrame:
    """Rows of ``docs`` that meet ``condition`` on what ``rate`` adds. Columns it doesn't need pass under other names, so that none of
    the documents' own is taken for a result."""
    plain = docs.toDF(*(c if c in ("doc_id", "text") else f"passed_{i}" for i, c in enumerate(docs.columns)))
    return rate(plain).where(condition).select(*plain.columns).toDF(*docs.columns)


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the base rule and the learned decision list accept."""
    return _where(docs, lambda d: quality.judge(d, table(spark, sf_dir, "labels")), "kept")


def toxic_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents scored below the classifier's threshold; it is trained on those that came so far."""
    return _where(docs, lambda d: toxicity.classify(d, table(spark, sf_dir, "labels")), "predicted = 0")


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates, that of the smallest doc_id."""
    return neardup.deduplicated(docs)


def packed_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Where each document's pieces stand in sequences of 4096 tokens."""
    return packing.pack(packing.token_pieces(docs, WORD_BPE))


STAGES = [("quality_rules", quality_rules), ("toxicity", toxic_documents), ("near_duplicates", near_duplicates), ("best_fit_packing", packed_sequences)]

#: Learned decisions and tokens are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = staged(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return docs
