"""A corpus pipeline of five of the training-data operators.

Each stage takes (spark, docs, sf_dir) and works on every row its predecessor
kept; all but the last return the columns of ``documents``, and any others that
came with them. Each is meant to read a table or a checkpoint: chained on plans
alone, the expressions of one stage would be repeated inside those of the next.

Defined results. Null and empty texts are not toxic, hold no passage and no
personal data; with all texts without words they are near-duplicates of each
other, and the mix takes none. Rows without a doc_id cannot be named and are
never near-duplicates of others. Of rows that repeat one stays. A null source is
a source of its own. Empty ``labels`` reject no document, an empty ``benchmark``
finds none, and empty ``documents`` give an empty result. Columns may have any
further names; those named like the mix's figures give way to them.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from levelset.checkpoints import cut
from levelset.llm import decontaminate, mixing, pii, simhash, toxicity


def toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the toxicity network does not reject."""
    return toxicity.without_toxic(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates."""
    return simhash.one_of_each(docs)


def benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no passage of the benchmark."""
    return decontaminate.clean_documents(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with personal data replaced by its kind."""
    return pii.redacted(docs)


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents that the mix takes, and how often."""
    return mixing.mixed_documents(docs)


STAGES = [
    ("toxicity", toxic),
    ("simhash near-duplicates", near_duplicates),
    ("benchmark decontamination", benchmark),
    ("personal data", personal_data),
    ("mixing", mixture),
]

#: SQL cannot express the network and the alignment; the stages are tested one by one instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES[:-1]:
        docs = cut(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
