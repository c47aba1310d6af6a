"""The training-data pipeline over ``documents``: rules, near duplicates, personal data, mixing, encoding.

Each stage takes what its predecessor kept, written as Parquet and read again; all but the
last return the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from driftledger.llm import jaccard_join, mixing, pii, quality_rules, sentencepiece_codec
from driftledger.llm.queries import PIECE_MODEL
from driftledger.llm.shared import materialize, table

#: No SQL: mixing draws by hash order and encoding by an automaton. Tests compare with plain versions.
ORACLE_SQL = None


def rules_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejected documents go; of the others, lines above their source's limit go."""
    return quality_rules.filter_documents(docs)


def near_duplicates_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group linked by a Jaccard similarity of 0.8 on five-word shingles the smallest id stays."""
    return jaccard_join.keep_one(docs)


def personal_data_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data becomes tags."""
    return pii.redact(docs)


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources are repeated or thinned to their target weights; a document taken twice has two rows, each file is in mixed order."""
    return mixing.Mix(docs).shuffled()


def encoding_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every row, with its id and source."""
    return sentencepiece_codec.encode_documents(docs, PIECE_MODEL, keep=("doc_id", "source"))


STAGES = [
    ("quality rules", rules_stage),
    ("n-gram jaccard join", near_duplicates_stage),
    ("pii", personal_data_stage),
    ("mixing", mixing_stage),
    ("sentencepiece", encoding_stage),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
