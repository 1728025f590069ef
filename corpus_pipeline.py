"""A training corpus from ``documents``: rules, line dedup, near-duplicate join, secret redaction, packing.

Each stage takes what the one before kept, read back from Parquet, and its decisions take effect:

- quality_rules: documents that the base rule or an adaptive threshold rejects go.
- line_dedup: repeated lines go; a document that had text and has no word left goes too.
- near_duplicates: of each group linked by five-word shingles at Jaccard 0.8 or more, the row of the least doc_id
  (and, among rows of one id, the least hash of its text) stays.
- secrets: secret spans are replaced by a mark; every document stays.
- packing: one row for each piece of a document in a sequence.

All stages but the last return the columns of ``documents``. Null texts fail the base rule; a null doc_id counts
as the least id; rows are told apart by doc_id and text, so rows that share an id only are judged one by one; extra
columns pass through; an empty table goes through all stages.
"""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edge_credit.llm import jaccard, linedup, packing, quality_rules, secrets
from edge_credit.llm.entry import vocabulary
from edge_credit.llm.support import WORD_CLASS, cut, release

#: Packing needs a tokenizer, which SQL does not have; the stages are tested against brute force instead.
ORACLE_SQL = None


#: Chunks that packing remembers here, a fourth of its default: its workers share an executor with what four stages left.
REMEMBER = 1 << 17


def plain(columns: list[str]) -> list[F.Column]:
    return [F.col(f"`{c}`") for c in columns]


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality_rules.keep_documents(docs)


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    done = linedup.drop_repeated_lines(docs)
    whole = F.size(F.col(f"`{done.columns[-1]}`")) == 0
    return done.where(whole | F.col("text").rlike(WORD_CLASS)).select(*plain(docs.columns))


def near_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return jaccard.keep_one(docs, words=5, share=Fraction(4, 5))


def secret_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return secrets.redact(docs)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack_documents(docs, vocabulary(), remember=REMEMBER)


STAGES = [("quality_rules", quality_stage), ("line_dedup", line_stage), ("near_duplicates", near_stage), ("secrets", secret_stage), ("packing", packing_stage)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``, each written to the shared folder before the next reads it."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES[:-1]:
        docs = cut(stage(spark, docs, sf_dir))
        release(docs)
    return STAGES[-1][1](spark, docs, sf_dir)
