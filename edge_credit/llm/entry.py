"""Queries of the corpus operators, each over its whole table with production parameters, and their SQL twins."""

from __future__ import annotations

from collections.abc import Callable
from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edge_credit.llm import codec, forest, jaccard, linedup, packing, quality_mil, quality_rules, secrets, toxicity, urlfilter
from edge_credit.llm.support import held_out, table


def vocabulary() -> str:
    """Place of the public vocabulary file; it is read where it lies and never copied."""
    from edge_credit import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    documents = table(spark, sf_dir, "documents")
    model = toxicity.fit_field(documents, table(spark, sf_dir, "labels"))
    scored = toxicity.score_documents(documents, model)
    return scored.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), F.size("spans").alias("n_spans"))


def op2_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urlfilter.judge_urls(table(spark, sf_dir, "pages"))


def op3_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = secrets.find_secrets(table(spark, sf_dir, "documents"))
    def count(kind: str) -> F.Column:
        return F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("long")

    base = tuple(r.kind for r in secrets.BASE_RULES)
    return found.select(
        F.col("path").alias("doc_id"), *[count(k).alias(f"n_{k}") for k in base], F.sha2(secrets.spans_text("spans", base), 256).alias("base_sha256"), secrets.spans_text("spans").alias("spans")
    )


def op4_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    packed = packing.pack_documents(table(spark, sf_dir, "documents"), vocabulary())
    return packed.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")


def op5_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    documents = table(spark, sf_dir, "documents")
    model = quality_mil.fit_quality(documents, table(spark, sf_dir, "labels"))
    scored = quality_mil.score_quality(documents, model)
    return scored.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"), "passages")


def op6_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    coded = codec.encode_documents(table(spark, sf_dir, "documents"), vocabulary())
    return coded.select("doc_id", (F.octet_length("ids") / 4).cast("long").alias("n_tokens"), F.sha2("ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))


def op7_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.judge(table(spark, sf_dir, "documents"), "doc_id")


def op8_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return forest.nearest(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0, k=20)


def op9_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row a document: how many of its lines repeat others, which, and the digest of what stays."""
    done = linedup.drop_repeated_lines(table(spark, sf_dir, "documents").select("doc_id", "text"))
    removed = done.columns[-1]
    return done.select("doc_id", F.size(removed).cast("long").alias("n_removed"), F.array_join(F.transform(removed, lambda x: x.cast("string")), ",").alias("removed_lines"), F.sha2(F.coalesce("text", F.lit("")), 256).alias("text_sha256"))


def op10_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.jaccard_components(table(spark, sf_dir, "documents"), words=4, share=Fraction(85, 100)).select("doc_id", "n_shingles", "component_id", "class_id")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_toxicity, op2_url_filter, op3_secret_scan, op4_packing, op5_quality, op6_bpe, op7_quality_rules, op8_neighbours, op9_line_dedup, op10_jaccard)}


def oracle_sql() -> dict[str, str]:
    from edge_credit.llm import oracles

    return oracles.oracle_sql()
