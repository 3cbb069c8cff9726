"""From raw documents to token ids: language, near copies, benchmark leaks, secrets, tokens."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from stcorr.llm import byte_bpe, decontamination, language_id, near_duplicates, secrets
from stcorr.llm.common import stored, table


def keep_known_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that resemble a learned language; those without letters go, and long ones unlike all languages.

    Where no document has a language there is nothing to compare with, so all documents stay.
    """
    prototypes = language_id.learn(docs, F.lit(True))
    if not prototypes.languages:
        return docs
    clash = [F.col(c).alias(f"_own_{c}") for c in ("lang_pred", "score") if c in docs.columns]
    told = language_id.identify(docs.select("*", *clash), prototypes)
    kept = told.where((F.col("lang_pred") != language_id.UNKNOWN) & ((F.col("score") >= language_id.MIN_COSINE) | (F.length("text") < language_id.MIN_CHARS)))
    return kept.select(*[F.col(f"_own_{c}").alias(c) if c in ("lang_pred", "score") else F.col(c) for c in docs.columns])


def keep_one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates: the one with the least id."""
    return near_duplicates.keep_one(docs)


def drop_leaked(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item."""
    return decontamination.drop_leaks(docs, table(spark, sf_dir, "benchmark"))


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents; secrets in their texts are masked."""
    return secrets.redact_secrets(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every document, little-endian unsigned 32-bit, and their number."""
    return byte_bpe.encode_documents(docs).select("doc_id", (F.octet_length("ids") / 4).cast("long").alias("n_tokens"), "ids", F.sha2("decoded", 256).alias("decoded_sha256"))


STAGES = [
    ("language", keep_known_languages),
    ("near_duplicates", keep_one_of_each_group),
    ("decontamination", drop_leaked),
    ("secrets", mask_secrets),
    ("encode", encode),
]

#: Hyperdimensional profiles, minimum hashes, tilings and merges are beyond SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
