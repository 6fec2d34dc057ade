"""Five stages over documents; each stage's result is written as Parquet and read again as the next one's input.

Each stage takes (spark, docs, sf_dir) and sees all that its predecessor kept. All but the last return the columns of
documents; the last adds the mix's columns.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from perturblearn.llm import language_id, mixing, near_copies, secret_scan
from perturblearn.llm.common import load, materialize, release_memory
from perturblearn.llm.decontamination import decontaminate

#: Bytes of text in a shard of the decontamination: executors of the pipeline still hold what earlier stages have touched.
SHARD_BYTES = 2 << 20


def keep_known_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language can be told; those without letters go. Learns from the labelled documents at hand;
    where none is labelled, nothing can be told and all stay."""
    model = language_id.fit(docs, language_id.in_training())
    release_memory()  # what the driver has learned from
    if not model.languages:
        return docs
    found = language_id.identify(docs, model)
    return found.where(F.col("lang_pred") != language_id.UNKNOWN).select(*docs.columns)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, the one of smallest id, of each group linked by a resemblance of 0.8 or more in 5-word shingles."""
    return near_copies.deduplicate(docs)


def drop_benchmark_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without any window of the benchmark."""
    return decontaminate(docs, load(spark, sf_dir, "benchmark").select("item_id", "text"), shard_bytes=SHARD_BYTES)


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with each secret replaced; n_chars follows."""
    found = secret_scan.scan(docs, redact=True)
    changed = F.size("secrets") > 0
    columns = {"text": F.when(changed, F.col("redacted")).otherwise(F.col("text")), "n_chars": F.when(changed, F.char_length("redacted").cast("long")).otherwise(F.col("n_chars"))}
    return found.select(*[columns[c].alias(c) if c in columns else F.col(c) for c in docs.columns])


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents with the words that the mix takes of each."""
    return mixing.mix(docs)


STAGES = [
    ("language_id", keep_known_languages),
    ("simhash_near_dedup", drop_near_duplicates),
    ("benchmark_decontamination", drop_benchmark_passages),
    ("secret_scan", redact_secrets),
    ("mix_sources", mix_sources),
]
#: SQL can't express the classifiers; tests hold each stage against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
