"""The registered queries over the given tables and their SQL, where SQL can express them."""

from __future__ import annotations

from perturblearn import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from perturblearn.llm import context_tree, decontamination, language_id, license_scan, mixing, repeats, secret_scan, simhash, token_counts, winnowing
from perturblearn.llm.common import load

TOKENIZER = "piece_bpe_32k.model"


def op1_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    counted = token_counts.count_tokens(docs, _tokenizer_assets.path(TOKENIZER))
    return counted.select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > 4096).alias("over_limit"))


def op2_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", "source", "text")
    return mixing.mix(docs).select("doc_id", "size", "source_size", "target", "taken")


def op3_scan_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", "source", "text")
    found = secret_scan.scan(docs)
    told = F.array_join(F.transform("secrets", lambda c: F.concat_ws(":", c["start"].cast("string"), F.length(c["candidate"]).cast("string"), c["kind"])), ",")
    return found.select("doc_id", "n_candidates", F.size("secrets").cast("long").alias("n_secrets"), told.alias("secrets"), F.coalesce(F.round(F.array_max(F.transform("secrets", lambda c: c["score"])), 6), F.lit(0.0)).alias("top_score"))


def op4_score_texts(spark: SparkSession, sf_dir: str) -> DataFrame:
    learns = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 10 != 0, F.lit(False))
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    scored = context_tree.score(docs.withColumn("held_out", ~learns), ~F.col("held_out"))
    return scored.select("doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score")


def op5_winnow_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = winnowing.compare_with_edits(load(spark, sf_dir, "documents").select("doc_id", "text"))
    own, edited, following = (winnowing.hashes(F.col(c)) for c in ("picked", "edited_picked", "next_picked"))
    hashed = found.select("doc_id", "n_chars", F.sha2("edited", 256).alias("edited_sha256"), own.alias("own"), edited.alias("edited"), following.alias("following"), winnowing.positions(F.col("picked")).alias("places"))
    return hashed.select("doc_id", "n_chars", "edited_sha256", winnowing.as_text(F.col("own")).alias("fingerprint"), winnowing.as_text(F.col("edited")).alias("edited_fingerprint"), winnowing.likeness(F.col("own"), F.col("edited")).alias("near_edited"), winnowing.likeness(F.col("own"), F.col("following")).alias("near_next"), F.array_join("places", ",").alias("positions"))


def op6_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    marked = decontamination.mark(docs, load(spark, sf_dir, "benchmark").select("item_id", "text"))
    return marked.select("doc_id", "n_words", "n_hit", F.size("hit_items").cast("long").alias("n_items"), F.sha2(F.array_join("hit_items", ","), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"))


def op7_simhash_classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(load(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op8_remove_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = repeats.remove_repeats(load(spark, sf_dir, "documents").select("doc_id", "text"), digest=True, passage=repeats.PASSAGE)
    return found.select("doc_id", "n_bytes", "n_removed", F.floor(F.size("spans") / 2).cast("long").alias("n_spans"), F.col("kept").alias("kept_sha256"), "n_passage")


def op9_identify_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    model = language_id.fit(docs, language_id.in_training())
    found = language_id.identify(docs.select("doc_id", "text"), model)
    return found.select("doc_id", F.coalesce(~language_id.in_training(), F.lit(True)).alias("held_out"), "lang_pred", "score", "ambiguous")


def op10_scan_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = license_scan.scan(load(spark, sf_dir, "documents").select("doc_id", "text"))
    told = F.array_join(F.transform("licenses", lambda x: F.concat_ws(":", x["license"], x["first_word"].cast("string"), x["end_word"].cast("string"))), ",")
    return found.select("doc_id", F.size("licenses").cast("long").alias("n_licenses"), told.alias("licenses"), F.coalesce(F.array_max(F.transform("licenses", lambda x: x["containment"])), F.lit(0.0)).alias("top_containment"))


def queries() -> dict:
    return {
        "op1_token_counts": op1_token_counts,
        "op2_mix_sources": op2_mix_sources,
        "op3_scan_secrets": op3_scan_secrets,
        "op4_score_texts": op4_score_texts,
        "op5_winnow_fingerprints": op5_winnow_fingerprints,
        "op6_decontaminate": op6_decontaminate,
        "op7_simhash_classes": op7_simhash_classes,
        "op8_remove_repeats": op8_remove_repeats,
        "op9_identify_language": op9_identify_language,
        "op10_scan_licenses": op10_scan_licenses,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op2_mix_sources": mixing.ORACLE.format(docs="documents"),
        "op6_decontaminate": decontamination.ORACLE,
    }
