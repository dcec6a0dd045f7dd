"""The operators as queries over whole tables, and their SQL for DuckDB."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import entropy_mix, line_rules, multi_index_hash, pii_spans, rank_profiles, rule_ensemble, sentencepiece_codec, simhash_vp, trie_counts, warc_zstd
from .common import documents


def op1_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sentencepiece_codec.digests(sentencepiece_codec.encode_decode(documents(spark, sf_dir).select("doc_id", "text"), check=True))


def op2_line_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = line_rules.clean_lines(documents(spark, sf_dir).select("doc_id", "text"))
    return found.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "kept_chars")


def op3_rule_ensemble(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "text")
    model = rule_ensemble.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return rule_ensemble.score(docs, model).select("doc_id", rule_ensemble.held_out("doc_id", 3, 1).alias("held_out"), "score", "predicted")


def op4_pii_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii_spans.digest(pii_spans.find_spans(documents(spark, sf_dir).select("doc_id", "text")))


def op5_rank_profiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "text", "lang")
    profiles = rank_profiles.learn(docs)
    return rank_profiles.identify(docs.select("doc_id", "text"), profiles).select("doc_id", rule_ensemble.held_out("doc_id", 4, 2).alias("held_out"), "lang_pred", "score")


def op6_entropy_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return entropy_mix.mix(documents(spark, sf_dir).select("doc_id", "text", "source")).select("doc_id", "size", "source_size", "target", "taken", "copies")


def op7_simhash_vp(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash_vp.near_duplicates(documents(spark, sf_dir).select("doc_id", "text"))
    return found.select("doc_id", simhash_vp.fingerprint_hex(F.col("fp")).alias("fingerprint"), "component_id")


def op8_warc_zstd(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc_zstd.archive_pages(spark.read.parquet(f"{sf_dir}/pages.parquet"))


def op9_multi_index_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return multi_index_hash.search(spark.read.parquet(f"{sf_dir}/embeddings.parquet"), F.col("vec_id") % 100 == 0)


def op10_trie_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return trie_counts.token_counts(documents(spark, sf_dir).select("doc_id", "text")).select("doc_id", "n_pretokens", "n_tokens", "score")


def queries() -> dict:
    return {f.__name__: f for f in (op1_sentencepiece, op2_line_rules, op3_rule_ensemble, op4_pii_spans, op5_rank_profiles, op6_entropy_mix, op7_simhash_vp, op8_warc_zstd, op9_multi_index_hash, op10_trie_counts)}


def oracle_sql() -> dict[str, str]:
    return {"op2_line_rules": line_rules.SQL, "op8_warc_zstd": warc_zstd.SQL}
