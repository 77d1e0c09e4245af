"""The queries of this subpackage: each applies one operator, with production parameters, to its whole table."""

from __future__ import annotations

from graphletlab import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphletlab.llm import language_id, line_dedup, packing, quality_classifier, quality_rules, rank_bpe, shingle_join, suffix_dedup, token_records, topk_search
from graphletlab.session import scratch_path, write_scratch


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def op1_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
    encoded = rank_bpe.encode_documents(documents(spark, sf_dir), path, _tokenizer_assets.PATTERN, keep=["doc_id"])
    decoded = rank_bpe.decode_documents(encoded, path)
    return decoded.select("doc_id", F.size("ids").cast("long").alias("n_tokens"), F.sha2(F.array_join(F.col("ids").cast("array<string>"), " "), 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))


def op2_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    predicted = language_id.predict(docs.select("doc_id", "text"), language_id.train(docs), keep=["doc_id"])
    return predicted.select("doc_id", language_id.held_out().alias("held_out"), "lang_pred", "score", "rejected")


def op3_token_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder = scratch_path(spark, "token-records")
    token_records.write_records(documents(spark, sf_dir), folder, _tokenizer_assets.path("word_bpe_49k.json"), end_id=1)
    index = token_records.in_file_order(token_records.read_index(spark, folder))
    records = token_records.read_records(index, folder, ["doc_id", "start"])
    return token_records.checksum_rows(records.withColumn("n_tokens", F.size("ids").cast("long"))).select("doc_id", "start", "n_tokens", "ids_crc32")


def op4_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = topk_search.integer_vectors(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))
    return topk_search.top_k(vectors.where(F.col("vec_id") % 50 == 0), vectors, 5)


def op5_best_fit_packing(spark: SparkSession, sf_dir: str, capacity: int = 2048) -> DataFrame:
    pieces = packing.tokenize_pieces(documents(spark, sf_dir), _tokenizer_assets.path("byte_bpe_50k.json"), end_id=0, capacity=capacity)
    packed = packing.pack_pieces(write_scratch(pieces, "pieces"), capacity)
    return packed.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


def op6_shingle_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shingle_join.near_components(documents(spark, sf_dir), n=4, percent=85)


def op7_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "text")
    applied = line_dedup.apply_bitmaps(docs, line_dedup.keep_bitmaps(docs), keep=["doc_id"])
    return applied.select("doc_id", "n_lines", "n_dropped", F.sha2("kept_text", 256).alias("kept_sha256"))


def op8_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "source", "text")
    judged = write_scratch(quality_rules.with_rules(quality_rules.document_counts(docs, keep=["doc_id", "source"])), "rule-counts")
    joined = quality_rules.join_verdicts(judged, quality_rules.host_verdicts(judged))
    return joined.select("doc_id", *quality_rules.COUNTS, "base_failed", "kept")


def op9_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    stats = write_scratch(quality_classifier.document_statistics(documents(spark, sf_dir).select("doc_id", "text"), keep=["doc_id"]), "statistics")
    model = quality_classifier.train(stats, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return quality_classifier.classify(stats.withColumn("held_out", quality_classifier.held_out()), model, ["doc_id", "held_out"])


def op10_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    spans = suffix_dedup.repeated_spans(documents(spark, sf_dir))
    return spans.select("doc_id", "start_word", "end_word", (F.col("end_word") - F.col("start_word")).alias("n_words"), "is_first")


QUERIES = {f.__name__: f for f in (op1_byte_bpe, op2_language_id, op3_token_records, op4_exact_top_k, op5_best_fit_packing, op6_shingle_join, op7_line_dedup, op8_quality_rules, op9_quality_classifier, op10_suffix_dedup)}
