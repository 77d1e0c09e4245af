"""A training corpus from `documents`: five stages, each written as Parquet and read again as the next one's input.

Stages take any extra columns along. Where a text changes, n_chars follows. Documents with null ids pass the
stages that compare documents unchanged; rows that repeat an id stay or go together. Empty tables pass as such.
"""

from __future__ import annotations

from graphletlab import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphletlab.llm import line_dedup, packing, quality_rules, shingle_join, suffix_dedup
from graphletlab.session import write_and_clear, write_scratch

#: Words of a shingle and the similarity in percent from which documents are near duplicates; tokens of a sequence.
SHINGLE_WORDS, SIMILAR_PERCENT, SEQUENCE_TOKENS = 5, 80, 2048
#: Ids of dropped documents that are broadcast at most.
BROADCAST_IDS = 500_000
#: Bytes of text that the last stage encodes at a time: half of what a query alone takes, since the heap of earlier stages stands beside it.
SLICE_BYTES = 4 << 20

#: SQL can't express the stages' tokens.
ORACLE_SQL = None


def _with_text(docs: DataFrame, text) -> DataFrame:
    """docs with another text, its columns in order and of their types."""
    types = {f.name: f.dataType for f in docs.schema.fields}
    changed = {"text": text, "n_chars": F.length(text)}
    return docs.withColumns({c: x.cast(types[c]) for c, x in changed.items() if c in types})


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the rules on them or on their host reject go."""
    rules = list(quality_rules.rules())
    counts = quality_rules.with_rules(quality_rules.document_counts(docs.select("source", "text"), keep=["source"]))
    by_host = write_scratch(counts.groupBy("source", *rules).agg(F.count("*").alias("n_docs")), "host-counts")
    rows = docs.select(F.struct(*docs.columns).alias("__row"), "source", "text")  # so that no extra column clashes
    judged = quality_rules.with_rules(quality_rules.document_counts(rows, keep=["__row", "source"]))
    return quality_rules.join_verdicts(judged, quality_rules.host_verdicts(by_host, failed=tuple(rules), weight="n_docs")).where("kept").select("__row.*")


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that an earlier document holds go."""
    applied = line_dedup.apply_bitmaps(docs, line_dedup.keep_bitmaps(docs), kept="__kept", keep=[c for c in docs.columns if c != "text"])
    return _with_text(applied.withColumnRenamed("__kept", "text").select(*docs.columns), F.col("text"))


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near duplicates the document with the smallest id stays."""
    found = shingle_join.near_components(docs, SHINGLE_WORDS, SIMILAR_PERCENT)
    gone = write_scratch(found.where(F.col("doc_id") != F.col("component_id")).select(F.col("doc_id").alias("__gone")).distinct(), "near-duplicates")
    if gone.count() <= BROADCAST_IDS:
        gone = F.broadcast(gone)
    return docs.join(gone, docs["doc_id"].cast("bigint") == F.col("__gone"), "left_anti").select(*docs.columns)


def passage_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages that an earlier document holds are cut out."""
    return _with_text(suffix_dedup.cut_spans(docs, suffix_dedup.repeated_spans(docs)), F.col("text"))


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The sequences that training reads: which piece of which document lies where."""
    pieces = packing.tokenize_pieces(docs, _tokenizer_assets.path("byte_bpe_50k.json"), end_id=0, capacity=SEQUENCE_TOKENS, slice_bytes=SLICE_BYTES)
    packed = packing.pack_pieces(write_scratch(pieces, "pieces"), SEQUENCE_TOKENS)
    return packed.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


STAGES = [
    ("quality_rules", quality_stage),
    ("line_dedup", line_stage),
    ("ngram_jaccard_join", near_duplicate_stage),
    ("suffix_array_dedup", passage_stage),
    ("best_fit_packing", packing_stage),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = write_and_clear(lambda stage=stage, docs=docs: stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
