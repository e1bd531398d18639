"""The dealt operators as queries over whole tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from redundancy_lens.llm import byte_bpe, interleave, line_dedup, near_dups, packing, passages, pii, quality, secrets, token_files
from redundancy_lens.llm.shared import documents, materialise
from redundancy_lens.shipping import ship


#: Folder-independent names of the public vocabulary files; the operators take paths.
RANK_FILE = "byte_bpe_multi_50k.tiktoken"
FILE_VOCABULARY = "byte_bpe_50k.json"
PACK_VOCABULARY = "word_bpe_49k.json"
END_ID = 2

#: Pieces remembered in a generation where packing has the workers to itself; in the pipeline it shares them with other stages.
PACK_MEMO, SHARED_MEMO = 600_000, 150_000


def vocabulary(name: str) -> str:
    from redundancy_lens import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op3_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from redundancy_lens import _tokenizer_assets

    out = byte_bpe.encode_documents(documents(spark, sf_dir), vocabulary(RANK_FILE), _tokenizer_assets.PATTERN)
    return out.select(
        F.col("id").alias("doc_id"),
        (F.octet_length("ids") / 4).cast("long").alias("n_tokens"),
        F.sha2("ids", 256).alias("ids_sha256"),
        F.sha2("decoded", 256).alias("decoded_sha256"),
    )


def op4_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = interleave.documents_as_media(documents(spark, sf_dir))
    return out.select(F.col("id").alias("doc_id"), "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "pos", "caption")


def interleaved_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The raw pages as sequences: every item in its place, references resolved against the stored texts of ``documents``."""
    pages = ship(spark).read.parquet(f"{sf_dir}/pages.parquet")
    media = materialise(interleave.described(interleave.media_store(documents(spark, sf_dir))), "media-described")
    found = interleave.resolve(interleave.sequences(pages, "page_id"), media)
    return found.select(F.col("id").alias("page_id"), "pos", "kind", F.sha2("text", 256).alias("text_sha256"), "caption", "digest", "payload_sha256")


def op5_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = quality.judge_documents(documents(spark, sf_dir))
    return out.select(F.col("id").alias("doc_id"), "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = line_dedup.dedup_lines(documents(spark, sf_dir).select("doc_id", "text"))
    return out.select("row.doc_id", "n_lines", "n_dropped", F.sha2("kept", 256).alias("kept_sha256"))


def op7_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = token_files.tokens_on_disk(spark, documents(spark, sf_dir), vocabulary(FILE_VOCABULARY), END_ID)
    return out.select(F.col("id").alias("doc_id"), "start", "n_tokens", F.crc32("ids").alias("ids_crc32"))


def packed(docs: DataFrame, memo: int) -> DataFrame:
    out = packing.pack_documents(docs, vocabulary(PACK_VOCABULARY), END_ID, memo=memo)
    return out.select(F.col("id").alias("doc_id"), "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")


def op8_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packed(documents(spark, sf_dir), PACK_MEMO)


def _spelled(out: DataFrame, kinds: tuple[str, ...]) -> DataFrame:
    return out.select(F.col("id").alias("doc_id"), *(f"n_{k}" for k in kinds), F.sha2("base", 256).alias("base_sha256"), "spans")


def op1_passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = passages.remove_passages(documents(spark, sf_dir))
    return out.select(F.col("id").alias("doc_id"), "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))


def op2_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _spelled(pii.scan_personal(documents(spark, sf_dir)), pii.KINDS)


def op10_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _spelled(secrets.scan_secrets(documents(spark, sf_dir)), secrets.KINDS)


def op9_near_dups(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = near_dups.near_duplicates(documents(spark, sf_dir))
    return out.select(F.col("id").alias("doc_id"), "n_shingles", F.col("component").alias("component_id"), "kept")


QUERIES = {
    "op1_passages": op1_passages,
    "op2_personal_data": op2_personal_data,
    "op3_byte_bpe": op3_byte_bpe,
    "op4_media": op4_media,
    "op5_quality": op5_quality,
    "op6_line_dedup": op6_line_dedup,
    "op7_token_files": op7_token_files,
    "op8_packing": op8_packing,
    "op9_near_dups": op9_near_dups,
    "op10_secrets": op10_secrets,
    "interleaved_pages": interleaved_pages,
}
