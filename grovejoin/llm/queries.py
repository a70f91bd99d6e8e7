"""The registered queries of this subpackage: thin digests over the operators, and their SQL where it can say the same."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chat, licenses, media, packing, pieces, quality, sharding, simhash, toxicity, warc


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tokenizer_file(name: str = "word_bpe_49k.json") -> str:
    from grovejoin import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_monotone_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents, tokenized and packed into windows of at most 4096 tokens."""
    return packing.pack_documents(table(spark, sf_dir, "documents"), tokenizer_file())


def op2_content_addressed_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All pages written to a content-addressed archive and read back."""
    return warc.read_index(warc.write_archive(table(spark, sf_dir, "pages")))


def op3_license_templates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Base phrases and template automata over all documents."""
    return licenses.scan_documents(table(spark, sf_dir, "documents")).drop("spans")


def op4_piece_lattice(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every distinct word of all documents, encoded and decoded through the piece lattice."""
    got = pieces.encode_vocabulary(table(spark, sf_dir, "documents"), tokenizer_file("piece_bpe_32k.model"))
    spelled = F.translate("word", pieces.SPACE, " ")
    return got.select("word", "occurrences", F.size("ids").cast("long").alias("n_ids"), F.array_join(F.col("ids").cast("array<string>"), " ").alias("ids"), (F.col("decoded") == spelled).alias("round_trip"))


def op4_document_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document encoded: the number and digest of its ids in order, and whether they decode to its whole text."""
    return pieces.document_digests(table(spark, sf_dir, "documents"), tokenizer_file("piece_bpe_32k.model"))


def op5_gated_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Toxicity of every document, fitted on a bounded sample of labelled rows."""
    return toxicity.toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op6_mpeg_frames(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents stored as MPEG audio frames, parsed and read back."""
    return media.media_features(table(spark, sf_dir, "documents"))


def op7_line_frequency(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Base counts and the line-frequency verdict for all documents, lines counted by distinct documents of the host."""
    return quality.verdicts(table(spark, sf_dir, "documents")).drop("source", "text_hash")


def op7_text_frequency(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The verdicts with lines counted by distinct texts of the host."""
    return quality.verdicts(table(spark, sf_dir, "documents"), limit_documents=None).drop("source", "text_hash")


def op7_clean_texts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every kept document's text without the lines above limits: words removed, digest and length."""
    got = quality.clean_documents(table(spark, sf_dir, "documents").select("doc_id", "source", "text"), removed_column="removed_words")
    return got.select("doc_id", "removed_words", F.sha2(F.coalesce("text", F.lit("")), 256).alias("text_sha256"), F.length(F.coalesce("text", F.lit(""))).cast("long").alias("n_chars"))


def op8_simhash_vantage(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprint and component of every document."""
    return simhash.near_duplicates(table(spark, sf_dir, "documents")).select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op9_prefix_targets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every assistant turn as an example of its own, read back from the formatted output."""
    told = "</s>[INST] ok [/INST]"
    extra = spark.createDataFrame([(-7, 0, "user", told), (-7, 1, "assistant", told)], "conv_id long, turn long, role string, text string")
    given = table(spark, sf_dir, "conversations").select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), "role", "text")
    return chat.digests(chat.render(given.unionByName(extra)))


OP9_SQL = r"""
WITH given AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL VALUES (-7, 0, 'user', '</s>[INST] ok [/INST]'), (-7, 1, 'assistant', '</s>[INST] ok [/INST]')
), sized AS (
  SELECT *, length(regexp_replace(regexp_replace(regexp_replace(role, '\\', '\\\\', 'g'), '<(\||/?s>)', '<\\\1', 'g'), '\[(/?INST\])', '[\\\1', 'g')) AS role_chars,
    length(regexp_replace(regexp_replace(regexp_replace(text, '\\', '\\\\', 'g'), '<(\||/?s>)', '<\\\1', 'g'), '\[(/?INST\])', '[\\\1', 'g')) AS text_chars
  FROM given
)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  coalesce(length(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant')), 0) AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  CAST(sum(role_chars + text_chars + 23) AS BIGINT) AS formatted_chars,
  count(*) FILTER (role = 'assistant') AS n_examples
FROM sized GROUP BY conv_id
"""


def op10_byte_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents in 8 contiguous shards of near-equal bytes."""
    return sharding.shard_documents(table(spark, sf_dir, "documents"), 8).select(
        "doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard")
    )


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {"op1_monotone_packing": op1_monotone_packing, "op2_content_addressed_warc": op2_content_addressed_warc, "op4_piece_lattice": op4_piece_lattice, "op4_document_ids": op4_document_ids, "op5_gated_toxicity": op5_gated_toxicity, "op6_mpeg_frames": op6_mpeg_frames, "op3_license_templates": op3_license_templates, "op7_line_frequency": op7_line_frequency, "op7_text_frequency": op7_text_frequency, "op7_clean_texts": op7_clean_texts, "op8_simhash_vantage": op8_simhash_vantage, "op9_prefix_targets": op9_prefix_targets, "op10_byte_shards": op10_byte_shards}


def oracle_sql() -> dict[str, str]:
    return {"op2_content_addressed_warc": warc.ORACLE_SQL, "op3_license_templates": licenses.oracle_sql(), "op7_line_frequency": quality.document_oracle_sql(), "op7_text_frequency": quality.oracle_sql(), "op7_clean_texts": quality.clean_oracle_sql(), "op9_prefix_targets": OP9_SQL}
