"""The thin queries over the ten operators, with their SQL where SQL can say them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trendwatch.llm.common import Workspace, crc32_mod, read_table
from trendwatch.llm.exact_dedup import exact_dedup
from trendwatch.llm.language import identify_languages
from trendwatch.llm.multiset_hash import fingerprint_edits
from trendwatch.llm.packing import pack
from trendwatch.llm.piece_codec import encode_digests
from trendwatch.llm.quality import fit_quality, score_quality
from trendwatch.llm.repeat_removal import remove_repeats
from trendwatch.llm.simhash import simhash_components
from trendwatch.llm.token_files import read_token_files, write_token_files
from trendwatch.llm.warc import read_warc, write_warc


def op1_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    return exact_dedup(docs, Workspace(spark, "op1")).select("doc_id", "keep_id", "group_size", "kept", "text_sha256")


OP1_SQL = """
WITH d AS (
  SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS t FROM documents
)
SELECT doc_id,
       max(doc_id) OVER (PARTITION BY t) AS keep_id,
       count(*) OVER (PARTITION BY t) AS group_size,
       doc_id = max(doc_id) OVER (PARTITION BY t) AS kept,
       sha256(t) AS text_sha256
FROM d
"""


def op2_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    return remove_repeats(docs, Workspace(spark, "op2"), with_text=False).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")


def op3_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprint_edits(read_table(spark, sf_dir, "documents"))


def op4_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return identify_languages(read_table(spark, sf_dir, "documents"))


def op6_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    found = simhash_components(docs, Workspace(spark, "op6"))
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def op7_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    model = fit_quality(docs, read_table(spark, sf_dir, "labels"))
    rows = docs.select(F.col("doc_id"), (crc32_mod(F.col("doc_id"), 5) == 0).alias("held_out"), F.col("text").alias("_text"))
    return score_quality(rows, model).select("doc_id", "held_out", "score", "predicted")


def tokenizer_file(name: str) -> str:
    from trendwatch import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def op5_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    return encode_digests(docs, Workspace(spark, "op5"), tokenizer_file("piece_bpe_32k.model"))


def op8_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    return pack(docs, Workspace(spark, "op8"), tokenizer_file("word_bpe_49k.json"))


def op9_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    ws = Workspace(spark, "op9")
    path = write_warc(read_table(spark, sf_dir, "pages"), ws)
    return read_warc(spark, path, ws, with_payload=False).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


OP9_SQL = """
WITH p AS (
  SELECT page_id, coalesce(html, '') AS h, octet_length(encode(coalesce(html, ''))) AS n FROM pages
), b AS (
  SELECT page_id, h, n, max(page_id) OVER (PARTITION BY h) AS best FROM p
)
SELECT page_id,
       CAST(n AS BIGINT) AS payload_bytes,
       sha1(h) AS payload_digest,
       CASE WHEN n >= 1000 AND page_id <> best THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN n >= 1000 AND page_id <> best THEN best END AS refers_to
FROM b
"""


def op10_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    return read_token_files(write_token_files(docs, Workspace(spark, "op10"), tokenizer_file("byte_bpe_50k.json")))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_exact_dedup": op1_exact_dedup,
        "op2_suffix_array_dedup": op2_suffix_array_dedup,
        "op3_fingerprints": op3_fingerprints,
        "op4_language_id": op4_language_id,
        "op5_sentencepiece": op5_sentencepiece,
        "op6_simhash_near_dedup": op6_simhash_near_dedup,
        "op7_quality_classifier": op7_quality_classifier,
        "op8_packing": op8_packing,
        "op9_warc": op9_warc,
        "op10_token_files": op10_token_files,
    }


def oracle_sql() -> dict[str, str]:
    return {"op1_exact_dedup": OP1_SQL, "op9_warc": OP9_SQL}
