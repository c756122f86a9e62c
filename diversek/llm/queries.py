"""The queries of this folder: each applies its operator to its whole table and derives the contract's columns."""

from __future__ import annotations

from collections.abc import Callable

from diversek import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, langmodel, language, media, packing, pii, simhash, substring, topk, warc
from .common import table, written


def op1_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = substring.deduplicate(table(spark, sf_dir, "documents"))
    return found.select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))


def op2_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    pieces = packing.pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))
    return pieces.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")


def op3_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    coded = bpe.encode_texts(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)
    return coded.select("doc_id", "n_tokens", F.sha2("ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))


def op4_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    documents = table(spark, sf_dir, "documents")
    return langmodel.score(documents, F.crc32(F.col("doc_id").cast("string").cast("binary")) % 7 == 2)


def op5_exact_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk.top_k(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0)


def op6_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    documents = table(spark, sf_dir, "documents")
    held_out = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0
    return language.learned(documents.withColumn("held_out", F.coalesce(held_out, F.lit(False))), F.col("held_out"), ["doc_id", "held_out"])


def op7_pii_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = pii.surrogates(table(spark, sf_dir, "documents"), key="the query's own key")
    return found.select("doc_id", "text", "n_entities", F.array_join("kinds", ",").alias("kinds"))


def op8_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    marked = simhash.near_duplicates(table(spark, sf_dir, "documents"))
    digits = F.lower(F.hex("fp"))  # the lowest byte first
    return marked.select("doc_id", F.concat(*(F.substring(digits, k, 2) for k in range(15, 0, -2))).alias("fingerprint"), "component_id")


def op9_media_sniffing(spark: SparkSession, sf_dir: str) -> DataFrame:
    stored = written(media.as_samples(table(spark, sf_dir, "documents")), "media")
    stored = stored.withColumn("media_bytes", F.octet_length("media").cast("bigint")).withColumn("media_sha256", F.sha2("media", 256))
    read = media.read_samples(stored, ["doc_id", "n_bytes", "media_bytes", "media_sha256"])
    return read.select(
        "doc_id", "n_bytes", F.octet_length("payload").cast("bigint").alias("payload_bytes"), F.sha2("payload", 256).alias("payload_sha256"),
        F.crc32(F.expr("substring(payload, greatest(octet_length(payload) - 31, 1), 32)")).alias("tail_crc32"), "media_bytes", "media_sha256", "feature",
        F.size("carved").alias("n_carved"), F.transform("carved", lambda c: F.sha2(c["bytes"], 256)).alias("carved_sha256"),
    )


def op10_warc_salvage(spark: SparkSession, sf_dir: str) -> DataFrame:
    read = warc.archived(table(spark, sf_dir, "pages"))
    return read.filter("kind <> 'gap'").select("page_id", "payload_bytes", "payload_digest", F.col("kind").alias("record_type"), "refers_to")


#: A hexadecimal SHA-1 as base32, for DuckDB: four bits a digit, five bits a letter.
_BASE32 = """list_aggregate(list_transform(range(32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + list_sum(list_transform(range(5), lambda b:
    (2 ** (4 - b))::INT * ((instr('0123456789abcdef', substr(h, 1 + ((5 * i + b) // 4)::INT, 1)) - 1) // (2 ** (3 - (5 * i + b) % 4))::INT % 2)))::INT, 1)), 'string_agg', '')"""

ORACLES = {
    "op1_substring_dedup": r"""
        WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents),
             w AS (SELECT doc_id, s, array_to_string(ws[s + 1 : s + 20], ' ') AS seq FROM d, LATERAL (SELECT unnest(range(len(ws) - 19)) AS s)),
             r AS (SELECT doc_id, s FROM (SELECT *, row_number() OVER (PARTITION BY seq ORDER BY doc_id, s) AS nth FROM w) WHERE nth > 1),
             g AS (SELECT doc_id, list(DISTINCT p) AS gone FROM (SELECT doc_id, unnest(range(s, s + 20)) AS p FROM r) GROUP BY doc_id),
             k AS (SELECT d.doc_id, unnest(ws) AS word, unnest(range(len(ws))) AS pos FROM d WHERE len(ws) > 0),
             left_ AS (SELECT k.doc_id, string_agg(word, ' ' ORDER BY k.pos) AS kept, count(*) AS m FROM k
                       LEFT JOIN (SELECT doc_id, unnest(gone) AS pos FROM g) x ON k.doc_id = x.doc_id AND k.pos = x.pos WHERE x.pos IS NULL GROUP BY k.doc_id)
        SELECT d.doc_id, len(ws)::BIGINT AS n_words, (len(ws) - coalesce(m, 0))::BIGINT AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256
        FROM d LEFT JOIN left_ ON d.doc_id = left_.doc_id""",
    "op5_exact_topk": """
        WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)) AS e FROM embeddings
                   WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
             s AS (SELECT q.vec_id AS query_id, p.vec_id, list_inner_product(q.e, p.e)::BIGINT AS score FROM v q JOIN v p ON p.vec_id <> q.vec_id WHERE q.vec_id % 50 = 0)
        SELECT query_id, rank::INTEGER AS rank, vec_id, score
        FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s) WHERE rank <= 5""",
    "op10_warc_salvage": f"""
        WITH p AS (SELECT page_id, octet_length(encode(coalesce(html, ''))) AS n, sha1(coalesce(html, '')) AS h FROM pages),
             q AS (SELECT *, max(page_id) OVER (PARTITION BY h) AS top FROM p)
        SELECT page_id, n::BIGINT AS payload_bytes, {_BASE32} AS payload_digest,
               CASE WHEN page_id = top THEN 'response' ELSE 'revisit' END AS record_type,
               CASE WHEN page_id = top THEN NULL ELSE top END AS refers_to FROM q""",
}


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_substring_dedup, op2_packing, op3_byte_bpe, op4_lm_scoring, op5_exact_topk, op6_language_id, op7_pii_surrogates, op8_simhash, op9_media_sniffing, op10_warc_salvage)}


def oracle_sql() -> dict[str, str]:
    return dict(ORACLES)
