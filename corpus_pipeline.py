"""From raw documents to packed sequences: language, near-duplicates, repeated substrings, personal data, packing.

Each stage takes the documents that its predecessor kept, as they were written and read again, and works on all of
them. All but the last return the columns of documents.
"""

from __future__ import annotations

from diversek import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from diversek.llm import language, packing, pii, simhash, substring
from diversek.llm.common import written


def of_a_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a recognisable language, by a model of the labelled ones; a missing label is filled in."""
    own = docs.select(*(F.col(c).alias(f"own_{c}") for c in docs.columns))
    found = language.identify(own, language.train(docs), own.columns, text_col="own_text").filter(F.col("lang_pred") != language.UNDECIDED)
    return found.withColumn("own_lang", F.coalesce("own_lang", "lang_pred")).select(*(F.col(f"own_{c}").alias(c) for c in docs.columns))


def one_of_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near copies (five words, a similarity of 0.8) the document with the least id."""
    return simhash.one_of_each(docs).select(*docs.columns)


def without_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without the stretches of 20 words and more that an earlier place has as well."""
    own = docs.select(*(F.col(c).alias(f"own_{c}") for c in docs.columns))
    others = [c for c in own.columns if c not in ("own_doc_id", "own_text")]
    found = substring.deduplicate(own, id_col="own_doc_id", text_col="own_text", keep=tuple(others)).withColumn("own_text", F.col("rest"))
    return found.select(*(F.col(f"own_{c}").alias(c) for c in docs.columns)).withColumn("n_chars", F.length("text").cast("bigint"))


def with_surrogates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts with surrogates in place of personal data and secrets."""
    new = pii.surrogates(docs.select(*(F.col(c).alias(f"own_{c}") for c in docs.columns)), key="the pipeline's own key", id_col="own_doc_id", text_col="own_text")
    return new.select(*(F.col(f"own_{c}").alias(c) for c in docs.columns)).withColumn("n_chars", F.length("text").cast("bigint"))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the documents' ids in sequences of at most 4096."""
    pieces = packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"))
    return pieces.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")


STAGES = [("language", of_a_language), ("near_copies", one_of_near_copies), ("substrings", without_repeats), ("personal_data", with_surrogates), ("packing", packed)]

#: Tokenising, fingerprints and keyed surrogates are beyond SQL; tests/llm compares the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = written(docs, f"stage-{name}")
    return docs
