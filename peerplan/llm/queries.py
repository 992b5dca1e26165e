"""The query of each operator, with production parameters, over its whole table; and their SQL where it can say the same."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from peerplan.llm import decontaminate, fingerprint, jaccard_join, language, pii, quality, sentencepiece_scan, sharding, url_filter, wrapper_induction
from peerplan.llm.common import table

#: The rules that ``op1`` is asked to apply.
URL_RULES = ("block com/en/", "allow example.com/en/7", "allow net/de/", "block example.net/de/8", "block org/es/")
#: A public SentencePiece model; its path is a parameter.
PIECES = "/opt/tokenizers/piece_bpe_32k.model"


def op1_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages").select("page_id", "url")
    return url_filter.judge_urls(pages, url_filter.parse_rules(URL_RULES), id_col="page_id", url_col="url")


def op2_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = sharding.shard_documents(table(spark, sf_dir, "documents").select("doc_id", "text"), 24)
    return rows.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op3_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = pii.find_personal_data(table(spark, sf_dir, "documents").select("doc_id", "text"))
    count = lambda k: F.size(F.filter("base", lambda s: s["kind"] == k)).cast("bigint").alias(f"n_{k}")
    return found.select(
        "doc_id", *map(count, pii.KINDS), F.sha2(pii.span_list(F.col("base")), 256).alias("base_sha256"),
        pii.span_list(pii.by_place(F.concat("base", "added"))).alias("spans"), F.size("added").cast("bigint").alias("n_added"),
        (F.size("base") + F.size("added")).cast("bigint").alias("n_spans"),
    )


def op4_sentencepiece(spark: SparkSession, sf_dir: str, model_path: str = PIECES) -> DataFrame:
    model = sentencepiece_scan.PieceModel.from_file(model_path)
    encoded = sentencepiece_scan.encode_documents(table(spark, sf_dir, "documents").select("doc_id", "text"), model)
    return sentencepiece_scan.round_trips(encoded, model).drop("row")


def op5_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = wrapper_induction.extract_pages(table(spark, sf_dir, "pages").select("page_id", "url", "html"))
    return found.select(F.col("id").alias("page_id"), "url", "text", F.length("text").cast("bigint").alias("n_chars"))


def op6_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontaminate.find_contamination(table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "benchmark").select("item_id", "text"))
    return found.select(
        "doc_id", "n_words", "n_hit", F.size("items").cast("bigint").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated")
    )


def op7_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprint.fingerprint_with_edits(table(spark, sf_dir, "documents").select("doc_id", "text"))


def op8_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", *quality.COLUMNS)
    return quality.classify_documents(docs, table(spark, sf_dir, "labels"))


def held_out(doc_id):
    return F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    model = language.train_language_model(docs, F.coalesce(~held_out(F.col("doc_id")), F.lit(False)))
    found = language.predict_languages(docs.select("doc_id", "text"), model, "text")
    return found.select("doc_id", F.coalesce(held_out(F.col("doc_id")), F.lit(False)).alias("held_out"), "lang_pred", "score", "ambiguous")


def op10_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.jaccard_components(table(spark, sf_dir, "documents").select("doc_id", "text")).drop("row")


QUERIES = {f.__name__: f for f in (op1_url_filter, op2_sharding, op3_pii, op4_sentencepiece, op5_html_extraction, op6_decontamination, op7_fingerprints, op8_quality_classifier, op9_language_id, op10_jaccard_join)}
