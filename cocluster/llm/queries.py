"""The queries opN_<name> and their SQL. Each applies its operator to its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import sql
from .bbit_minhash import near_duplicate_groups
from .common import table
from .ego_join import near_duplicates
from .line_align import dedup_lines
from .packing import pack, tokenized_pieces
from .ppm import score_documents, train_mark
from .raking import mix
from .rule_ensemble import fit_quality, fold, score_quality
from .secrets import scan_secrets, secret_report
from .url_trie import filter_urls
from .va_file import top_k

# The url rules of the contract.
URL_RULES = (
    ("allow", "com", "/"),
    ("block", "example.com", "/en/"),
    ("allow", "www.example.com", "/en/"),
    ("block", "net", "/es/"),
    ("block", "net", "/fr/"),
)


def op1_ppm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_documents(table(spark, sf_dir, "documents").select("doc_id", "text"), train_mark(F.col("doc_id")))


def op2_rule_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = fit_quality(docs, table(spark, sf_dir, "labels"))
    return score_quality(docs, model).select("doc_id", (fold(F.col("doc_id")) == 0).alias("held_out"), "score", "predicted")


def op3_raked_mixture(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(table(spark, sf_dir, "documents"))


def op4_bbit_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicate_groups(table(spark, sf_dir, "documents"))


def vocabulary() -> dict[str, str]:
    """Where the public tokenizers lie: the parameters of ``tokenized_pieces``."""
    from cocluster import _tokenizer_assets

    return {"tokenizer_file": _tokenizer_assets.path("byte_bpe_50k.json"), "rank_file": _tokenizer_assets.path("byte_bpe_50k.tiktoken"), "pattern": _tokenizer_assets.PATTERN}


def op5_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(tokenized_pieces(table(spark, sf_dir, "documents"), **vocabulary()))


def op6_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_report(scan_secrets(table(spark, sf_dir, "documents")))


def op7_line_alignment(spark: SparkSession, sf_dir: str) -> DataFrame:
    cut = dedup_lines(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return cut.select("doc_id", "n_lines", "n_removed", "n_words_removed", "removed_lines", "text")


def op8_va_file_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    return top_k(vectors, vectors.where("vec_id % 100 = 0"))


def op9_grid_order_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "embeddings"))


def op10_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return filter_urls(table(spark, sf_dir, "pages").select("page_id", "url"), URL_RULES).select("page_id", "host", "path", "rule", "verdict")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_ppm_score": op1_ppm_score,
    "op2_rule_quality": op2_rule_quality,
    "op3_raked_mixture": op3_raked_mixture,
    "op4_bbit_minhash": op4_bbit_minhash,
    "op5_best_fit_packing": op5_best_fit_packing,
    "op6_secret_scan": op6_secret_scan,
    "op7_line_alignment": op7_line_alignment,
    "op8_va_file_topk": op8_va_file_topk,
    "op9_grid_order_join": op9_grid_order_join,
    "op10_url_filter": op10_url_filter,
}

SQL: dict[str, str] = {
    "op4_bbit_minhash": sql.NEAR_DOCUMENTS,
    "op6_secret_scan": sql.secrets(),
    "op8_va_file_topk": sql.TOP_K,
    "op9_grid_order_join": sql.NEAR_VECTORS,
    "op10_url_filter": sql.urls(URL_RULES),
}
