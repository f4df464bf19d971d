"""The registered queries of the training-data operators: each applies one operator to its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from proxgraph.llm import ann_tiles, flac, html_region, mixing, neardup, packing, piece_counts, quality, secret_scan, token_store
from proxgraph.llm.shared import table


def tokenizer_file(name: str = "word_bpe_49k.json") -> str:
    from proxgraph import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_ann_tiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ann_tiles.search_every(table(spark, sf_dir, "embeddings"))


def op2_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op3_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicates(table(spark, sf_dir, "documents"))


def op4_flac_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return flac.media_digests(table(spark, sf_dir, "documents"))


def op5_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_store.store_tokens(spark, table(spark, sf_dir, "documents"), tokenizer_file())


def op6_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return piece_counts.count_tokens(table(spark, sf_dir, "documents"), tokenizer_file())


def op7_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(table(spark, sf_dir, "documents"))


def op8_compression_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.classify(spark, table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op9_html_region(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_region.main_text(table(spark, sf_dir, "pages"))


def op10_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_scan.scan(table(spark, sf_dir, "documents"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (op1_ann_tiles, op2_source_mix, op3_near_duplicates, op4_flac_media, op5_token_store, op6_token_counts, op7_best_fit_packing, op8_compression_quality, op9_html_region, op10_secret_scan)
}
ORACLES: dict[str, str] = {"op1_ann_tiles": ann_tiles.ORACLE, "op2_source_mix": mixing.ORACLE, "op3_near_duplicates": neardup.ORACLE}
