"""The registered queries of this subpackage: one opN_<name> per operator, applied to a whole table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from closeset.llm import oracles, url_filter


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_learned_partitions(spark: SparkSession, sf_dir: str) -> DataFrame:
    from closeset.llm.ann import nearest

    table = _table(spark, sf_dir, "embeddings")
    return nearest(table, table.where("vec_id % 100 = 0"), k=10)


def op2_cross_entropy_difference(spark: SparkSession, sf_dir: str) -> DataFrame:
    from closeset.llm.word_lm import score

    return score(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"))


def op3_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from closeset.llm.minhash import near_duplicates

    return near_duplicates(_table(spark, sf_dir, "documents"), k=3, percent=85)


def op4_robust_outliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    from closeset.llm.quality_rules import quality

    return quality(_table(spark, sf_dir, "documents"))


def op5_fused_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    from closeset.llm.langid import identify_documents

    return identify_documents(_table(spark, sf_dir, "documents"))


def language_of_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    from closeset.llm.langid import identify_pages

    return identify_pages(_table(spark, sf_dir, "pages"))


def op6_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from closeset import _tokenizer_assets

    from closeset.llm.packing import pack

    return pack(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"), added_tokens=True)


def op7_link_graph_urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    from closeset.llm.url_filter import filter_urls

    return filter_urls(_table(spark, sf_dir, "pages"))


def op8_sentencepiece_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    from closeset import _tokenizer_assets

    from closeset.llm.sp_codec import encode

    return encode(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"), ids=False)


def op9_warc_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    from closeset.llm.warc import round_trip

    return round_trip(_table(spark, sf_dir, "pages"))


def op10_neighbour_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from closeset.llm.knn_quality import score

    return score(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"))


QUERIES = {f.__name__: f for f in (op1_learned_partitions, op2_cross_entropy_difference, op3_minhash_near_dedup, op4_robust_outliers, op5_fused_language_id, language_of_pages, op6_best_fit_packing, op7_link_graph_urls, op8_sentencepiece_codec, op9_warc_round_trip, op10_neighbour_quality)}
ORACLES: dict[str, str] = {
    "op3_minhash_near_dedup": oracles.near_duplicates(3, 85),
    "op4_robust_outliers": oracles.robust_outliers(),
    "op7_link_graph_urls": url_filter.oracle_sql(),
    "op9_warc_round_trip": oracles.warc_round_trip(),
}
