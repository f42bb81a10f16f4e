"""The registered queries of the corpus operators and, where SQL can say the same, their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..storage import scratch_path
from . import exact_repeats, exact_topk, mixing, page_text, pii, piece_codec, quality_gam, shingle_forest, telephony, token_counts
from .common import table


def model_path(name: str = "piece_bpe_32k.model") -> str:
    from pathplan import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_telephony_audio(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The media go to a table in the shared folder and are read back; the resampled PCM is a column of the result."""
    stored = telephony.write_media(telephony.store_media(table(spark, sf_dir, "documents")), scratch_path(spark, "media"))
    return telephony.digest(telephony.read_media(stored))


def op2_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return piece_codec.digest(piece_codec.round_trip(table(spark, sf_dir, "documents"), model_path()))


def op3_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.digest(pii.find_pii(table(spark, sf_dir, "documents")))


def op4_quality_gam(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    scored = quality_gam.score_texts(docs, quality_gam.train(docs, labels))
    return scored.select("doc_id", quality_gam.held_out().alias("held_out"), "score", (F.col("score") >= quality_gam.THRESHOLD).cast("int").alias("predicted"))


def op5_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.digest(mixing.plan_mix(table(spark, sf_dir, "documents").select("doc_id", "text", "source"), text_col="text"))


def op6_exact_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_topk.exact_top_k(table(spark, sf_dir, "embeddings"))


def op7_shingle_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shingle_forest.near_duplicates(table(spark, sf_dir, "documents"))


def op8_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.count_tokens(table(spark, sf_dir, "documents"), model_path())


def op9_exact_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_repeats.remove_repeats(table(spark, sf_dir, "documents"))


def op10_page_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return page_text.extract_text(table(spark, sf_dir, "pages")).withColumn("n_chars", F.char_length("text").cast("long"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (op1_telephony_audio, op2_sentencepiece, op3_pii, op4_quality_gam, op5_mixing, op6_exact_topk, op7_shingle_join, op8_token_counts, op9_exact_repeats, op10_page_text)}

ORACLE_SQL: dict[str, str] = {"op5_mixing": mixing.ORACLE_SQL, "op6_exact_topk": exact_topk.ORACLE_SQL}
