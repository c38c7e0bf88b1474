"""Queries and SQL of the corpus operators, as the entry module registers them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import bpe, chat, fingerprints, licenses, line_dedup, mixing, ngram_join, oracles, pivots, quality, sharding


def _pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_segment_edit_join": line_dedup.op1_segment_edit_join,
        "op2_virtual_slots": sharding.op2_virtual_slots,
        "op3_byte_bpe": bpe.op3_byte_bpe,
        "op4_license_rules": licenses.op4_license_rules,
        "op5_pivot_index": pivots.op5_pivot_index,
        "op6_rare_features": fingerprints.op6_rare_features,
        "op7_byte_cnn": quality.op7_byte_cnn,
        "op8_chat_format": chat.op8_chat_format,
        "op9_source_mix": mixing.op9_source_mix,
        "op10_ngram_join": ngram_join.op10_ngram_join,
        "pipeline": _pipeline,
    }


def oracle_sql() -> dict[str, str]:
    return {"op1_segment_edit_join": oracles.LINE_DEDUP, "op5_pivot_index": oracles.PIVOT_INDEX, "op8_chat_format": oracles.CHAT_FORMAT, "op10_ngram_join": oracles.NGRAM_JOIN}
