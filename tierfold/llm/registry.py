"""The queries of this subpackage, and the SQL of those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from tierfold.llm import bpe, decontam, extract, maxscore, ngram_join, pii, secrets, sharding, toxicity, warc


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_pii": pii.op1_pii,
        "op2_warc": warc.op2_warc,
        "op3_ngram_join": ngram_join.op3_ngram_join,
        "op4_toxicity": toxicity.op4_toxicity,
        "op5_extract": extract.op5_extract,
        "op6_sharding": sharding.op6_sharding,
        "op7_maxscore": maxscore.op7_maxscore,
        "op8_decontam": decontam.op8_decontam,
        "op9_secrets": secrets.op9_secrets,
        "op10_bpe": bpe.op10_bpe,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op2_warc": warc.OP2_SQL,
        "op3_ngram_join": ngram_join.OP3_SQL,
        "op7_maxscore": maxscore.OP7_SQL,
    }
