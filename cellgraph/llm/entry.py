"""Queries of this subpackage by name, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from cellgraph.llm import archive, bpe, cover_tree, decontaminate, language, ngram_join, personal_data, secrets, sharding, toxicity

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (ngram_join.op1_ngram_join, sharding.op2_shard, toxicity.op3_toxicity, cover_tree.op5_top_k, decontaminate.op7_decontaminate, language.op6_language, secrets.op4_secret_scan, personal_data.op8_personal_data, archive.op9_web_archive, bpe.op10_byte_bpe)
}
ORACLE_SQL: dict[str, str] = {"op1_ngram_join": ngram_join.OP1_SQL, "op5_top_k": cover_tree.OP5_SQL, "op9_web_archive": archive.OP9_SQL}
