"""The corpus pipeline: five stages over documents, each written as Parquet in the shared folder and read again.

toxicity and decontamination drop the documents that they reject, the n-gram join keeps one document of each
group, personal data is masked in the texts (n_chars follows), and the last stage adds the tokens.

Defined results: a null or empty text is not toxic, has no copies, no passages, no personal data and no tokens, so
it stays; a null doc_id is an id like others; repeated rows are copies of each other, of which one stays; of a
group the smallest doc_id stays, a null one only if there is no other; further columns, whatever their names, are
carried along, but n_tokens and ids of the last stage replace columns of these names; an empty table stays empty.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cellgraph.llm import bpe, decontaminate, ngram_join, personal_data, toxicity
from cellgraph.runtime.staging import in_files, stage


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose toxicity score is below one half."""
    model = toxicity.fit_toxicity(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    out = "toxicity"
    while out in map(str.lower, docs.columns):  # no column of the documents is touched
        out += "_"
    kept = toxicity.score_toxicity(docs, model, out=out).where(F.col(out) < 0.5).drop(out)
    return in_files(kept, docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group linked by n-gram similarity."""
    return in_files(ngram_join.keep_one(docs), docs)


def drop_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a benchmark passage."""
    return in_files(decontaminate.decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet")), docs)


def mask_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with personal data replaced by its kind."""
    masked = personal_data.mask(docs)
    masked = masked.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else masked
    return in_files(masked, docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with n_tokens and ids."""
    return in_files(bpe.encode_texts(docs), docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("near_duplicates", drop_near_copies),
    ("decontamination", drop_benchmark),
    ("personal_data", mask_personal_data),
    ("tokens", encode),
]

#: Compression, MinHash, the span model and BPE have no SQL form; tests/llm/test_pipeline.py has the brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages, one after the other, over the documents of ``sf_dir``."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, step in STAGES:
        docs = stage(step(spark, docs, sf_dir), f"pipeline-{name}")
    return docs
