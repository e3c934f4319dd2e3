"""Five stages from raw documents to packed sequences; each works on all that its predecessor kept.

Null or empty texts go through every stage; rows without an id stay; repeated rows are one class of near copies, of which one stays;
ties go to the smaller id; an empty table gives empty tables; further columns go along untouched, whatever their names.
"""

from __future__ import annotations

from gridrules import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridrules.llm import packing, pii, similar, substring_dedup, toxicity
from gridrules.runtime import written


def _counted(docs: DataFrame) -> DataFrame:
    """n_chars follows the text."""
    return docs.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else docs


def toxicity_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose highest window is below the threshold stay; those with no text score 0 and stay."""
    return toxicity.clean(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def simhash_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class at five-word similarity of 0.8 or more stays, that with the smallest id."""
    return similar.representatives(docs)


def suffix_array_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Bytes of 50-byte strings that also start in a smaller document go; every document stays."""
    return _counted(substring_dedup.deduplicate(docs))


def pii_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data is replaced by its kind in brackets."""
    return _counted(pii.redact(docs))


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sequences of 1,024 tokens, one row per piece."""
    return packing.pack(docs, _tokenizer_assets.path("byte_bpe_50k.json"))


STAGES = [
    ("toxicity", toxicity_stage),
    ("simhash", simhash_stage),
    ("suffix_array", suffix_array_stage),
    ("pii", pii_stage),
    ("packing", packing_stage),
]

#: Trained scores, suffix arrays and tokenizers are beyond SQL; the tests hold run() against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of ``sf_dir``; each result is written and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
