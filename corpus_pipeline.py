"""A training-corpus pipeline of five stages over ``documents``.

Each stage takes (spark, docs, sf_dir) and works on all that its predecessor kept. All but the
last return the columns of ``docs``; the last returns packed pieces.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from spark_er.llm import decontaminate, language, ngram_join, packing, pii
from spark_er.llm.staging import staged
from spark_er.sources.shipping import ship


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without letters, or far from every learned profile, go.

    A null, empty or blank text has no letters and goes; rows that repeat stay or go together, whatever their ids; an empty
    table stays empty; with no labelled document only texts without letters go.
    """
    ship(spark)
    return language.keep_identified(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group linked by five-word shingles at 0.8 or more, the document with the least id stays.

    Null and blank texts are linked with nothing and stay; of rows that repeat an id the first in column order stays; rows
    without an id stay; an empty table stays empty.
    """
    ship(spark)
    return ngram_join.keep_representatives(docs, words=5, threshold="0.8")


def benchmark_decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item go.

    Each row goes or stays by its own text, also where its id is null or repeated; null and blank texts stay; without
    documents or items nothing goes.
    """
    ship(spark)
    return decontaminate.decontaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data and terms that disclose it are replaced in the text.

    Every row stays; a null text stays null and an empty one empty; equal texts are replaced alike; of overlapping spans the
    earlier, then longer, then alphabetically first kind rules; ``n_chars`` follows a changed text.
    """
    ship(spark)
    return pii.sanitise(docs)


def best_fit_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token pieces of every document, placed in sequences.

    A null or empty text is one piece with the separator alone; repeated rows are packed once each; an empty table packs
    into nothing.
    """
    ship(spark)
    return packing.pack_documents(docs)


STAGES = [
    ("language_id", language_id),
    ("near_duplicates", near_duplicates),
    ("benchmark_decontamination", benchmark_decontamination),
    ("personal_data", personal_data),
    ("best_fit_packing", best_fit_packing),
]

#: SQL can express neither the tokenizer nor the trained profiles.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = staged(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
