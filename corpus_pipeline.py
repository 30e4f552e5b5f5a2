"""A training corpus from `documents`: five stages, each on all that the one before it kept.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that is written as
Parquet and read again as the next one's docs. All but the last return the
columns of `documents`; the last adds slot and shard.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from seedrank.llm import sharding
from seedrank.llm.common import crc_mod, row_key
from seedrank.llm.decontaminate import without_contaminated
from seedrank.llm.similar import similar_groups
from seedrank.llm.langid import identify_languages
from seedrank.llm.mixing import mixed_rows
from seedrank.session import Scratch

#: A text whose best language has less than this share of its words' posteriors is in no language.
LEAST_SCORE = 0.4


def keep_identified(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without a letter, and texts of which no language has LEAST_SCORE, go."""
    judged = identify_languages(docs, usable=crc_mod(F.col("doc_id"), 4) != 2)
    return judged.filter((F.col("lang_pred") != "und") & (F.col("score") >= LEAST_SCORE)).select(docs.columns)


def keep_one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group linked by a five-word similarity of 0.8 or more the document with the smallest id stays, once; null ids come last."""
    named = docs.withColumn("__row", row_key(docs, "doc_id"))
    first = similar_groups(named, key="__row").filter("__row = component").select("__row").distinct()
    return named.join(first, "__row", "left_semi").dropDuplicates(["__row"]).select(docs.columns)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a passage of the benchmark go."""
    return without_contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources at their target weights; a document that is taken twice is two rows."""
    return mixed_rows(docs)


def place(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return sharding.place(docs)


STAGES = [("language_id", keep_identified), ("near_dedup", keep_one_of_each), ("decontaminate", drop_contaminated), ("mix", mix), ("shard", place)]

#: The first stage is learned, so no SQL gives run()'s rows.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over `documents`; what lies between them is written to the shared checkpoint folder and goes once the next is there."""
    scratch, before = Scratch(spark, "corpus"), None
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES[:-1]:
        docs = scratch.put(stage(spark, docs, sf_dir))
        if before is not None:
            scratch.drop(before)
        before = docs
    return STAGES[-1][1](spark, docs, sf_dir)
