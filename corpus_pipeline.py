"""A training-data pipeline: toxic documents go, repeated lines go, one of each group of near duplicates stays, the sources are
mixed to target weights, and what remains is packed into sequences of 4096 tokens."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from orbitguard.llm import line_dedup, mixing, near_dedup, packing, toxicity
from orbitguard.llm.common import table, tabled
from orbitguard.llm.queries import vocabulary

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    model = toxicity.fit(docs, table(spark, sf_dir, "labels"))
    return toxicity.score_documents(docs, model).filter(~F.col("rejected")).select(*COLUMNS)


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    kept = line_dedup.dedup_lines(docs.select(*COLUMNS))
    return kept.withColumn("text", F.when(F.col("n_dropped") > 0, F.col("kept_text")).otherwise(F.col("text"))).withColumn("n_chars", F.char_length("text").cast("long")).select(*COLUMNS)


def keep_one_of_near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return near_dedup.keep_one(docs.select(*COLUMNS), percent=80)


def mix_to_weights(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mixed_documents(docs.select(*COLUMNS), weights=mixing.quality_weights(table(spark, sf_dir, "labels")))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    # other stages hold memory in the same workers: encode less at once than a job of its own
    return packing.pack_documents(docs, vocabulary("word_bpe_49k.json"), together=3 << 20, remembered=100_000)


STAGES = [
    ("toxicity", drop_toxic),
    ("line dedup", drop_repeated_lines),
    ("near dedup", keep_one_of_near),
    ("mixing", mix_to_weights),
    ("packing", pack),
]

#: SQL cannot express the classifier, the sketches and the packing; tests/llm compares run() with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir)
    for name, stage in STAGES:
        docs = tabled(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return docs
