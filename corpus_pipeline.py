"""The corpus pipeline: five operators over documents, stage by stage.

Every stage takes (spark, docs, sf_dir) and works on all documents it gets:
language ID drops documents whose language is not found; near-dedup leaves one
document of each group; secret scans replace secrets by a mark; mixing puts the
documents into the order that brings sources to their target weights and notes it in
the columns of ORDER; packing places all of them into sequences numbered in that order.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from privnn.llm import language, mixing, packing, secrets, simhash
from privnn.llm.common import settle

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")
ORDER = ("mix_slot", "mix_place")


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return language.accept(docs, language.train(language.training_rows(docs))).select(*COLUMNS)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return simhash.keep_one(docs).select(*COLUMNS)


def secret_scans(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return secrets.redact(docs, secrets.train_on(docs), length_col="n_chars").select(*COLUMNS)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str, rows_per_file: int = 20_000) -> DataFrame:
    """Written files follow one another in the order of the mixture."""
    order = settle(mixing.mix(docs.select("doc_id", "source")).select(F.col("doc_id").alias("_d"), "slot", "place"), "order")
    last = order.agg(F.max("slot"), F.count("*")).first()
    slots, parts = (last[0] or 0) + 1, max(1, -(-last[1] // rows_per_file))
    unique = order.groupBy("_d").agg(F.min(F.struct("slot", "place")).alias("at"))  # repeated ids go where the first one goes
    placed = docs.join(unique.hint("merge"), F.col("doc_id").eqNullSafe(F.col("_d")), "left")  # grows with the data: never a broadcast
    part = F.floor(F.coalesce(F.col("at.slot"), F.lit(0)) * parts / slots).cast("int")
    return placed.withColumn("_part", part).repartitionById(parts, "_part").sortWithinPartitions("at").select(*COLUMNS, F.col("at.slot").alias(ORDER[0]), F.col("at.place").alias(ORDER[1]))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs, order_cols=ORDER if set(ORDER) <= set(docs.columns) else ())


STAGES = [("language_id", language_id), ("near_dedup", near_dedup), ("secret_scans", secret_scans), ("mixing", mix_sources), ("packing", pack)]

#: Models and tokens of the stages are beyond SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = settle(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
