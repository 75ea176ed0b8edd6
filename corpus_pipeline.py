"""The corpus pipeline: five stages, each on all that its predecessor kept.

toxicity (rejected documents go), near-duplicates (one document of each group
stays), benchmark decontamination (documents with a benchmark window go),
mixing to target weights, sharding.
"""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from netseg.llm import decontaminate, minhash, mixing, sharding, toxicity
from netseg.llm.storage import written

# labels and the result can't be written as SQL: a model is trained in the first stage
ORACLE_SQL = None

# every leaf may give all it has once, so documents go only where a weight asks for it
MIX = replace(mixing.Mixing(), domains={}, languages={"en": 6.0, "de": 2.0, "fr": 2.0, "es": 1.5}, budget=0.9, epochs=1)


def without_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    scored = toxicity.scored(docs, labels, spans=True)  # passes the text through
    return scored.where("predicted = 0").select(*docs.columns)


def without_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    kept = minhash.near_duplicates(docs).where("kept").select(F.col("doc_id").alias("kept_id")).distinct()
    stay = docs.join(kept, F.col("doc_id").eqNullSafe(F.col("kept_id")), "left_semi")
    return stay.select(*docs.columns)


def without_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    items = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
    return decontaminate.contamination(docs, items).where(F.size("hit") == 0).select(*docs.columns)


def mixed_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mixed(docs, MIX).select(*docs.columns)


def in_shards(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return sharding.sharded(docs)


STAGES = [
    ("toxicity", without_toxic),
    ("near_duplicates", without_near_duplicates),
    ("decontamination", without_benchmark),
    ("mixing", mixed_sources),
    ("sharding", in_shards),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs
