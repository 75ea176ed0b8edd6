"""Tables and model stores."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

VERSION = 1


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def save_moments(moments: DataFrame, path: str) -> None:
    """Moments by series, so that one series is read without the others."""
    moments.withColumn("schema_version", F.lit(VERSION)).write.mode("overwrite").partitionBy("series_id").parquet(path)


def load_moments(spark: SparkSession, path: str, series: str | None = None) -> DataFrame:
    found = spark.read.parquet(path).where(F.col("schema_version") == VERSION).drop("schema_version")
    return found if series is None else found.where(F.col("series_id") == series)


def save_rows(df: DataFrame, path: str, kind: str) -> None:
    """Flat rows as csv, json, orc or parquet; arrays go as JSON text where the format has none."""
    flat = df.select(*[F.to_json(c).alias(c) if t.startswith("array") and kind == "csv" else F.col(c) for c, t in df.dtypes])
    flat.write.mode("overwrite").format(kind).options(**({"header": "true"} if kind == "csv" else {})).save(path)


def load_rows(spark: SparkSession, path: str, kind: str, like: DataFrame) -> DataFrame:
    arrays = {c: t for c, t in like.dtypes if t.startswith("array")}
    if kind != "csv":
        return spark.read.format(kind).schema(like.schema).load(path)
    text = ", ".join(f"{c} {'string' if c in arrays else t}" for c, t in like.dtypes)
    rows = spark.read.schema(text).option("header", "true").csv(path)
    return rows.select(*[F.from_json(c, arrays[c]).alias(c) if c in arrays else F.col(c) for c in rows.columns])
