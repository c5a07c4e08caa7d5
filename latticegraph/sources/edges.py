"""Edges from files of many kinds, and results to files: frames (src, dst, label, weight)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMA = "src string, dst string, label string, weight double"


def edge_text(spark: SparkSession, path: str, comment: str = "#") -> DataFrame:
    """Lines ``src dst [weight]``, split by tabs, spaces or commas; comments and empty lines are skipped, broken lines dropped."""
    parts = F.split(F.trim("value"), r"[\s,]+")
    rows = spark.read.text(path).where((F.length(F.trim("value")) > 0) & ~F.startswith(F.trim("value"), F.lit(comment))).select(parts.alias("p")).where(F.size("p") >= 2)
    return rows.select(F.col("p")[0].alias("src"), F.col("p")[1].alias("dst"), F.lit(None).cast("string").alias("label"), F.coalesce(F.try_element_at("p", F.lit(3)).try_cast("double"), F.lit(1.0)).alias("weight"))


def adjacency_text(spark: SparkSession, path: str) -> DataFrame:
    """Lines ``src: dst dst ...``; a vertex that repeats is a parallel edge."""
    rows = spark.read.text(path).where(F.contains("value", F.lit(":"))).select(F.trim(F.split_part("value", F.lit(":"), F.lit(1))).alias("src"), F.explode(F.split(F.trim(F.split_part("value", F.lit(":"), F.lit(2))), r"\s+")).alias("dst"))
    return rows.where(F.length("dst") > 0).select("src", "dst", F.lit(None).cast("string").alias("label"), F.lit(1.0).alias("weight"))


def triples(spark: SparkSession, path: str) -> DataFrame:
    """Lines ``<subject> <predicate> <object> .``: the predicate is the label of a parallel edge."""
    term = r"(<[^>]*>|\"[^\"]*\"|\S+)"
    pattern = rf"^\s*{term}\s+{term}\s+{term}\s*\.?\s*$"
    rows = spark.read.text(path).where(F.col("value").rlike(pattern))
    part = lambda k: F.regexp_replace(F.regexp_extract("value", pattern, k), r'^[<"]|[>"]$', "")
    return rows.select(part(1).alias("src"), part(3).alias("dst"), part(2).alias("label"), F.lit(1.0).alias("weight"))


def edges(spark: SparkSession, fmt: str, path: str, schema: str = SCHEMA, **options) -> DataFrame:
    """Parquet, ORC, JSON lines or CSV with the columns of ``schema``."""
    if fmt not in ("parquet", "orc", "json", "csv"):
        raise ValueError(f"unknown format {fmt}")
    return spark.read.schema(schema).options(**options).format(fmt).load(path)


def write(df: DataFrame, path: str, fmt: str = "parquet", mode: str = "error", **options) -> None:
    df.write.mode(mode).options(**options).format(fmt).save(path)
