"""Stored histograms and cell tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def save(buckets: DataFrame, path: str) -> None:
    """One folder per histogram; saving again replaces only the histograms at hand."""
    buckets.coalesce(1).write.option("partitionOverwriteMode", "dynamic").partitionBy("hist_id").mode("overwrite").parquet(path)


def load(spark: SparkSession, path: str, hist_id: str | None = None) -> DataFrame:
    b = spark.read.parquet(path)
    return b if hist_id is None else b.where(F.col("hist_id") == hist_id)


def export_json(buckets: DataFrame) -> DataFrame:
    """(hist_id, bucket_id, json)."""
    return buckets.select("hist_id", "bucket_id", F.to_json(F.struct(*buckets.columns)).alias("json"))


def save_cells(cells: DataFrame, path: str, coarse: int = 64) -> None:
    """The cell table by coarse cell, so that nested boxes read few files."""
    cells.withColumn("part", F.floor(F.col("c0") / coarse).cast("int")).write.partitionBy("part").mode("overwrite").parquet(path)


def merge_cells(old: DataFrame, new: DataFrame, d: int) -> DataFrame:
    """Counts add up; extremes are monotone: the table over both inputs."""
    keys = [f"c{k}" for k in range(d)]
    return old.select(new.columns).unionByName(new).groupBy(*keys).agg(F.sum("cnt").alias("cnt"), *[f(F.col(f"{n}{k}")).alias(f"{n}{k}") for k in range(d) for f, n in ((F.min, "mn"), (F.max, "mx"))])
