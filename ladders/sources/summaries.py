"""Summaries as tables: one row per piece or center, partitioned by a hash of the series."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def save_summary(df: DataFrame, path: str, parts: int = 16) -> None:
    """Few files whatever the number of series; a series is found by its part."""
    df.withColumn("part", F.pmod(F.xxhash64("series"), F.lit(parts)).cast("int")).repartition("part").write.mode("overwrite").partitionBy("part").parquet(path)


def load_summary(spark: SparkSession, path: str, series: str | None = None, parts: int = 16) -> DataFrame:
    """All series, or one by partition pruning."""
    df = spark.read.parquet(path)
    if series is not None:
        part = spark.range(1).select(F.pmod(F.xxhash64(F.lit(series)), F.lit(parts)).cast("int")).first()[0]
        df = df.where((F.col("part") == part) & (F.col("series") == series))
    return df.drop("part")
