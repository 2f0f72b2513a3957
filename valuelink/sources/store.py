"""Distinct sorted value sets on disk, and other sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from valuelink.functions.attributes import Attribute
from valuelink.plans.signatures import value_signatures, words
from valuelink.sources.catalog import Catalog


def write_value_sets(cat: Catalog, registry: list[Attribute], path: str, slices: int = 16) -> None:
    """Signatures by hash slice (a directory each, pruned when a wave reads a few), sorted inside; overwritten whole."""
    s = value_signatures(cat, registry).withColumn("slice", F.pmod(F.xxhash64("family", "number", "string"), F.lit(slices)).cast("int"))
    s.repartition(slices, "slice").sortWithinPartitions("slice", "family", "number", "string").write.mode("overwrite").partitionBy("slice").parquet(path)


def read_value_sets(spark: SparkSession, path: str, slices: list[int] | None = None) -> DataFrame:
    s = spark.read.parquet(path)
    return s if slices is None else s.where(F.col("slice").isin(slices))


def histogram_of(stored: DataFrame, registry: list[Attribute]) -> DataFrame:
    return stored.groupBy(*words(registry)).agg(F.count("*").alias("n_values"))


def round_trip(df: DataFrame, path: str, fmt: str, **options) -> DataFrame:
    """Written and read with the same schema."""
    df.write.mode("overwrite").format(fmt).options(**options).save(path)
    return df.sparkSession.read.format(fmt).options(**options).schema(df.schema).load(path)
