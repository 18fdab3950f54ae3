"""A store of value counts, from which profiles are made again without reading the tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..operators.profile import entropies_of, merged_counts, value_counts
from .catalog import Catalog


def save_part(catalog: Catalog, path: str, part: str, nulls: str = "value") -> None:
    """Keeps the counts of some rows, such as those of a day; a part that is saved again replaces itself."""
    value_counts(catalog, nulls).write.mode("overwrite").partitionBy("table").parquet(f"{path}/part={part}")


def load_counts(spark: SparkSession, path: str) -> DataFrame:
    """The counts of all parts together; a filter on `table` reads that table's files only."""
    return merged_counts(spark.read.parquet(path))


def load_entropies(spark: SparkSession, path: str) -> DataFrame:
    return entropies_of(load_counts(spark, path))


def compact(spark: SparkSession, path: str, to: str) -> None:
    """Writes the merged counts to another folder as one part."""
    load_counts(spark, path).write.mode("overwrite").partitionBy("table").parquet(f"{to}/part=merged")
