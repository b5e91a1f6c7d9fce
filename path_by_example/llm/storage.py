"""Table access and scratch storage of the training-data operators."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from path_by_example.scratch import new_path, released, removed, shared_folder, written
from path_by_example.shipping import ship

__all__ = ["free_name", "new_path", "released", "removed", "shared_folder", "table", "written"]


def free_name(df: DataFrame, wanted: str) -> str:
    """``wanted``, with underscores before it until no column of ``df`` has that name."""
    taken = {c.lower() for c in df.columns}
    while wanted.lower() in taken:
        wanted = f"_{wanted}"
    return wanted


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; the package goes to the workers first."""
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
