"""Shared pieces: scratch tables in the cluster's shared folder, components, table access."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..operators.components import Scratch, connected_components, shared_folder

__all__ = ["SPACE_CLASS", "Scratch", "connected_components", "shared_folder", "table"]

#: ASCII white space as the contracts define it (space, tab, LF, VT, FF, CR); a fixed value.
SPACE_CLASS = r"[\x20\x09-\x0D]"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
