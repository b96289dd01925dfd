"""Readers and sinks."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession


def load(spark: SparkSession, folder: str, name: str, columns: list[str] | None = None, format: str = "parquet") -> DataFrame:
    """A table of the folder, only the named columns (they prune the scan)."""
    reader = spark.read
    if format == "parquet":
        df = reader.parquet(f"{folder}/{name}.parquet")
    elif format == "csv":
        df = reader.option("header", True).option("inferSchema", True).csv(f"{folder}/{name}.csv")
    elif format in ("json", "orc"):
        df = getattr(reader, format)(f"{folder}/{name}.{format}")
    else:
        raise ValueError(f"unknown format {format}")
    return df.select(*columns) if columns else df


def write_picks(picks: DataFrame, folder: str, run: str, rung: int = -1) -> None:
    """Parquet, one folder for each run and rung; a repeated run replaces its own folder."""
    picks.write.mode("overwrite").parquet(f"{folder}/run={run}/rung={rung}")


def write_report(spark: SparkSession, report: dict, folder: str, run: str) -> None:
    """One JSON line for each run, through Spark's writer, so any store will do."""
    spark.createDataFrame([(run, json.dumps(report, sort_keys=True, default=str))], "run string, report string").coalesce(1).write.mode("overwrite").json(f"{folder}/report={run}")
