"""Cutting lineage, and small tables."""

from __future__ import annotations

import uuid

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession


def folder(spark: SparkSession) -> str:
    return spark.conf.get("spark.checkpoint.dir", "") or "file:///tmp/checkpoints"


def cut(df: DataFrame) -> DataFrame:
    """Writes df to the folder that all executors share (spark.checkpoint.dir; a local one only where unset) and reads it back."""
    spark = df.sparkSession
    path = f"{folder(spark)}/series-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def small_table(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    """A few rows of the driver as a relation of its plan: no Python worker makes them anew for each job that reads them."""
    kinds = {"int": pa.int32(), "long": pa.int64(), "double": pa.float64()}
    fields = [(x.split()[0], kinds[x.split()[1]]) for x in schema.split(", ")]
    return spark.createDataFrame(pa.table([pa.array([r[k] for r in rows], t) for k, (_, t) in enumerate(fields)], names=[c for c, _ in fields]))
