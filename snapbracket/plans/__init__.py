"""Reading physical plans."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def explained(df: DataFrame) -> str:
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def shuffles(df: DataFrame) -> int:
    """Exchanges of the physical plan, those of broadcasts left out."""
    return len(re.findall(r"^\(\d+\) Exchange", explained(df), re.M))


def has_cartesian(df: DataFrame) -> bool:
    return "CartesianProduct" in explained(df)


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[([^\]]*)\]", explained(df))


def read_columns(df: DataFrame) -> list[str]:
    return re.findall(r"ReadSchema: struct<([^>]*)>", explained(df))
