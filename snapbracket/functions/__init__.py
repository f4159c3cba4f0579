"""Functions on paths and brackets for use in SQL and DataFrames."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def path_edges(path: str) -> Column:
    """The steps of a path as an array of (src, dst)."""
    return F.expr(f"if(size({path}) > 1, transform(sequence(1, size({path}) - 1), k -> named_struct('src', {path}[k - 1], 'dst', {path}[k])), cast(array() as array<struct<src:bigint,dst:bigint>>))")


def path_interior(path: str) -> Column:
    return F.expr(f"if(size({path}) > 2, slice({path}, 2, size({path}) - 2), cast(array() as array<bigint>))")


@F.pandas_udf(T.BooleanType())
def path_is_simple(path: pd.Series) -> pd.Series:
    """Whether a path visits no vertex twice; null paths are simple."""
    return path.map(lambda p: p is None or len(set(p)) == len(p))


@F.pandas_udf(T.DoubleType())
def core_hull_similarity(in_core: pd.Series) -> float:
    """Aggregate: similarity of core and hull from the hull rows' core flags."""
    return 1.0 if not len(in_core) else float(2 * in_core.sum() / (in_core.sum() + len(in_core)))


@F.udtf(returnType=T.StructType([T.StructField("step", T.IntegerType()), T.StructField("src", T.LongType()), T.StructField("dst", T.LongType())]))
class ExplodePath:
    """Table function: one row for each step of a path."""

    def eval(self, path: list):
        for k in range(len(path or []) - 1):
            yield k, path[k], path[k + 1]


def register(spark: SparkSession) -> None:
    spark.udf.register("path_is_simple", path_is_simple)
    spark.udf.register("core_hull_similarity", core_hull_similarity)
    spark.udtf.register("explode_path", ExplodePath)
