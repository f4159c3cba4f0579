"""A made series from integer congruences, so that SQL can make the same: rank r of an edge gives its ends; each step
replaces a share of the edges."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from snapbracket.intervals import merged
from snapbracket.model import Series


def synth_runs(spark: SparkSession, n: int, vertices: int, degree: int, change: int, inserts: int, seed: int) -> DataFrame:
    """(src, dst, first, last). vertices * degree edges at the start; `change` in a thousand of them per step are events,
    of which `inserts` in a hundred add an edge and the rest end one that was there from the start."""
    m = vertices * degree
    ends = [F.expr(f"(r * 7919L + {seed} * 104729L) % {vertices}").alias("src"), F.expr(f"(r * 15485863L + {seed} * 32452843L + (r div {vertices}) * (r div {vertices} + 7) * 13L + 1) % {vertices}").alias("dst")]
    per = max(1, m * change // 1000)
    ins, dels = per * inserts // 100, per - per * inserts // 100
    base = spark.range(m).select(F.col("id").alias("r")).select(*ends, F.lit(0).alias("first"), F.when((F.col("r") < dels * (n - 1)), F.expr(f"cast(r div {max(1, dels)} as int)")).otherwise(n - 1).alias("last"))
    more = spark.range(ins * (n - 1)).select((F.col("id") + m).alias("r"), F.expr(f"cast(id div {max(1, ins)} as int) + 1").alias("first")).select(*ends, "first", F.lit(n - 1).alias("last"))
    return base.union(more).where("src <> dst and first <= last")


def synth(spark: SparkSession, n: int = 20, vertices: int = 200, degree: int = 4, change: int = 20, inserts: int = 60, seed: int = 1) -> Series:
    return Series("synth", merged(synth_runs(spark, n, vertices, degree, change, inserts, seed)), n)
