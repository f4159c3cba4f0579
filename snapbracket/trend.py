"""Questions on answers through time."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from snapbracket.intervals import vertex_intervals
from snapbracket.model import Series


def distance_trend(answers: DataFrame) -> DataFrame:
    return answers.select("qid", "snap", "dist")


def key_moments(answers: DataFrame) -> DataFrame:
    """(qid, snap, before, dist): snapshots where the distance is not that of the snapshot before."""
    before = F.lag("dist").over(Window.partitionBy("qid").orderBy("snap"))
    a = answers.withColumns({"before": before, "k": F.row_number().over(Window.partitionBy("qid").orderBy("snap"))})
    return a.where((F.col("k") > 1) & ~F.col("dist").eqNullSafe(F.col("before"))).select("qid", "snap", "before", "dist")


def first_connected(answers: DataFrame) -> DataFrame:
    return answers.groupBy("qid").agg(F.min(F.when(F.col("dist").isNotNull(), F.col("snap"))).alias("snap"))


def reachability_trend(answers: DataFrame) -> DataFrame:
    return answers.groupBy("snap").agg(F.count("dist").alias("reachable"), F.count("*").alias("asked"))


def popular_path(answers: DataFrame) -> DataFrame:
    """(qid, path, times): the path that answers most snapshots; the least one of equals."""
    c = answers.where("path is not null").groupBy("qid", "path").agg(F.count("*").alias("times"))
    return c.withColumn("k", F.row_number().over(Window.partitionBy("qid").orderBy(F.desc("times"), "path"))).where("k = 1").drop("k")


def explain_change(series: Series, answers: DataFrame) -> DataFrame:
    """(qid, snap, cause) for each snapshot in which a pair came closer: a newcomer on the path, a bridge between two
    vertices of the path before, a route without common vertices, or another change."""
    by = Window.partitionBy("qid").orderBy("snap")
    a = answers.withColumns({"old": F.lag("path").over(by), "before": F.lag("dist").over(by)}).where("path is not null and old is not null and dist < before")
    inner = lambda c: F.expr(f"if(size({c}) > 2, slice({c}, 2, size({c}) - 2), cast(array() as array<long>))")
    a = a.withColumns({"new_in": inner("path"), "old_in": inner("old")})
    born = vertex_intervals(series).where("first > 0").select(F.col("vertex").alias("x"), F.col("first").alias("snap"))
    comers = a.select("qid", "snap", "old", F.explode("new_in").alias("x")).where(~F.array_contains("old", F.col("x"))).join(born, ["x", "snap"]).select("qid", "snap").distinct().withColumn("newcomer", F.lit(True))
    cause = F.when(F.col("newcomer"), "newcomer").when((F.size(F.array_except("path", "old")) == 0), "bridge").when(F.size(F.array_intersect("new_in", "old_in")) == 0, "disjoint").otherwise("other")
    return a.join(comers, ["qid", "snap"], "left").select("qid", "snap", cause.alias("cause"))


def centrality_trend(closeness: DataFrame) -> DataFrame:
    return closeness.select("qid", "snap", "vertex", "value")


def diameter_trend(diameters: DataFrame) -> DataFrame:
    return diameters.select("snap", "value")
