"""Searches as DataFrame rounds: all keys (segments, snapshots, both ends of the bracket) and queries advance together,
so the number of rounds is the graphs' depth. Only the frontier is shuffled to the edges; minima combine before that.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from snapbracket.util import cut, folder

_K = ["key", "qid"]


def search(edges: DataFrame, sources: DataFrame, targets: DataFrame | None = None, max_depth: int | None = None) -> DataFrame:
    """edges (key, src, dst, w), sources (key, qid, vertex), targets (key, qid, target) -> (key, qid, vertex, dist, parent).

    Labels are corrected until none improves, so any positive weights will do; with weights of one every label is final
    when set. A (key, qid) whose target has a label stops where no label can beat it. Ties go to the smallest parent.
    """
    state = cut(sources.select(*_K, "vertex", F.lit(0).cast("long").alias("dist"), F.col("vertex").alias("parent")).distinct())
    front, depth = state, 0
    while max_depth is None or depth < max_depth:
        depth += 1
        step = front.join(edges.select("key", F.col("src").alias("vertex"), "dst", "w"), ["key", "vertex"])
        step = step.groupBy(*_K, "dst").agg(F.min(F.struct((F.col("dist") + F.col("w")).alias("dist"), F.col("vertex").alias("parent"))).alias("x"))
        step = step.select(*_K, F.col("dst").alias("vertex"), "x.dist", "x.parent")
        old = state.select(*_K, "vertex", F.col("dist").alias("old"))
        better = step.join(old, [*_K, "vertex"], "left").where("old is null or dist < old").drop("old")
        if targets is not None:
            goal = targets.join(state, [*_K], "inner").where("vertex = target").groupBy(*_K).agg(F.min("dist").alias("goal"))
            better = better.join(goal, _K, "left").where("goal is null or dist < goal").drop("goal")
        front = cut(better)
        if front.isEmpty():
            break
        state = cut(state.join(front.select(*_K, "vertex"), [*_K, "vertex"], "left_anti").unionByName(front))
    return state


def levels(edges: DataFrame, sources: DataFrame, targets: DataFrame | None = None, max_depth: int | None = None) -> DataFrame:
    """As `search` where all weights are one. A label is final once set, so each round only adds its level's rows to one
    folder; edges (key, src, dst) are dealt out by their start once and stay there."""
    spark = edges.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    edges = edges.select("key", F.col("src").alias("vertex"), "dst").repartition(parts, "key", "vertex").persist()
    goals = None if targets is None else targets.groupBy(*_K).agg(F.collect_set("target").alias("goals")).persist()
    at = f"{folder(spark)}/levels-{uuid.uuid4().hex}"

    def add(rows: DataFrame) -> None:
        hit = F.lit(False)
        if goals is not None:
            rows, hit = rows.join(goals, _K, "left"), F.coalesce(F.array_contains("goals", F.col("vertex")), F.lit(False))
        rows.select(*_K, "vertex", "dist", "parent", hit.alias("hit")).write.mode("append").parquet(at)

    state = lambda: spark.read.schema("key int, qid int, vertex long, dist long, parent long, hit boolean").parquet(at)
    add(sources.select(F.col("key").cast("int").alias("key"), F.col("qid").cast("int").alias("qid"), "vertex", F.lit(0).cast("long").alias("dist"), F.col("vertex").alias("parent")).distinct())
    depth = 0
    while max_depth is None or depth < max_depth:
        known = state()
        front = known.where(F.col("dist") == depth).select(*_K, "vertex")
        if targets is not None:
            front = front.join(known.where("hit").select(*_K).distinct(), _K, "left_anti")
        depth += 1
        step = front.join(edges, ["key", "vertex"]).groupBy(*_K, "dst").agg(F.min("vertex").alias("parent")).withColumnRenamed("dst", "vertex")
        add(step.join(known.select(*_K, "vertex"), [*_K, "vertex"], "left_anti").withColumn("dist", F.lit(depth).cast("long")))
        if state().where(F.col("dist") == depth).isEmpty():
            break
    edges.unpersist()
    if goals is not None:
        goals.unpersist()
    return state().drop("hit")


def paths(state: DataFrame, ends: DataFrame) -> DataFrame:
    """ends (key, qid, vertex) -> (key, qid, vertex, path): the way from the source, by following parents."""
    at = ends.distinct().join(state, [*_K, "vertex"]).select(*_K, "vertex", F.col("vertex").alias("cur"), "parent", F.array("vertex").alias("path"))
    done, up = None, state.select(*_K, F.col("vertex").alias("cur"), F.col("parent").alias("next"))
    while True:
        at = cut(at)
        over = at.where("cur = parent").select(*_K, "vertex", "path")
        done = over if done is None else done.union(over)
        at = at.where("cur <> parent")
        if at.isEmpty():
            return done
        at = at.select(*_K, "vertex", F.col("parent").alias("cur"), F.concat(F.array("parent"), "path").alias("path")).join(up, [*_K, "cur"]).select(*_K, "vertex", "cur", F.col("next").alias("parent"), "path")
