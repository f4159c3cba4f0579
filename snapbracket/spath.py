"""Shortest paths of many pairs on every snapshot: the bracket method, its baselines, and what they report."""

from __future__ import annotations

import time

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from snapbracket.certify import frontier_paths, recompute
from snapbracket.local import RULES, Segment
from snapbracket.model import ANSWERS, Series
from snapbracket.nearby import crossed
from snapbracket.segment import overlaps, segment_series
from snapbracket.util import cut, small_table

#: The longest hull that one task takes, in edges, and the most pairs that are shipped to every task.
LOCAL_EDGES, LOCAL_PAIRS = 5_000_000, 100_000


def query_pairs(series: Series, q: int) -> DataFrame:
    """(qid, u, v) for j < q: the vertices of the whole series with ranks 37 j and 53 j + 11, modulo their number. Vertices
    are dealt by ranges, so that no task ranks all."""
    spark = series.intervals.sparkSession
    ends = F.col("src") if series.symmetric else F.explode(F.array("src", "dst"))
    v = cut(series.intervals.select(ends.alias("v")).distinct().repartitionByRange("v").select("v", F.spark_partition_id().alias("p")))
    ranges, n = [], 0
    for r in sorted(v.groupBy("p").agg(F.min("v").alias("low"), F.count("*").alias("c")).collect(), key=lambda r: r["low"]):
        ranges.append((r["p"], n))
        n += r["c"]
    j = spark.range(q if n else 0).select(F.col("id").cast("int").alias("qid"), F.expr(f"37L * id % {max(n, 1)}L").alias("a"), F.expr(f"(53L * id + 11) % {max(n, 1)}L").alias("b"))
    wanted = j.select(F.col("a").alias("r")).union(j.select("b")).distinct()
    ranked = v.join(F.broadcast(small_table(spark, ranges, "p int, before long")), "p")
    ranked = ranked.select("v", (F.row_number().over(Window.partitionBy("p").orderBy("v")) - 1 + F.col("before")).alias("r"))
    ranked = cut(ranked.join(wanted, "r", "left_semi").select("v", "r"))
    x, y = ranked.toDF("u", "a"), ranked.toDF("v", "b")
    return j.join(x, "a").join(y, "b").where("u <> v").select("qid", "u", "v")


def per_segment(series: Series, segments: DataFrame, kernel, schema: str, parts: int = 1) -> DataFrame:
    """kernel(part, Segment) -> rows, once for each segment and part with all the segment's runs in one task."""
    blank = segments.select("segment_id", F.col("first").alias("s"), F.col("last").alias("e"), *_no_run())
    rows = overlaps(series, segments).unionByName(blank).withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))))
    return _solved(rows, ("segment_id", "part"), lambda x, s: kernel(x["part"], s), schema, series.weighted)


def _no_run() -> list:
    return [F.lit(None).cast(t).alias(c) for c, t in (("src", "long"), ("dst", "long"), ("first", "int"), ("last", "int"), ("w", "long"))]


def _solved(rows: DataFrame, keys: tuple[str, ...], kernel, schema: str, weighted: bool) -> DataFrame:
    """kernel(first row, Segment) -> rows, once for each key with all its runs (and s, e) in one task; rows without src are no
    runs."""

    def run(t: pa.Table) -> pa.Table:
        one = t.slice(0, 1).to_pylist()[0]
        t = t.filter(pc.is_valid(t["src"]))
        runs = np.column_stack([t[c].to_numpy().astype(np.int64) for c in ("src", "dst", "first", "last", "w")])
        out = list(kernel(one, Segment(one["s"], one["e"], runs, weighted)))
        return pa.table([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True), arrow, strict=True)] if out else [pa.array([], f.type) for f in arrow], schema=arrow)

    kinds = {"int": pa.int32(), "long": pa.int64(), "double": pa.float64(), "string": pa.string(), "array<long>": pa.list_(pa.int64()), "boolean": pa.bool_()}
    arrow = pa.schema([(x.split()[0], kinds[x.split()[1]]) for x in schema.split(", ")])
    spark = rows.sparkSession
    tasks = max(4 * spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    # a stated number, as few bytes here are much work and would otherwise be brought together in few tasks
    return rows.repartition(tasks, *keys).groupBy(*keys).applyInArrow(run, schema)


def nearby_paths(series: Series, queries: DataFrame, segments: DataFrame, rules: tuple[str, ...] = RULES) -> DataFrame:
    """(qid, snap, dist, path, rule) for unweighted series: each pair is solved on the edges near its ends; pairs with more
    of them in some segment than one task takes go through rounds of DataFrames."""
    queries = cut(queries.select("qid", "u", "v"))
    near = crossed(series, queries, segments)
    large = cut(near.groupBy("segment_id", "qid").count().where(F.col("count") > LOCAL_EDGES).select("qid").distinct())
    blank = queries.select("qid", "u", "v").crossJoin(F.broadcast(segments.select("segment_id", F.col("first").alias("s"), F.col("last").alias("e"))))
    rows = near.unionByName(blank.select("*", *_no_run())).join(F.broadcast(large), "qid", "left_anti")
    out = cut(_solved(rows, ("segment_id", "qid"), lambda x, s: ((x["qid"], *a) for a in s.answer(x["u"], x["v"], 0.0, rules)), ANSWERS, False))
    return out if large.isEmpty() else out.unionByName(frontier_paths(series, queries.join(large, "qid", "left_semi"), segments))


def parts_of(series: Series, segments: DataFrame, pairs: int) -> int:
    """Into how many parts the pairs are split: few segments alone would leave most cores without work. Runs are sent to
    each part, so there are at most 16."""
    cores = series.intervals.sparkSession.sparkContext.defaultParallelism
    return max(1, min(16, pairs, 4 * cores // max(1, segments.count())))


def bracketed_shortest_paths(series: Series, queries: DataFrame, alpha: float = 0.95, rules: tuple[str, ...] = RULES, strategy: str = "auto", eps: float = 0.0, segments: DataFrame | None = None, want_path: bool = True) -> DataFrame:
    """(qid, snap, dist, path, rule) of every pair on every snapshot.

    strategy "local" solves a segment in one task, "nearby" a pair on the part of a segment near its ends (unweighted),
    "frontier" all by DataFrame rounds (unweighted, all rules); "auto" asks the segments' counts. eps allows weighted paths that are longer than the best by the factor 1 + eps.
    """
    segments = segment_series(series, alpha) if segments is None else segments
    if strategy == "auto":
        largest = segments.agg(F.max("hull_edges")).first()[0] or 0
        strategy = "nearby" if largest > LOCAL_EDGES and not series.weighted else "local"
    if strategy == "nearby":
        out = nearby_paths(series, queries, segments, rules)
    elif strategy == "frontier":
        out = frontier_paths(series, queries, segments)
    else:
        pairs = [tuple(r) for r in queries.select("qid", "u", "v").limit(LOCAL_PAIRS + 1).collect()]
        if len(pairs) > LOCAL_PAIRS:
            raise ValueError("more pairs than one task takes; ask in parts or use the frontier strategy")
        parts = parts_of(series, segments, len(pairs))
        out = per_segment(series, segments, lambda k, s: ((q, *a) for q, u, v in pairs[k::parts] for a in s.answer(u, v, eps, rules)), ANSWERS, parts)
    return out if want_path else out.drop("path")


def time_split(series: Series, queries: DataFrame, segments: DataFrame) -> dict[str, float]:
    """Seconds, summed over tasks, that answers without weights spend on making a segment's graphs from its runs
    (decompress), on the first searches of hull and core (probe), on bounds and splices (certify) and on members that
    are searched again (recompute). Reading and shuffling are not in it."""
    pairs = [tuple(r) for r in queries.select("u", "v").limit(LOCAL_PAIRS + 1).collect()]
    if series.weighted or len(pairs) > LOCAL_PAIRS:
        raise ValueError("the split is of series without weights and of at most as many pairs as one task takes")

    def kernel(_, s: Segment):
        t = time.perf_counter()
        s.hull_graph, s.back_graph, s.core_graph  # noqa: B018
        made = time.perf_counter() - t + s.built
        t = time.perf_counter()
        for u, v in pairs:
            s.answer(u, v)
        yield made, s.spent["probe"], time.perf_counter() - t - sum(s.spent.values()), s.spent["recompute"]

    names = ("decompress", "probe", "certify", "recompute")
    got = per_segment(series, segments, kernel, ", ".join(f"{c} double" for c in names)).agg(*(F.sum(c).alias(c) for c in names)).first()
    return {c: round(got[c] or 0.0, 3) for c in names}


def bracketed_weighted_paths(series: Series, queries: DataFrame, alpha: float = 0.95, eps: float = 0.1) -> DataFrame:
    """Paths of a weighted series within the factor 1 + eps of the best; weights must be positive."""
    checked = series.intervals.withColumn("w", F.when(F.col("w") > 0, F.col("w")).otherwise(F.raise_error(F.lit("weights must be positive")).cast("long")))
    return bracketed_shortest_paths(Series(series.name, checked, series.n, series.symmetric, True), queries, alpha, eps=eps)


def one_each(series: Series) -> DataFrame:
    """Segments of one snapshot each: with them the method is the search on every snapshot, through the same kernel."""
    return series.intervals.sparkSession.range(series.n).select(F.col("id").cast("int").alias("segment_id"), F.col("id").cast("int").alias("first"), F.col("id").cast("int").alias("last"), F.lit(0).cast("long").alias("core_edges"), F.lit(0).cast("long").alias("hull_edges"), F.lit(1.0).alias("similarity"))


def shortest_paths_per_snapshot(series: Series, queries: DataFrame) -> DataFrame:
    """The baseline: every pair searched on every snapshot (breadth first, or Dijkstra where there are weights); pairs
    that are too many for one task go through rounds of DataFrames."""
    pairs = [tuple(r) for r in queries.select("qid", "u", "v").limit(LOCAL_PAIRS + 1).collect()]
    if len(pairs) > LOCAL_PAIRS:
        return shortest_paths_per_snapshot_frontier(series, queries)
    return per_segment(series, one_each(series), lambda _, s: ((q, *s.recompute(u, v, s.s)) for q, u, v in pairs), ANSWERS)


def shortest_paths_per_snapshot_frontier(series: Series, queries: DataFrame, want_path: bool = True) -> DataFrame:
    every = queries.crossJoin(series.intervals.sparkSession.range(series.n).select(F.col("id").cast("int").alias("snap")))
    return recompute(series, every, want_path)


def checked(series: Series, answers: DataFrame) -> DataFrame:
    """(qid, snap, dist, valid): whether each path's steps are alive in its snapshot and add up to dist."""
    steps = answers.where(F.size("path") > 1).select("qid", "snap", "path", F.explode(F.sequence(F.lit(1), F.size("path") - 1)).alias("k"))
    steps = steps.select("qid", "snap", F.element_at("path", F.col("k")).alias("src"), F.element_at("path", F.col("k") + 1).alias("dst"))
    alive = steps.join(series.intervals, ["src", "dst"]).where("snap between first and last")
    sums = alive.groupBy("qid", "snap").agg(F.count("*").alias("c"), F.sum("w" if series.weighted else F.lit(1)).alias("sum"))
    j = answers.join(sums, ["qid", "snap"], "left")
    good = (F.col("dist").isNull() & F.col("path").isNull()) | ((F.col("dist") == 0) & (F.size("path") == 1)) | ((F.col("c") == F.size("path") - 1) & (F.col("sum") == F.col("dist")))
    return j.select("qid", "snap", "dist", F.coalesce(good, F.lit(False)).alias("valid"))
