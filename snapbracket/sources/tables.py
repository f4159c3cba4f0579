"""Dated edges from the given tables, and the series made of them. Vertex ids carry their kind in the low two bits."""

from __future__ import annotations

from datetime import datetime, timedelta, timezone

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from snapbracket.intervals import from_events, within
from snapbracket.model import DAY, HOUR, Grid, Series
from snapbracket.util import cut


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def micros(column: str):
    """Microseconds since 1970 of a timestamp without zone."""
    return F.expr(f"timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01 00:00:00', cast({column} as timestamp_ntz))")


def wall(t: int):
    """A timestamp without zone, of microseconds since 1970."""
    return F.expr(f"timestamp_ntz'{datetime(1970, 1, 1) + timedelta(microseconds=t)}'")


def instant(y: int, m: int, d: int) -> int:
    return int(datetime(y, m, d, tzinfo=timezone.utc).timestamp()) * 1_000_000


def follow_edges(spark: SparkSession, sf_dir: str, kind: str | None = "purchase") -> DataFrame:
    """(src, dst, t): a user and the user of the next event with the same key, at the time of the first."""
    e = load(spark, sf_dir, "events").select("event_id", micros("ts").alias("t"), "user_id", "event_type", F.get_json_object("props", "$.k").alias("k"))
    e = e.where(F.col("event_type") == kind) if kind else e
    by = Window.partitionBy("k").orderBy("t", "event_id")
    return e.select(F.col("user_id").alias("src"), F.lead("user_id").over(by).alias("dst"), "t").where("dst is not null")


#: The most orders of a grid that are shipped to the tasks that read lineitem; more are met by a shuffle of both.
SHIPPED_ORDERS = 2_500_000


def order_lines(spark: SparkSession, sf_dir: str, grid: Grid | None = None) -> DataFrame:
    """(o_custkey, l_suppkey, t) of each line; with a grid, of the orders that count on it."""
    o = load(spark, sf_dir, "orders")
    if grid is not None:
        o = within(o.withColumn("t", F.expr("cast(o_orderdate as timestamp_ntz)")), grid, wall)  # a plain comparison
    o = o.select("o_orderkey", "o_custkey", micros("o_orderdate").alias("t"))
    if grid is not None:
        o = cut(o)
        o = F.broadcast(o) if o.count() <= SHIPPED_ORDERS else o
    return o.join(load(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey"), F.col("o_orderkey") == F.col("l_orderkey")).select("o_custkey", "l_suppkey", "t")


def trade_edges(spark: SparkSession, sf_dir: str, grid: Grid | None = None) -> DataFrame:
    return order_lines(spark, sf_dir, grid).select((F.col("o_custkey") * 4).alias("src"), (F.col("l_suppkey") * 4 + 1).alias("dst"), "t")


def nation_edges(spark: SparkSession, sf_dir: str, grid: Grid | None = None) -> DataFrame:
    c = load(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    s = load(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    j = order_lines(spark, sf_dir, grid).join(c, F.col("o_custkey") == F.col("c_custkey")).join(s, F.col("l_suppkey") == F.col("s_suppkey"))
    return j.select((F.col("c_nationkey").cast("long") * 4 + 3).alias("src"), (F.col("s_nationkey").cast("long") * 4 + 3).alias("dst"), "t")


def page_edges(spark: SparkSession, sf_dir: str, n: int = 20) -> DataFrame:
    """(src, dst, t) with t the first snapshot that holds the page; ids are dense ranks of host and target texts."""
    p = load(spark, sf_dir, "pages").select("page_id", F.lower(F.regexp_extract("url", "://([^/?#]*)", 1)).alias("host"), F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1)))).alias("target"))
    pages = load(spark, sf_dir, "pages").agg(F.count("*").alias("pages"))
    names = p.select(F.col("host").alias("name")).union(p.select("target")).distinct()
    ids = names.select("name", (F.dense_rank().over(Window.orderBy("name")) - 1).cast("long").alias("id"))
    p = p.crossJoin(F.broadcast(pages)).withColumn("t", F.expr(f"(page_id * {n}) div pages"))
    return p.join(ids.toDF("host", "src"), "host").join(ids.toDF("target", "dst"), "target").select("src", "dst", "t")


#: The query set of knn_grow: vectors whose id it divides, against all rows.
KNN_EVERY = 100
#: The most vectors of a query set that one task holds.
QUERY_VECTORS = 200_000


def knn_edges(spark: SparkSession, sf_dir: str, n: int = 17, start: float = 0.45, step: float = 0.0125, every: int = 1) -> DataFrame:
    """(src, dst, t): vectors and, from a query set, those whose cosine reaches start - step * t, first at t < n.

    The query set (ids divisible by `every`) is shipped to the tasks behind a check of its size and met block by block;
    the work is rows times queries, so for large tables the query set has to be a small part of them.
    """
    table = load(spark, sf_dir, "embeddings").select("vec_id", "embedding").where("vec_id is not null and embedding is not null")
    asked = table.where(F.col("vec_id") % every == 0)
    if asked.count() > QUERY_VECTORS:
        raise ValueError("more query vectors than one task takes; raise `every`")
    rows = asked.collect()
    unit = lambda x: x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-30)
    ids = np.array([r["vec_id"] for r in rows], np.int64)
    shared = spark.sparkContext.broadcast((ids, unit(np.array([r["embedding"] for r in rows], np.float64).reshape(len(rows), -1)) if rows else np.zeros((0, 1))))

    def meet(batches):
        own, q = shared.value
        for b in batches:
            if not b.num_rows or not len(own):
                continue
            v, x = b["vec_id"].to_numpy(), unit(np.array(b["embedding"].to_pylist(), np.float64))
            for a in range(0, len(own), 1024):
                cos = x @ q[a : a + 1024].T
                at = np.maximum(np.ceil((start - cos) / step - 1e-9), 0)
                i, j = np.nonzero((at < n) & (v[:, None] != own[None, a : a + 1024]))
                yield pa.RecordBatch.from_arrays([pa.array(v[i]), pa.array(own[a + j]), pa.array(at[i, j].astype(np.int64))], ["src", "dst", "t"])

    return table.mapInArrow(meet, "src long, dst long, t long")


YEAR = instant(2000, 1, 1)
GRIDS = {
    "follow": Grid(instant(2024, 1, 11), 4 * HOUR, 60, 7 * DAY),
    "follow_grow": Grid(instant(2024, 1, 2), DAY, 30, None),
    "follow_w": Grid(instant(2024, 1, 11), 4 * HOUR, 60, 7 * DAY),
    "trade": Grid(YEAR, DAY, 120, 365 * DAY),
    "trade90": Grid(YEAR, DAY, 120, 90 * DAY),
    "trade_w": Grid(YEAR, DAY, 120, 365 * DAY),
    "nation_flow": Grid(YEAR, DAY, 60, 365 * DAY),
    "page_links": Grid(0, 1, 20, None),
    "knn_grow": Grid(0, 1, 17, None),
}
SERIES = tuple(GRIDS)


def series(spark: SparkSession, sf_dir: str, name: str, n: int | None = None) -> Series:
    """One of SERIES; n shortens or lengthens it."""
    g = GRIDS[name]
    g = Grid(g.t0, g.step, n or g.n, g.window)
    if name in ("follow", "follow_grow"):
        return from_events(name, follow_edges(spark, sf_dir), g)
    if name == "follow_w":
        return from_events(name, follow_edges(spark, sf_dir, None), g, weighted=True)
    if name in ("trade", "trade90"):
        return from_events(name, trade_edges(spark, sf_dir, g), g, symmetric=True)
    if name == "trade_w":
        return from_events(name, trade_edges(spark, sf_dir, g), g, symmetric=True, weighted=True)
    if name == "nation_flow":
        return from_events(name, nation_edges(spark, sf_dir, g), g, weighted=True)
    if name == "page_links":
        return from_events(name, page_edges(spark, sf_dir, g.n), g, symmetric=True)
    if name == "knn_grow":
        return from_events(name, knn_edges(spark, sf_dir, g.n, every=KNN_EVERY), g, symmetric=True)
    raise ValueError(f"no series {name}")
