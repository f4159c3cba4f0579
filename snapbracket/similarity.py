"""Edit similarity of graphs: twice the shared edges over the sum of their edge counts; two empty graphs are equal."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from snapbracket.intervals import structure
from snapbracket.model import Series


def ratio(shared: Column, total: Column) -> Column:
    return F.when(total == 0, F.lit(1.0)).otherwise(2 * shared / total)


def edit_similarity(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row: similarity of two edge tables (src, dst)."""
    both = a.select("src", "dst").distinct().withColumn("x", F.lit(1)).join(b.select("src", "dst").distinct().withColumn("y", F.lit(1)), ["src", "dst"], "full_outer")
    n = both.agg(F.count(F.when(F.col("x").isNotNull() & F.col("y").isNotNull(), 1)).alias("shared"), (F.count("x") + F.count("y")).alias("total"))
    return n.select(ratio(F.col("shared"), F.col("total")).alias("similarity"))


def is_similar(a: DataFrame, b: DataFrame, alpha: float) -> bool:
    return edit_similarity(a, b).first()[0] >= alpha


def edge_counts(series: Series) -> DataFrame:
    """(snap, edges): running sums of entries and exits, so no snapshot is written out."""
    d = structure(series).select(F.explode(F.array(F.struct(F.col("first").alias("snap"), F.lit(1).alias("d")), F.struct((F.col("last") + 1).alias("snap"), F.lit(-1).alias("d")))).alias("x")).groupBy("x.snap").agg(F.sum("x.d").alias("d"))
    spark = series.intervals.sparkSession
    every = spark.range(series.n).select(F.col("id").cast("int").alias("snap")).join(d, "snap", "left")
    return every.select("snap", F.sum(F.coalesce("d", F.lit(0))).over(Window.orderBy("snap")).cast("long").alias("edges"))


def consecutive_similarity(series: Series) -> DataFrame:
    """(snap, similarity) of each snapshot to the next: an edge is shared unless it enters or leaves between them."""
    out = structure(series).groupBy((F.col("last") + 1).alias("snap")).agg(F.count("*").alias("left"))
    by = Window.orderBy("snap")
    c = edge_counts(series).join(out, "snap", "left").withColumns({"prev": F.lag("edges").over(by), "gone": F.coalesce("left", F.lit(0))})
    return c.where("snap > 0").select((F.col("snap") - 1).alias("snap"), ratio(F.col("prev") - F.col("gone"), F.col("prev") + F.col("edges")).alias("similarity"))


def average_similarity(series: Series) -> DataFrame:
    return consecutive_similarity(series).agg(F.avg("similarity").alias("similarity"))


def series_stats(series: Series) -> DataFrame:
    """One row: snapshots, vertices and edges of the first and last snapshot, mean similarity of neighbours."""
    from snapbracket.intervals import edges_at

    ends = {}
    for name, i in (("first", 0), ("last", series.n - 1)):
        e = edges_at(series, i)
        ends[name] = e.select(F.explode(F.array("src", "dst")).alias("v")).agg(F.count_distinct("v").alias(f"v_{name}")).crossJoin(e.agg(F.count("*").alias(f"e_{name}")))
    j = ends["first"].crossJoin(ends["last"]).crossJoin(average_similarity(series))
    return j.select(F.lit(series.n).alias("snapshots"), "v_first", "v_last", "e_first", "e_last", F.round("similarity", 9).alias("similarity"))
