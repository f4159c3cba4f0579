"""Layouts of a series on disk, each lossless: whole copies, core with extras, core with change logs, chained cores, a
single log, and the intervals themselves. Tables are written by segment and read back as edge intervals."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from snapbracket.intervals import expand, merged, structure
from snapbracket.model import Series
from snapbracket.segment import build_brackets, extra_edges

LAYOUTS = ("full_copies", "core_delta", "core_log", "chained_core_log", "log_only", "intervals")
_E = ["src", "dst"]


def _ops(snaps: DataFrame, first: DataFrame | None = None) -> DataFrame:
    """(part, snap, src, dst, op): changes against the snapshot before inside each part, from (part, snap, src, dst)."""
    by = Window.partitionBy("part", *_E).orderBy("snap")
    x = snaps.withColumns({"b": F.lag("snap").over(by), "a": F.lead("snap").over(by)})
    enter = x.where("b is null or b < snap - 1").select("part", "snap", *_E, F.lit(1).alias("op"))
    leave = x.where("a is null or a > snap + 1").select("part", (F.col("snap") + 1).alias("snap"), *_E, F.lit(-1).alias("op"))
    return enter.union(leave)


def tables(series: Series, segments: DataFrame, layout: str) -> dict[str, DataFrame]:
    """The tables of a layout of the series' structure."""
    if layout == "intervals":
        return {"runs": structure(series).select(*_E, "first", "last")}
    flat = Series(series.name, structure(series), series.n)
    if layout == "full_copies":
        return {"edges": expand(flat).select("snap", *_E)}
    ends = F.broadcast(segments.select(F.col("segment_id").alias("part"), F.col("last").alias("end")))
    if layout == "log_only":
        log = _ops(expand(flat).select(F.lit(0).alias("part"), "snap", *_E)).where(F.col("snap") < series.n)
        return {"log": log.select("snap", *_E, "op")}
    b = build_brackets(flat, segments)
    core = b.where("in_core").select("segment_id", *_E)
    extras = extra_edges(flat, segments)
    if layout == "core_delta":
        return {"core": core, "rest": b.where("not in_core").select("segment_id", *_E), "extras": extras}
    log = _ops(extras.withColumnRenamed("segment_id", "part")).join(ends, "part").where("snap <= end").drop("end").withColumnRenamed("part", "segment_id")
    out = {"rest": b.where("not in_core").select("segment_id", *_E), "log": log}
    if layout == "core_log":
        return out | {"core": core}
    if layout == "chained_core_log":
        last = segments.agg(F.max("segment_id").alias("m"))
        chain = _ops(core.select(F.lit(0).alias("part"), F.col("segment_id").alias("snap"), *_E)).crossJoin(F.broadcast(last)).where("snap <= m")
        return out | {"core_chain": chain.select(F.col("snap").alias("segment_id"), *_E, "op")}
    raise ValueError(f"no layout {layout}")


def encode(series: Series, segments: DataFrame, layout: str, path: str) -> None:
    for name, t in (tables(series, segments, layout) | {"segments": segments}).items():
        t.sort(*[c for c in ("segment_id", "snap", *_E) if c in t.columns]).write.mode("overwrite").parquet(f"{path}/{name}")


def _spans(log: DataFrame, part: str, end: DataFrame) -> DataFrame:
    """(part, src, dst, first, last): runs from a log of +1 and -1, up to the part's end; one window and no fold."""
    by = Window.partitionBy(part, *_E).orderBy("snap")
    x = log.withColumn("next", F.lead("snap").over(by)).where("op = 1").join(end, part)
    return x.select(part, *_E, F.col("snap").alias("first"), F.coalesce(F.col("next") - 1, F.col("end")).alias("last"))


def decoded(t: dict[str, DataFrame], segments: DataFrame, layout: str, n: int) -> DataFrame:
    """Edge intervals from a layout's tables."""
    if layout == "intervals":
        return merged(t["runs"])
    if layout == "full_copies":
        return merged(t["edges"].select(*_E, F.col("snap").alias("first"), F.col("snap").alias("last")))
    if layout == "log_only":
        end = F.broadcast(segments.agg(F.max("last").alias("end")).withColumn("part", F.lit(0)))
        return merged(_spans(t["log"].withColumn("part", F.lit(0)), "part", end).drop("part"))
    s = F.broadcast(segments.select("segment_id", "first", "last"))
    if layout == "chained_core_log":
        end = F.broadcast(segments.agg(F.max("segment_id").alias("end")).withColumn("part", F.lit(0)))
        chain = _spans(t["core_chain"].select(F.lit(0).alias("part"), F.col("segment_id").alias("snap"), *_E, "op"), "part", end)
        core = chain.select(F.explode(F.sequence("first", "last")).alias("segment_id"), *_E)
    else:
        core = t["core"]
    runs = core.join(s, "segment_id").select(*_E, "first", "last")
    if layout == "core_delta":
        extra = t["extras"].select(*_E, F.col("snap").alias("first"), F.col("snap").alias("last"))
    else:
        extra = _spans(t["log"], "segment_id", F.broadcast(segments.select("segment_id", F.col("last").alias("end")))).drop("segment_id")
    return merged(runs.union(extra))


def decode(spark: SparkSession, path: str, layout: str, n: int) -> DataFrame:
    names = {"full_copies": ["edges"], "core_delta": ["core", "rest", "extras"], "core_log": ["core", "rest", "log"], "chained_core_log": ["core_chain", "rest", "log"], "log_only": ["log"], "intervals": ["runs"]}[layout]
    return decoded({x: spark.read.parquet(f"{path}/{x}") for x in names}, spark.read.parquet(f"{path}/segments"), layout, n)


def round_trip(series: Series, segments: DataFrame, layout: str) -> DataFrame:
    """Intervals after going through a layout's tables, without files."""
    return decoded(tables(series, segments, layout), segments, layout, series.n)


def layout_rows(series: Series, segments: DataFrame, layouts: tuple[str, ...] = LAYOUTS) -> DataFrame:
    """(layout, n_rows): rows of all tables of each layout."""
    out = None
    for layout in layouts:
        every = None
        for t in tables(series, segments, layout).values():
            c = t.agg(F.count("*").alias("c"))
            every = c if every is None else every.union(c)
        r = every.agg(F.sum("c").alias("n_rows")).select(F.lit(layout).alias("layout"), "n_rows")
        out = r if out is None else out.union(r)
    return out


def layout_bytes(spark: SparkSession, path: str) -> int:
    """Bytes of the files below a path, of whatever store it is in."""
    df = spark.read.format("binaryFile").option("recursiveFileLookup", "true").option("pathGlobFilter", "*.parquet").load(path)
    return df.agg(F.sum("length")).first()[0] or 0
