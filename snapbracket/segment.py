"""Greedy segmentation of a series, and the bracket of each segment: its core (edges of all members) and hull (of any)."""

from __future__ import annotations

from collections import defaultdict

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from snapbracket.intervals import structure
from snapbracket.model import SEGMENTS, Series
from snapbracket.util import small_table

#: Cells of the run histogram that the driver may hold; more make the strategy fall back to a job a segment.
CELLS = 5_000_000


def run_histogram(series: Series) -> DataFrame:
    return structure(series).groupBy("prev_last", "first", "last").agg(F.count("*").alias("c"))


def is_bounded(core: int, hull: int, alpha: float) -> bool:
    return core + hull == 0 or 2 * core / (core + hull) >= alpha


def greedy_cut(cells: list[tuple[int, int, int, int]], n: int, alpha: float, longest: int | None = None) -> list[tuple[int, int, int, int]]:
    """(first, last, core, hull) of each segment, from cells (prev_last, first, last, count).

    core of [s, i]: runs with first <= s and last >= i. hull: edges whose first run that reaches s starts by i, which is
    the run with last >= s > prev_last.
    """
    out, s = [], 0
    while s < n:
        core_end, hull_at = defaultdict(int), defaultdict(int)
        for before, first, last, c in cells:
            if last >= s:
                if first <= s:
                    core_end[last] += c
                if before < s:
                    hull_at[max(first, s)] += c
        core, hull, i = sum(core_end.values()), hull_at[s], s
        kept = (s, s, core, hull)
        while i + 1 < n and (longest is None or i + 2 - s <= longest):
            core -= core_end[i]
            hull += hull_at[i + 1]
            if not is_bounded(core, hull, alpha):
                break
            i += 1
            kept = (s, i, core, hull)
        out.append(kept)
        s = kept[1] + 1
    return out


def _scan(series: Series, alpha: float) -> list[tuple[int, int, int, int]]:
    """Snapshot after snapshot with one bracket in memory: the plain form, for tests."""
    at: dict[int, set] = defaultdict(set)
    for r in structure(series).select("src", "dst", "first", "last").toLocalIterator():
        for i in range(r["first"], r["last"] + 1):
            at[i].add((r["src"], r["dst"]))
    out, s, core, hull = [], 0, set(at[0]), set(at[0])
    for i in range(1, series.n):
        c, h = core & at[i], hull | at[i]
        if is_bounded(len(c), len(h), alpha):
            core, hull = c, h
        else:
            out.append((s, i - 1, len(core), len(hull)))
            s, core, hull = i, set(at[i]), set(at[i])
    return [*out, (s, series.n - 1, len(core), len(hull))]


def _per_segment(series: Series, alpha: float) -> list[tuple[int, int, int, int]]:
    """One job a segment: counts of core and hull for every possible end, so nothing wide comes to the driver."""
    x, out, s = structure(series), [], 0
    while s < series.n:
        live = x.where(F.col("last") >= s)
        ends = {r["last"]: r["c"] for r in live.where(F.col("first") <= s).groupBy("last").agg(F.count("*").alias("c")).collect()}
        starts = {r["f"]: r["c"] for r in live.where(F.col("prev_last") < s).groupBy(F.greatest("first", F.lit(s)).alias("f")).agg(F.count("*").alias("c")).collect()}
        cells = [(-1, s, last, c) for last, c in ends.items()]
        core, hull, i = sum(c for *_, c in cells), starts.get(s, 0), s
        kept = (s, s, core, hull)
        while i + 1 < series.n:
            core -= ends.get(i, 0)
            hull += starts.get(i + 1, 0)
            if not is_bounded(core, hull, alpha):
                break
            i += 1
            kept = (s, i, core, hull)
        out.append(kept)
        s = kept[1] + 1
    return out


def segment_series(series: Series, alpha: float = 0.95, strategy: str = "histogram", longest: int | None = None) -> DataFrame:
    """Segments: runs of snapshots whose core and hull stay similar, each as long as it can be."""
    spark = series.intervals.sparkSession
    if strategy == "histogram":
        h = run_histogram(series)
        cells = [tuple(r) for r in h.limit(CELLS + 1).collect()]
        strategy = "per_segment" if len(cells) > CELLS else strategy
    cuts = greedy_cut(cells, series.n, alpha, longest) if strategy == "histogram" else _per_segment(series, alpha) if strategy == "per_segment" else _scan(series, alpha)
    rows = [(k, a, b, core, hull, 1.0 if core + hull == 0 else 2 * core / (core + hull)) for k, (a, b, core, hull) in enumerate(cuts)]
    return small_table(spark, rows, SEGMENTS)


def overlaps(series: Series, segments: DataFrame) -> DataFrame:
    """Every run cut to every segment it overlaps: (segment_id, s, e, src, dst, first, last, w). Segments are at most n rows."""
    s = F.broadcast(segments.select("segment_id", F.col("first").alias("s"), F.col("last").alias("e")))
    j = series.intervals.join(s, (F.col("first") <= F.col("e")) & (F.col("last") >= F.col("s")))
    return j.select("segment_id", "s", "e", "src", "dst", F.greatest("first", "s").alias("first"), F.least("last", "e").alias("last"), "w")


def build_brackets(series: Series, segments: DataFrame) -> DataFrame:
    """(segment_id, src, dst, in_core, w_lo, w_hi): all rows are the hull, with the least weight of any member; the core
    rows are those alive in all members, with the largest."""
    g = overlaps(series, segments).groupBy("segment_id", "src", "dst")
    b = g.agg(F.sum(F.col("last") - F.col("first") + 1).alias("alive"), F.first(F.col("e") - F.col("s") + 1).alias("k"), F.min("w").alias("w_lo"), F.max("w").alias("w_hi"))
    return b.select("segment_id", "src", "dst", (F.col("alive") == F.col("k")).alias("in_core"), "w_lo", "w_hi")


def extra_edges(series: Series, segments: DataFrame, snap: int | None = None) -> DataFrame:
    """(segment_id, snap, src, dst): what each member has beyond the core."""
    core = build_brackets(series, segments).where("in_core").select("segment_id", "src", "dst")
    x = overlaps(series, segments).join(core, ["segment_id", "src", "dst"], "left_anti").select("segment_id", F.explode(F.sequence("first", "last")).alias("snap"), "src", "dst")
    return x if snap is None else x.where(F.col("snap") == snap)


def append_snapshots(series: Series, segments: DataFrame, longer: Series, alpha: float) -> DataFrame:
    """Segments of a lengthened series: all but the last old segment stay, and only runs that reach it are counted again."""
    rows = segments.orderBy("segment_id").collect()
    s = rows[-1]["first"] if rows else 0
    live = structure(longer).where(F.col("last") >= s).select(F.greatest(F.col("prev_last") - s, F.lit(-1)).alias("prev_last"), F.greatest(F.col("first") - s, F.lit(0)).alias("first"), (F.col("last") - s).alias("last"))
    cells = [tuple(r) for r in live.groupBy("prev_last", "first", "last").agg(F.count("*").alias("c")).collect()]
    more = [(a + s, b + s, c, h) for a, b, c, h in greedy_cut(cells, longer.n - s, alpha)]
    old = [tuple(r)[1:5] for r in rows[:-1]]
    every = [(k, a, b, c, h, 1.0 if c + h == 0 else 2 * c / (c + h)) for k, (a, b, c, h) in enumerate([*old, *more])]
    return segments.sparkSession.createDataFrame(every, SEGMENTS)
