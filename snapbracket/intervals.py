"""From dated edges to intervals, and the views of a series that are predicates on them."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from snapbracket.model import Grid, Series

_EDGE = ("src", "dst")


def within(dated: DataFrame, grid: Grid, at=F.lit) -> DataFrame:
    """The dated edges whose time `t` lies in the window of some instant of the grid, or between two windows; `at` makes
    microseconds what `t` is compared with."""
    d = dated.where(F.col("t") <= at(grid.t0 + (grid.n - 1) * grid.step))
    return d if grid.window is None else d.where(F.col("t") > at(grid.t0 - grid.window))


def runs(dated: DataFrame, grid: Grid) -> DataFrame:
    """(src, dst, first, last) of each dated edge (src, dst, t): the snapshots for which it counts. Loops are dropped."""
    up = lambda x: F.expr(f"cast(({x} - pmod({x}, {grid.step})) div {grid.step} + if(pmod({x}, {grid.step}) > 0, 1, 0) as int)")
    last = F.lit(grid.n - 1) if grid.window is None else F.least(up(f"t + {grid.window - grid.t0}") - 1, F.lit(grid.n - 1))
    r = within(dated, grid).where("src <> dst").select(*_EDGE, F.greatest(up(f"t + {-grid.t0}"), F.lit(0)).cast("int").alias("first"), last.cast("int").alias("last"))
    return r.where("first <= last") if grid.window is not None and grid.window < grid.step else r


def _joined(batches):
    """Rows (src, dst, first, last), sorted, to their maximal runs. The run that is open at a batch's end goes on in the next."""
    names, kinds = [*_EDGE, "first", "last", "prev_last", "w"], [pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.int64()]
    made = lambda *cols: pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip((*cols, np.ones(len(cols[0]), np.int64)), kinds, strict=True)], names)
    open_ = np.zeros((5, 0), np.int64)  # src, dst, first, last, prev_last
    for b in batches:
        if not b.num_rows:
            continue
        src, dst, first, last = (np.concatenate([o, b[c].to_numpy().astype(np.int64)]) for o, c in zip(open_, ("src", "dst", "first", "last")))
        fresh = np.ones(len(src), bool)
        fresh[1:] = (src[1:] != src[:-1]) | (dst[1:] != dst[:-1])
        step = np.cumsum(fresh) << 32
        reach = np.maximum.accumulate(last + step) - step  # the greatest last of an edge so far
        start = fresh.copy()
        start[1:] |= first[1:] > reach[:-1] + 1
        at = np.flatnonzero(start)
        ends = reach[np.append(at[1:], len(src)) - 1]
        before = np.where(fresh[at], -1, np.concatenate([[-1], ends[:-1]]))
        before[: open_.shape[1]] = open_[4]
        rows = np.stack([src[at], dst[at], first[at], ends, before])
        yield made(*rows[:, :-1])
        open_ = rows[:, -1:]
    if open_.size:
        yield made(*open_)


def merged(r: DataFrame) -> DataFrame:
    """Overlapping or adjacent runs of an edge made one: one shuffle and sort by edge, and a running maximum finds the gaps."""
    r = r.select(*(F.col(c).cast("long").alias(c) for c in _EDGE), F.col("first").cast("int").alias("first"), F.col("last").cast("int").alias("last"))
    return r.repartition(*_EDGE).sortWithinPartitions(*_EDGE, "first", "last").mapInArrow(_joined, "src long, dst long, first int, last int, prev_last int, w long")


def counted(r: DataFrame, n: int) -> DataFrame:
    """Weighted runs: the weight of an edge in a snapshot is how many dated edges count there; equal neighbours are one run."""
    d = r.select(*_EDGE, F.explode(F.array(F.struct(F.col("first").alias("snap"), F.lit(1).alias("d")), F.struct((F.col("last") + 1).alias("snap"), F.lit(-1).alias("d")))).alias("x"))
    d = d.groupBy(*_EDGE, F.col("x.snap").alias("snap")).agg(F.sum("x.d").alias("d")).where("d <> 0")
    by = Window.partitionBy(*_EDGE).orderBy("snap")
    d = d.withColumn("w", F.sum("d").over(by).cast("long")).withColumn("last", F.coalesce(F.lead("snap").over(by) - 1, F.lit(n - 1))).where("w > 0 and snap <= last")
    return d.withColumn("prev_last", F.coalesce(F.lag("last").over(by), F.lit(-1))).select(*_EDGE, F.col("snap").alias("first"), "last", "prev_last", "w")


def from_events(name: str, dated: DataFrame, grid: Grid, symmetric: bool = False, weighted: bool = False) -> Series:
    """A series from dated edges; a symmetric one gets both arcs of each, once their common runs are made."""
    if symmetric:
        dated = dated.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), "t")
    r = runs(dated, grid)
    r = counted(r, grid.n) if weighted else merged(r)
    if symmetric:
        arcs = F.inline(F.array(F.struct("src", "dst"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst"))))
        r = r.select(arcs, "first", "last", "prev_last", "w")
    return Series(name, r, grid.n, symmetric, weighted)


def structure(series: Series) -> DataFrame:
    """Intervals with weights forgotten: runs that a change of weight split are one again."""
    return merged(series.intervals.select("src", "dst", "first", "last")) if series.weighted else series.intervals


def expand(series: Series) -> DataFrame:
    """(snap, src, dst, w): every snapshot written out. For baselines and tests; its size is the sum of all snapshots."""
    return series.intervals.select(F.explode(F.sequence("first", "last")).alias("snap"), "src", "dst", "w")


def edges_at(series: Series, snap: int) -> DataFrame:
    return series.intervals.where((F.col("first") <= snap) & (F.col("last") >= snap)).select("src", "dst", "w")


def vertex_intervals(series: Series) -> DataFrame:
    """(vertex, first, last): maximal runs in which a vertex has an edge."""
    both = series.intervals.select(F.explode(F.array("src", "dst")).alias("src"), F.lit(0).cast("long").alias("dst"), "first", "last")
    return merged(both).select(F.col("src").alias("vertex"), "first", "last")


def change_log(series: Series) -> DataFrame:
    """(snap, src, dst, op, w_old, w_new): +1 enters, -1 leaves, 0 changes its weight, against the snapshot before."""
    by = Window.partitionBy(*_EDGE).orderBy("first")
    x = series.intervals.withColumns({"after": F.lead("first").over(by), "pw": F.lag("w").over(by)})
    enter = x.select(F.col("first").alias("snap"), *_EDGE, F.when(F.col("prev_last") == F.col("first") - 1, 0).otherwise(1).cast("byte").alias("op"), F.when(F.col("prev_last") == F.col("first") - 1, F.col("pw")).alias("w_old"), F.col("w").alias("w_new"))
    enter = enter.withColumn("op", F.when((F.col("snap") == 0), F.lit(1).cast("byte")).otherwise(F.col("op")))
    leave = x.where((F.col("last") < series.n - 1) & ~F.col("after").eqNullSafe(F.col("last") + 1)).select((F.col("last") + 1).alias("snap"), *_EDGE, F.lit(-1).cast("byte").alias("op"), F.col("w").alias("w_old"), F.lit(None).cast("long").alias("w_new"))
    return enter.union(leave)
