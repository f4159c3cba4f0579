"""Series of snapshots: the grid of instants, and edges as intervals of snapshot numbers in which they are alive."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import types as T

HOUR = 3_600_000_000
DAY = 24 * HOUR


@dataclass(frozen=True)
class Grid:
    """Snapshot i stands at t0 + i * step (microseconds); a dated edge is alive there for `window` after its time, or for good."""

    t0: int
    step: int
    n: int
    window: int | None = None


@dataclass(frozen=True)
class Series:
    """intervals: one row for each maximal run (src, dst, first, last, prev_last, w) of snapshots that hold an edge.

    Weighted series have a row for each run of equal weight. prev_last is the end of the edge's run before, or -1.
    """

    name: str
    intervals: DataFrame
    n: int
    symmetric: bool = False
    weighted: bool = False


INTERVALS = T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType()), T.StructField("first", T.IntegerType()), T.StructField("last", T.IntegerType()), T.StructField("prev_last", T.IntegerType()), T.StructField("w", T.LongType())])
SEGMENTS = "segment_id int, first int, last int, core_edges long, hull_edges long, similarity double"
BRACKETS = "segment_id int, src long, dst long, in_core boolean, w_lo long, w_hi long"
ANSWERS = "qid int, snap int, dist long, path array<long>, rule string"
