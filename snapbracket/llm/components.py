"""Connected components: a graph of few edges in one task, a larger one by alternating large and small stars.

Nothing of the graph comes to the driver but counts and two sums a round.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from snapbracket.llm.common import cut


#: So many edges (16 bytes each) one task takes; larger graphs go by rounds of stars.
ONE_TASK = 1_000_000


def _joined(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Labels by hooking and pointer jumping over arrays."""
    parts = [(b["u"].to_numpy(), b["v"].to_numpy()) for b in batches if b.num_rows]
    if not parts:
        return
    u, v = (np.concatenate([p[k] for p in parts]) for k in (0, 1))
    nodes, back = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b, root = back[: len(u)], back[len(u) :], np.arange(len(nodes))
    while True:
        x, y = root[a], root[b]
        if (x == y).all():
            break
        np.minimum.at(root, np.maximum(x, y), np.minimum(x, y))
        while (root != root[root]).any():
            root = root[root]
    yield pa.RecordBatch.from_arrays([pa.array(nodes), pa.array(nodes[root])], ["node", "label"])


def components(edges: DataFrame, rounds: int = 40, one_task: int = ONE_TASK) -> DataFrame:
    """edges (u, v) of long node ids -> (node, label) for every node of an edge; label is the least node of its component.

    Minima are combined before they are shuffled and joined back by key, so a hub costs one row a neighbour and no task
    has to hold its neighbours. Loops and repeated edges are harmless. An empty input gives an empty result.
    """
    e = cut(edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
    if e.count() <= one_task:
        return e.coalesce(1).mapInArrow(_joined, "node long, label long")
    before = None
    for _ in range(rounds):
        both = e.union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        down = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(down, "u").select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("x")).select("x.u", "x.v")
        e = cut(small.where("u <> v").distinct())
        now = e.agg(F.count("*"), F.bit_xor(F.xxhash64("u", "v")), F.sum(F.xxhash64("v", "u") % 1000003)).first()
        if now == before:
            break
        before = now
    else:
        raise RuntimeError("components did not settle")
    return e.select(F.col("u").alias("node"), F.col("v").alias("label")).union(e.select("v", "v").distinct())
