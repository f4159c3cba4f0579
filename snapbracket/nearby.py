"""The bracket method for hulls beyond one task: of each pair and segment only the edges near its ends are brought together.

A pair's hull is searched from both ends, a level of both a round and all pairs and segments together. What the rounds have
crossed holds every walk from u to v that is no longer than they are many, counted from both ends; so once it holds a
path of the core that short, no member's shortest path and no tie lies outside, and where one end's search has met all it can
reach, none does either. The crossed edges are then solved as a segment of their own, with the same rules and answers.

Where the core has no such path (an end whose few edges all change), that would go on over the whole hull. So once a level is
large, the members of the pairs and segments still open are searched in the same way, each as a segment of its own; as many
rounds as the deepest of them took, if the hull has met by then, hold a shortest path and all ties of every member that
has a path. For a member without one, all that the smaller set of edges can change is which rule says so.

Segments are bits of a word, so that a vertex that many of them meet on a level is one row and edges are joined once a level:
h0 and h1 are the segments whose hull leads to it from u and from v, c0 and c1 those whose core does.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from snapbracket.model import Series
from snapbracket.util import cut, folder, small_table

_QW = ["qid", "word"]
_BITS = ("h0", "h1", "c0", "c1")
_LEVEL = "qid int, word int, vertex long, h0 long, h1 long, c0 long, c1 long, joint long, met long"
#: Segments a word, and the most rows of a level that are shipped to every task.
WIDTH, SHIPPED_ROWS = 60, 300_000
#: Rows of a level from which the members are asked how many rounds they need.
ASK_ROWS = 50_000


def _masks(spans: list[tuple[int, int]], n: int) -> dict[str, Column]:
    """Bits of the segments of `word` in which a run (first, last) is alive, and those it covers. Each is an intersection of
    what its first and its last snapshot allow, looked up by word and snapshot."""

    def table(fits) -> Column:
        words = [spans[k : k + WIDTH] for k in range(0, len(spans), WIDTH)]
        return F.array(*[F.lit(sum(1 << b for b, (s, e) in enumerate(w) if fits(s, e, i))).cast("long") for w in words for i in range(n)])

    at = lambda t, c: F.element_at(t, F.col("word") * n + F.col(c) + 1)
    alive = at(table(lambda s, e, i: e >= i), "first").bitwiseAND(at(table(lambda s, e, i: s <= i), "last"))
    covers = at(table(lambda s, e, i: s >= i), "first").bitwiseAND(at(table(lambda s, e, i: e <= i), "last"))
    return {"alive": alive, "covers": covers}  # a run that covers a segment is one run there, as neighbouring runs are one


def _shipped(rows: DataFrame, stored: DataFrame) -> DataFrame:
    """`rows` are of the table `stored`, whose files tell its count."""
    return F.broadcast(rows) if stored.count() <= SHIPPED_ROWS else rows


def _edges(series: Series) -> DataFrame:
    """Runs by the vertex they are walked from; of a directed series side 0 walks from u along them, side 1 from v against them."""
    edges = series.intervals.select(F.col("src").alias("vertex"), F.col("dst").alias("other"), "first", "last", "w")
    if series.symmetric:
        return edges
    back = series.intervals.select(F.col("dst").alias("vertex"), F.col("src").alias("other"), "first", "last", "w")
    return edges.withColumn("side", F.lit(0)).unionByName(back.withColumn("side", F.lit(1)))


def _some(*cols: str) -> Column:
    return F.expr(f"({' | '.join(cols)}) <> 0")


def _stepped(series: Series, c: str) -> Column:
    """Of the segments in h0, h1, c0 or c1 those in which the edge joined to them can be walked."""
    there = F.lit(True) if series.symmetric else F.col("side") == int(c[1])
    return F.when(there, F.col(c).bitwiseAND(F.col("alive" if c[0] == "h" else "covers"))).otherwise(F.lit(0).cast("long"))


def _bits(spark: SparkSession, spans: list[tuple[int, int, int]]) -> DataFrame:
    return small_table(spark, [(k // WIDTH, 1 << k % WIDTH, *r) for k, r in enumerate(spans)], "word int, bit long, segment_id int, s int, e int")


def _rounds(series: Series, edges: DataFrame, open_: DataFrame, spans: list[tuple[int, int, int]], members: bool = False):
    """Levels from both ends of open_ (qid, word, u, v, bits) until none is open: their folder's reader, and tables (qid, word,
    u, v, bits, depth, found) of how many rounds they took and whether a path of the core was found. spans are (segment_id, s, e)."""
    spark = series.intervals.sparkSession
    masks = _masks([r[1:] for r in spans], series.n)
    nothing, old = [F.lit(0).cast("long")] * 4, [f"old_{c}" for c in _BITS]
    at, done, depth, need = f"{folder(spark)}/nearby-{uuid.uuid4().hex}", [], 0, None
    level = lambda d: spark.read.schema(_LEVEL).parquet(f"{at}/{d}")
    own = lambda side: [F.when(F.lit(c[1] == side), F.col("bits")).otherwise(F.lit(0).cast("long")).alias(c) for c in _BITS]
    ends = open_.select(*_QW, F.col("u").alias("vertex"), *own("0")).unionByName(open_.select(*_QW, F.col("v").alias("vertex"), *own("1")))
    ends.withColumns({"joint": nothing[0], "met": nothing[0]}).write.parquet(f"{at}/0")
    while not open_.isEmpty():
        front = level(depth).join(open_.select(*_QW, "bits"), _QW).select(*_QW, "vertex", *(F.col(c).bitwiseAND(F.col("bits")).alias(c) for c in _BITS)).where(_some(*_BITS))
        step = _shipped(front, level(depth)).join(edges, "vertex").withColumns(masks).select(*_QW, F.col("other").alias("vertex"), *(_stepped(series, c).alias(c) for c in _BITS)).where(_some(*_BITS))
        known = spark.read.schema(_LEVEL).parquet(*(f"{at}/{d}" for d in range(depth + 1)))
        known = known.select(*_QW, "vertex", *nothing, *_BITS).toDF(*_QW, "vertex", *_BITS, *old)
        both = step.select("*", *(x.alias(c) for x, c in zip(nothing, old, strict=True))).unionByName(known).groupBy(*_QW, "vertex").agg(*(F.bit_or(c).alias(c) for c in (*_BITS, *old)))
        meet = [F.expr(f"({x}0 | old_{x}0) & ({x}1 | old_{x}1)").alias(c) for x, c in (("h", "joint"), ("c", "met"))]
        both.select(*_QW, "vertex", *(F.expr(f"{c} & ~old_{c}").alias(c) for c in _BITS), *meet).where(_some(*_BITS)).write.parquet(f"{at}/{depth + 1}")
        depth += 1
        more = level(depth).groupBy(*_QW).agg(F.bit_or("met").alias("met"), F.expr("bit_or(h0) & bit_or(h1) & ~bit_or(met)").alias("more"))
        now = cut(open_.join(more, _QW, "left").select(*_QW, "u", "v", "bits", F.expr("bits & coalesce(met, 0L)").alias("met"), F.expr("bits & coalesce(more, 0L)").alias("left")))
        for bits, found in (("met", True), ("bits & ~left & ~met", False)):
            done.append(now.select(*_QW, "u", "v", F.expr(bits).alias("bits"), F.lit(depth).alias("depth"), F.lit(found).alias("found")).where(_some("bits")))
        open_ = now.select(*_QW, "u", "v", F.col("left").alias("bits")).where(_some("bits"))
        if members and (need is not None or level(depth).count() > ASK_ROWS):
            need = _needed(series, edges, open_, spans) if need is None else need
            hulls = level(1).select(*_QW, "joint", F.lit(1).alias("d"))
            for d in range(2, depth + 1):
                hulls = hulls.unionByName(level(d).select(*_QW, "joint", F.lit(d).alias("d")))
            hulls = hulls.where("joint <> 0").groupBy(*_QW, "d").agg(F.bit_or("joint").alias("joint"))
            early = need.join(hulls, _QW).where(_some("(joint & bit)")).groupBy(*_QW, "bit", "rounds").agg(F.min("d").alias("d"))
            early = early.select(*_QW, "bit", F.greatest("rounds", "d").alias("depth")).where(F.col("depth") <= depth)
            early = cut(open_.join(early, _QW).where(_some("(bits & bit)")).groupBy(*_QW, "u", "v", "depth").agg(F.bit_or("bit").alias("bits")))
            done.append(early.select(*_QW, "u", "v", "bits", "depth", F.lit(True).alias("found")))
            gone = early.groupBy(*_QW).agg(F.bit_or("bits").alias("gone"))
            open_ = cut(open_.join(gone, _QW, "left").select(*_QW, "u", "v", F.expr("bits & ~coalesce(gone, 0L)").alias("bits")).where(_some("bits")))
    return level, done, depth


def _union(tables: list[DataFrame]) -> DataFrame:
    out = tables[0]
    for t in tables[1:]:
        out = out.unionByName(t)
    return out


def _needed(series: Series, edges: DataFrame, open_: DataFrame, spans: list[tuple[int, int, int]]) -> DataFrame:
    """(qid, word, bit, rounds): the most rounds after which a member of a pair and segment has met, 0 where none has a path."""
    spark = series.intervals.sparkSession
    asked = cut(open_.join(F.broadcast(_bits(spark, spans)), "word").where(_some("(bits & bit)")).select(*_QW, "bit", "u", "v", "s", "e"))
    each = [(i, i, i) for i in range(series.n)]
    snaps = _bits(spark, each).select(F.col("word").alias("at"), F.col("bit").alias("one"), F.col("s").alias("snap"))
    every = asked.join(F.broadcast(snaps), F.col("snap").between(F.col("s"), F.col("e")))
    _, done, _ = _rounds(series, edges, cut(every.groupBy("qid", F.col("at").alias("word"), "u", "v").agg(F.bit_or("one").alias("bits"))), each)
    if not done:
        return asked.select(*_QW, "bit", F.lit(0).alias("rounds"))
    took = _union(done).where("found").select("qid", F.col("word").alias("at"), F.col("bits").alias("those"), "depth")
    j = every.join(took, ["qid", "at"], "left").groupBy(*_QW, "bit").agg(F.max(F.when(_some("(those & one)"), F.col("depth"))).alias("rounds"))
    return cut(j.select(*_QW, "bit", F.coalesce("rounds", F.lit(0)).alias("rounds")))


def crossed(series: Series, queries: DataFrame, segments: DataFrame) -> DataFrame:
    """(segment_id, s, e, qid, u, v, src, dst, first, last, w): for each segment and pair (unweighted, u <> v) the runs, cut to
    the segment, of the edges that its search has crossed."""
    spark = series.intervals.sparkSession
    spans = [tuple(r) for r in segments.select("segment_id", "first", "last").orderBy("segment_id").collect()]  # at most as many as snapshots
    bits = _bits(spark, spans)
    edges = _edges(series)
    kept = series.symmetric and series.intervals.storageLevel.useDisk
    edges = edges if kept else edges.persist()
    words = F.broadcast(bits.groupBy("word").agg(F.bit_or("bit").alias("bits")))
    open_ = cut(queries.where("u <> v").select("qid", "u", "v").crossJoin(words).select(*_QW, "u", "v", "bits"))
    level, done, depth = _rounds(series, edges, open_, spans, True)
    if not done:
        return open_.select(*(F.lit(None).cast(t).alias(c) for c, t in (("segment_id", "int"), ("s", "int"), ("e", "int"))), "qid", "u", "v", *(F.lit(None).cast(t).alias(c) for c, t in (("src", "long"), ("dst", "long"), ("first", "int"), ("last", "int"), ("w", "long"))))
    near = _union([level(d).withColumn("dist", F.lit(d)) for d in range(depth)]).join(_union(done), _QW).where("dist < depth")
    near = cut(near.groupBy(*_QW, "vertex").agg(*(F.bit_or(F.col(c).bitwiseAND(F.col("bits"))).alias(c) for c in ("h0", "h1"))).where(_some("h0", "h1")))
    arcs = _shipped(near, near).join(edges, "vertex").withColumns(_masks([r[1:] for r in spans], series.n))
    arcs = arcs.select(*_QW, "vertex", "other", "first", "last", "w", *(_stepped(series, c).alias(c) for c in ("h0", "h1"))).where(_some("h0", "h1"))
    arc = lambda a, b, c: F.struct(F.col(a).alias("src"), F.col(b).alias("dst"), F.col(c).alias("bits"))
    arcs = arcs.select(*_QW, "first", "last", "w", F.inline(F.array(arc("vertex", "other", "h0"), arc("other", "vertex", "h1")))).where(_some("bits"))
    arcs = arcs.groupBy(*_QW, "src", "dst", "first", "last", "w").agg(F.bit_or("bits").alias("bits"))
    arcs = arcs.join(F.broadcast(bits), "word").where(_some("(bits & bit)")).join(queries.select("qid", "u", "v"), "qid")
    out = cut(arcs.select("segment_id", "s", "e", "qid", "u", "v", "src", "dst", F.greatest("first", "s").alias("first"), F.least("last", "e").alias("last"), "w"))
    if not kept:
        edges.unpersist()
    return out
