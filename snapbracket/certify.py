"""The whole bracket method as DataFrame rules over an open set that shrinks by anti-joins. For hulls beyond one task."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from snapbracket.frontier import levels, paths, search
from snapbracket.model import Series
from snapbracket.segment import build_brackets, overlaps
from snapbracket.util import cut

_SQ = ["segment_id", "qid"]


def _edges_of(rows: DataFrame, *keys: str) -> DataFrame:
    """(keys, src, dst) of each step of `path`."""
    e = rows.select(*keys, "path", F.explode(F.sequence(F.lit(1), F.size("path") - 1)).alias("k")) if "path" in rows.columns else rows
    return e.select(*keys, F.element_at("path", F.col("k")).alias("src"), F.element_at("path", F.col("k") + 1).alias("dst"))


def _alive(rows: DataFrame, runs: DataFrame, *keys: str) -> DataFrame:
    """(keys, snap): where all steps of `path` are alive. rows has segment_id among its keys."""
    steps = _edges_of(rows.where(F.size("path") > 1), *keys)
    need = rows.select(*keys, (F.size("path") - 1).alias("need"))
    hit = steps.join(runs.select("segment_id", "src", "dst", "first", "last"), ["segment_id", "src", "dst"]).select(*keys, F.explode(F.sequence("first", "last")).alias("snap"), "src", "dst").distinct()
    return hit.groupBy(*keys, "snap").agg(F.count("*").alias("n")).join(need, list(keys)).where("n = need").select(*keys, "snap")


def frontier_paths(series: Series, queries: DataFrame, segments: DataFrame) -> DataFrame:
    """(qid, snap, dist, path, rule) for unweighted series."""
    segs = F.broadcast(segments.select("segment_id", F.col("first").alias("s"), F.col("last").alias("e")))
    brackets, runs = cut(build_brackets(series, segments)), cut(overlaps(series, segments))
    every = cut(queries.select("qid", "u", "v").crossJoin(segs))  # asked pairs times segments: the size of the answer
    same = every.where("u = v").select("qid", F.explode(F.sequence("s", "e")).alias("snap"), F.lit(0).cast("long").alias("dist"), F.array("u").alias("path"), F.lit("tight_bracket").alias("rule"))
    asked = every.where("u <> v")
    both = brackets.select(F.explode(F.when(F.col("in_core"), F.array(F.col("segment_id") * 2, F.col("segment_id") * 2 + 1)).otherwise(F.array(F.col("segment_id") * 2))).alias("key"), "src", "dst", F.lit(1).cast("long").alias("w"))
    keyed = asked.select(F.explode(F.array(F.col("segment_id") * 2, F.col("segment_id") * 2 + 1)).alias("key"), "qid", "u", "v")
    state = search(both, keyed.select("key", "qid", F.col("u").alias("vertex")), keyed.select("key", "qid", F.col("v").alias("target")))
    ends = state.join(keyed.select("key", "qid", F.col("v").alias("vertex")), ["key", "qid", "vertex"])
    d = ends.select(F.floor(F.col("key") / 2).cast("int").alias("segment_id"), "qid", (F.col("key") % 2).alias("rep"), "dist").groupBy(*_SQ).agg(F.min(F.when(F.col("rep") == 0, F.col("dist"))).alias("hd"), F.min(F.when(F.col("rep") == 1, F.col("dist"))).alias("cd"))
    asked = cut(asked.join(d, _SQ, "left"))
    way = cut(paths(state, keyed.select("key", "qid", F.col("v").alias("vertex"))).select(F.floor(F.col("key") / 2).cast("int").alias("segment_id"), "qid", (F.col("key") % 2).alias("rep"), "path"))
    core_way, hull_way = way.where("rep = 1").drop("rep"), way.where("rep = 0").drop("rep")
    none, spread = F.lit(None), F.explode(F.sequence("s", "e")).alias("snap")
    answers = [same, asked.where("hd is null").select("qid", spread, none.cast("long").alias("dist"), none.cast("array<long>").alias("path"), F.lit("no_hull_path").alias("rule"))]
    answers.append(asked.where("hd = cd").join(core_way, _SQ).select("qid", spread, F.col("cd").alias("dist"), "path", F.lit("tight_bracket").alias("rule")))
    open_ = cut(asked.where("hd is not null and not hd <=> cd"))
    lives = cut(_alive(hull_way.join(open_.select(*_SQ), _SQ), runs, *_SQ))
    answers.append(lives.join(open_.select(*_SQ, "hd"), _SQ).join(hull_way, _SQ).select("qid", "snap", F.col("hd").alias("dist"), "path", F.lit("hull_path_survives").alias("rule")))
    left = cut(open_.select(*_SQ, "u", "v", "cd", spread).join(lives, [*_SQ, "snap"], "left_anti"))
    if not left.isEmpty():
        answers += _patched(series, brackets, runs, left, core_way)
    out = answers[0]
    for a in answers[1:]:
        out = out.unionByName(a)
    return out


def _patched(series: Series, brackets: DataFrame, runs: DataFrame, left: DataFrame, core_way: DataFrame) -> list[DataFrame]:
    """Answers of the (segment, query, snapshot) still open once hull paths have failed: bounds, splices, recomputing."""
    pairs = left.select(*_SQ, "u", "v", "cd").distinct()
    deepest = pairs.agg(F.max(F.when(F.col("cd").isNull(), -1).otherwise(F.col("cd"))), F.min(F.coalesce("cd", F.lit(-1)))).first()
    cap = None if deepest[1] == -1 else max(0, deepest[0] - 2)
    there = brackets.select((F.col("segment_id") * 2).alias("key"), "src", "dst", F.lit(1).cast("long").alias("w"))
    back = brackets.select((F.col("segment_id") * 2 + 1).alias("key"), F.col("dst").alias("src"), F.col("src").alias("dst"), F.lit(1).cast("long").alias("w"))
    starts = pairs.select((F.col("segment_id") * 2).alias("key"), "qid", F.col("u").alias("vertex")).union(pairs.select((F.col("segment_id") * 2 + 1).alias("key"), "qid", F.col("v").alias("vertex")))
    maps = search(there.union(back), starts, None, cap)
    side = lambda k, c, d: maps.where(F.col("key") % 2 == k).select(F.floor(F.col("key") / 2).cast("int").alias("segment_id"), "qid", F.col("vertex").alias(c), F.col("dist").alias(d))
    extra = runs.join(brackets.where("in_core").select("segment_id", "src", "dst"), ["segment_id", "src", "dst"], "left_anti")
    bound = extra.join(side(0, "src", "du"), ["segment_id", "src"]).join(side(1, "dst", "dv"), [*_SQ, "dst"])
    bound = bound.join(pairs.select(*_SQ, "cd"), _SQ).withColumn("bound", F.col("du") + 1 + F.col("dv")).where("cd is null or bound < cd")
    bound = bound.select(*_SQ, "src", "dst", "bound", F.explode(F.sequence("first", "last")).alias("snap")).join(left.select(*_SQ, "snap"), [*_SQ, "snap"])
    bound = cut(bound)
    least = bound.groupBy(*_SQ, "snap").agg(F.min("bound").alias("least"))
    calm = left.join(least, [*_SQ, "snap"], "left_anti").join(core_way, _SQ, "left")
    out = [calm.select("qid", "snap", F.col("cd").alias("dist"), F.when(F.col("cd").isNotNull(), F.col("path")).alias("path"), F.lit("core_path_unbeaten").alias("rule"))]
    ties = cut(bound.join(least, [*_SQ, "snap"]).where("bound = least"))
    ends = ties.select((F.col("segment_id") * 2).alias("key"), "qid", F.col("src").alias("vertex")).union(ties.select((F.col("segment_id") * 2 + 1).alias("key"), "qid", F.col("dst").alias("vertex"))).distinct()
    half = cut(paths(maps, ends))
    part = lambda k, c, p: half.where(F.col("key") % 2 == k).select(F.floor(F.col("key") / 2).cast("int").alias("segment_id"), "qid", F.col("vertex").alias(c), F.col("path").alias(p))
    whole = ties.select(*_SQ, "src", "dst", "bound").distinct().join(part(0, "src", "p"), [*_SQ, "src"]).join(part(1, "dst", "q"), [*_SQ, "dst"])
    whole = cut(whole.select(*_SQ, "src", "dst", "bound", F.concat("p", F.reverse("q")).alias("path")).withColumnsRenamed({"src": "a", "dst": "b"}))
    good = _alive(whole, runs, *_SQ, "a", "b").join(ties.select(*_SQ, "snap", F.col("src").alias("a"), F.col("dst").alias("b")), [*_SQ, "snap", "a", "b"])
    chosen = cut(good.groupBy(*_SQ, "snap").agg(F.min(F.struct("a", "b")).alias("x")).select(*_SQ, "snap", "x.a", "x.b").join(whole, [*_SQ, "a", "b"]))
    out.append(chosen.select("qid", "snap", F.col("bound").alias("dist"), "path", F.lit("detour_splice").alias("rule")))
    rest = cut(left.join(least, [*_SQ, "snap"]).join(chosen.select(*_SQ, "snap"), [*_SQ, "snap"], "left_anti").select("qid", "snap", "u", "v"))
    if not rest.isEmpty():
        out.append(recompute(series, rest))
    return out


def recompute(series: Series, rest: DataFrame, want_path: bool = True) -> DataFrame:
    """Searches on the members themselves: rest (qid, snap, u, v). Paths take rounds of their own."""
    snaps = F.broadcast(rest.select(F.col("snap").alias("key")).distinct())  # at most as many as snapshots
    edges = series.intervals.join(snaps, (F.col("first") <= F.col("key")) & (F.col("last") >= F.col("key"))).select("key", "src", "dst", F.lit(1).cast("long").alias("w") if not series.weighted else "w")
    keyed = rest.select(F.col("snap").alias("key"), "qid", "u", "v")
    state = (search if series.weighted else levels)(edges, keyed.select("key", "qid", F.col("u").alias("vertex")), keyed.select("key", "qid", F.col("v").alias("target")))
    ends = state.select("key", "qid", "vertex", "dist")
    j = keyed.select("key", "qid", F.col("v").alias("vertex")).join(ends, ["key", "qid", "vertex"], "left")
    if not want_path:
        return j.select("qid", F.col("key").alias("snap"), "dist", F.lit("recompute").alias("rule"))
    way = paths(state, keyed.select("key", "qid", F.col("v").alias("vertex")))
    j = j.join(way, ["key", "qid", "vertex"], "left")
    return j.select("qid", F.col("key").alias("snap"), "dist", "path", F.lit("recompute").alias("rule"))
