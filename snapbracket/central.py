"""Closeness, eccentricity, diameter, radius and degrees through a series, by bracket and by search on every snapshot.

Sums and maxima run over the vertices of the member in question (those with an edge there), so core, member and hull
are compared over one vertex set. Unreachable vertices count as the size of that set ("penalty"; with weights as one
more than the sum of the hull's weights) or make closeness 0 ("strict", of closeness only).
"""

from __future__ import annotations

from itertools import repeat

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from snapbracket.local import Segment
from snapbracket.model import Series
from snapbracket.segment import segment_series
from snapbracket.spath import LOCAL_PAIRS, one_each, per_segment

CLOSENESS = "qid int, snap int, vertex long, lo double, hi double, value double, rule string"
DIAMETER = "snap int, lo long, hi long, value long, rule string"


def _members(s: Segment) -> dict[int, set[int]]:
    out = {i: set() for i in range(s.s, s.e + 1)}
    for (a, b), own in s.runs.items():
        for x, y, _ in own:
            for i in range(x, y + 1):
                out[i] |= {a, b}
    return out


def _far(s: Segment, universe: set[int]) -> int:
    return 1 + sum(max(w for *_, w in own) for own in s.runs.values()) if s.weighted else len(universe)


def _value(dist: dict[int, int], u: int, universe: set[int], far: int, mode: str) -> float:
    if mode == "strict" and any(x not in dist for x in universe):
        return 0.0
    total = sum(dist.get(x, far) for x in universe if x != u)
    return 1 / total if total else 0.0


def segment_closeness(s: Segment, u: int, eps: float, mode: str, rules: tuple[str, ...]):
    """(snap, lo, hi, value, rule): midpoint of the bracket where that is sure to be within the fraction eps."""
    universe = _members(s)
    hd, hp = s.search(s.hull, u)
    cd, _ = s.search(s.core, u)
    order = sorted(hd, key=lambda x: hd[x])
    for i in range(s.s, s.e + 1):
        own = universe[i]
        if u not in own:
            yield i, None, None, None, "absent"
            continue
        far = _far(s, own)
        hi, lo = _value(hd, u, own, far, mode), _value(cd, u, own, far, mode)
        if "whole_segment" in rules and lo * (1 + 2 * eps) >= hi:
            yield i, lo, hi, (lo + hi) / 2, "whole_segment"
            continue
        if "tree_checked" in rules:
            # vertices whose whole tree path lives in the member keep that path's length as an upper bound
            upper: dict[int, int] = {u: 0}
            for x in order:
                if x != u and hp[x] in upper:
                    w = s.weight(hp[x], x, i)
                    if w is not None:
                        upper[x] = upper[hp[x]] + w
            best = {x: min(upper.get(x, far), cd.get(x, far)) for x in own if x in upper or x in cd}
            lo = max(lo, _value(best, u, own, far, mode))
            if lo * (1 + 2 * eps) >= hi:
                yield i, lo, hi, (lo + hi) / 2, "tree_checked"
                continue
        d, _ = s.search(s.member(i), u)
        v = _value(d, u, own, far, mode)
        yield i, lo, hi, v, "recompute"


def bracketed_closeness(series: Series, queries: DataFrame, alpha: float = 0.95, eps: float = 0.1, mode: str = "penalty", rules: tuple[str, ...] = ("whole_segment", "tree_checked"), segments: DataFrame | None = None) -> DataFrame:
    """queries (qid, u) -> CLOSENESS rows of every snapshot."""
    segments = segment_series(series, alpha) if segments is None else segments
    asked = [tuple(r) for r in queries.select("qid", "u").limit(LOCAL_PAIRS + 1).collect()]
    if len(asked) > LOCAL_PAIRS:
        raise ValueError("more vertices than one task takes; ask in parts")
    return per_segment(series, segments, lambda _, s: ((q, i, u, lo, hi, v, r) for q, u in asked for i, lo, hi, v, r in segment_closeness(s, u, eps, mode, rules)), CLOSENESS)


def closeness_per_snapshot(series: Series, queries: DataFrame, mode: str = "penalty") -> DataFrame:
    return bracketed_closeness(series, queries, mode=mode, rules=(), segments=one_each(series))


def _widest(search, adj, universe: set[int], far: int) -> tuple[int, tuple[int, int], int]:
    """Largest distance between vertices of the set, a pair that has it, and the least eccentricity."""
    best, pair, radius = -1, (0, 0), None
    for u in sorted(universe):
        d, _ = search(adj, u)
        ecc, at = max(((d.get(x, far), -x) for x in universe), default=(0, -u))
        if ecc > best:
            best, pair = ecc, (u, -at)
        radius = ecc if radius is None else min(radius, ecc)
    return max(best, 0), pair, radius or 0


def _plain_diameter(s: Segment, eps: float, rules: tuple[str, ...]):
    """`segment_diameter` without weights. A few searches give the hull's lower bound: its whole diameter takes as long as
    a member's, which is exact."""
    known: dict[bytes, tuple[int, int, tuple[int, int]]] = {}
    for i in range(s.s, s.e + 1):
        own = s.vertices(i)
        far, key = len(own), own.tobytes()
        if not far:
            yield i, 0, 0, 0, "tight_bracket"
            continue
        if rules and key not in known:
            (hull, _), (core, pair) = s.far_apart(own, far, "hull", "max", 8), s.far_apart(own, far, "core", "max")
            known[key] = int(hull.max()), int(core.max()), pair
        lo, hi, (u, v) = known[key] if rules else (0, far, (0, 0))
        if "tight_bracket" in rules and hi <= (1 + eps) * lo:
            yield i, lo, hi, hi, "tight_bracket"
            continue
        if "witness" in rules:  # the pair that is widest in the core may be as wide in the member
            d = int(s.living(i)[2].levels(u, v)[0][v])
            lo = max(lo, d if d >= 0 else far)
            if hi <= (1 + eps) * lo:
                yield i, lo, hi, hi, "witness"
                continue
        yield i, lo, hi, int(s.far_apart(own, far, i, "max")[0].max()), "recompute"


def segment_diameter(s: Segment, eps: float, rules: tuple[str, ...]):
    """(snap, lo, hi, value, rule); penalty mode, so the hull's diameter is a lower and the core's an upper bound."""
    if not s.weighted:
        yield from _plain_diameter(s, eps, rules)
        return
    universe, known = _members(s), {}
    for i in range(s.s, s.e + 1):
        own = frozenset(universe[i])
        if not own:
            yield i, 0, 0, 0, "tight_bracket"
            continue
        far = _far(s, own)
        if rules and own not in known:
            known[own] = _widest(s.search, s.hull, own, far), _widest(s.search, s.core, own, far)
        lo, hi = (known[own][0][0], known[own][1][0]) if rules else (0, far)
        if "tight_bracket" in rules and hi <= (1 + eps) * lo:
            yield i, lo, hi, hi, "tight_bracket"
            continue
        if "witness" in rules:  # the pair that is widest in the core may be as wide in the member
            u, v = known[own][1][1]
            d, _ = s.search(s.member(i), u, v)
            lo = max(lo, d.get(v, far))
            if hi <= (1 + eps) * lo:
                yield i, lo, hi, hi, "witness"
                continue
        yield i, lo, hi, _widest(s.search, s.member(i), own, far)[0], "recompute"


def bracketed_diameter(series: Series, alpha: float = 0.95, eps: float = 0.0, rules: tuple[str, ...] = ("tight_bracket", "witness"), segments: DataFrame | None = None) -> DataFrame:
    segments = segment_series(series, alpha) if segments is None else segments
    return per_segment(series, segments, lambda _, s: segment_diameter(s, eps, rules), DIAMETER)


def diameter_per_snapshot(series: Series) -> DataFrame:
    return bracketed_diameter(series, rules=(), segments=one_each(series))


def eccentricity_series(series: Series) -> DataFrame:
    """(snap, vertex, ecc) with unreachable vertices counted as the number of vertices."""

    def kernel(_, s: Segment):
        if not s.weighted:
            own = s.vertices(s.s)
            if len(own):
                far = s.far_apart(own, len(own), "hull")[0]
                yield from zip(repeat(s.s), s.names[own].tolist(), far.tolist())
            return
        own = _members(s)[s.s]
        for u in sorted(own):
            d, _ = s.search(s.hull, u)
            yield s.s, u, max(d.get(x, _far(s, own)) for x in own)

    return per_segment(series, one_each(series), kernel, "snap int, vertex long, ecc long")


def radius_series(series: Series) -> DataFrame:
    """(snap, radius): the least eccentricity of each snapshot that has vertices."""
    if series.weighted:
        return eccentricity_series(series).groupBy("snap").agg(F.min("ecc").alias("radius"))

    def kernel(_, s: Segment):
        own = s.vertices(s.s)
        if len(own):
            yield s.s, int(s.far_apart(own, len(own), "hull", "min")[0].min())

    return per_segment(series, one_each(series), kernel, "snap int, radius long")


def degrees(series: Series) -> DataFrame:
    """(first, last, vertex, degree): out-degrees as runs, from entries and exits alone."""
    d = series.intervals.select("src", F.explode(F.array(F.struct(F.col("first").alias("snap"), F.lit(1).alias("d")), F.struct((F.col("last") + 1).alias("snap"), F.lit(-1).alias("d")))).alias("x")).groupBy("src", "x.snap").agg(F.sum("x.d").alias("d"))
    by = Window.partitionBy("src").orderBy("snap")
    r = d.withColumn("degree", F.sum("d").over(by).cast("long")).withColumn("last", F.coalesce(F.lead("snap").over(by) - 1, F.lit(series.n - 1)))
    return r.where("degree > 0 and snap <= last").select(F.col("snap").alias("first"), "last", F.col("src").alias("vertex"), "degree")


def degree_distribution(series: Series) -> DataFrame:
    """(snap, degree, vertices)."""
    return degrees(series).select(F.explode(F.sequence("first", "last")).alias("snap"), "degree").groupBy("snap", "degree").agg(F.count("*").alias("vertices"))
