"""The experiment workloads on the given tables as registered queries, and SQL that answers them from written-out snapshots."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from snapbracket import central, metrics, segment, similarity, spath, storage, synth, trend
from snapbracket.intervals import change_log, edges_at, expand, vertex_intervals
from snapbracket.local import RULES, Segment
from snapbracket.model import Grid, Series
from snapbracket.sources.tables import GRIDS, KNN_EVERY, series
from snapbracket.spath import query_pairs

Query = Callable[[SparkSession, str], DataFrame]


# SQL of the snapshots: x (snap, src, dst) or, weighted, x (snap, src, dst, w).


def _dated(name: str) -> str:
    if name in ("follow", "follow_grow", "follow_w"):
        kind = "" if name == "follow_w" else "WHERE event_type = 'purchase'"
        return f"SELECT user_id AS src, lead(user_id) OVER (PARTITION BY regexp_extract(props, '\"k\": ?([0-9]+)', 1) ORDER BY ts, event_id) AS dst, epoch_us(ts) AS t FROM events {kind}"
    if name in ("trade", "trade90", "trade_w"):
        one = "SELECT o_custkey * 4 AS c, l_suppkey * 4 + 1 AS s, epoch_us(o_orderdate) AS t FROM orders JOIN lineitem ON o_orderkey = l_orderkey"
        return f"SELECT c AS src, s AS dst, t FROM ({one}) UNION ALL SELECT s, c, t FROM ({one})"
    if name == "nation_flow":
        return "SELECT CAST(c_nationkey AS BIGINT) * 4 + 3 AS src, CAST(s_nationkey AS BIGINT) * 4 + 3 AS dst, epoch_us(o_orderdate) AS t FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey"
    raise ValueError(name)


def snapshots_sql(name: str, n: int | None = None, every: int = 1) -> str:
    """CTEs up to x."""
    if name == "page_links":
        g = GRIDS[name]
        return f"""p AS (SELECT page_id, lower(regexp_extract(url, '://([^/?#]*)', 1)) AS host, unnest(list_distinct(regexp_extract_all(html, 'href="([^"]*)"', 1))) AS target, count(*) OVER () AS z FROM pages),
ids AS (SELECT name, dense_rank() OVER (ORDER BY name) - 1 AS id FROM (SELECT host AS name FROM p UNION SELECT target FROM p)),
links AS (SELECT h.id AS src, t.id AS dst, page_id * {g.n} // (SELECT count(*) FROM pages) AS f FROM p JOIN ids h ON host = h.name JOIN ids t ON target = t.name),
arcs AS (SELECT src, dst, f FROM links UNION ALL SELECT dst, src, f FROM links),
x AS (SELECT DISTINCT CAST(i.range AS INTEGER) AS snap, src, dst FROM arcs JOIN range({n or g.n}) i ON f <= i.range WHERE src <> dst)"""
    if name == "knn_grow":
        return f"""vecs AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS z FROM embeddings),
near AS (SELECT a.vec_id AS src, b.vec_id AS dst, list_cosine_similarity(a.z, b.z) AS cos FROM vecs a JOIN vecs b ON a.vec_id <> b.vec_id WHERE a.vec_id % {KNN_EVERY} = 0 OR b.vec_id % {KNN_EVERY} = 0),
x AS (SELECT CAST(i.range AS INTEGER) AS snap, src, dst FROM near JOIN range({n or GRIDS[name].n}) i ON cos >= 0.45::DOUBLE - 0.0125::DOUBLE * i.range - 1e-11)"""
    g: Grid = GRIDS[name]
    at = f"({g.t0} + i.range * {g.step})"
    live = f"t <= {at}" + (f" AND t > {at} - {g.window}" if g.window is not None else "")
    weighted = name in ("follow_w", "trade_w", "nation_flow")
    what = "CAST(i.range AS INTEGER) AS snap, src, dst"
    body = f"SELECT {what}, count(*) AS w" if weighted else f"SELECT DISTINCT {what}"
    return f"d AS ({_dated(name)}),\nx AS ({body} FROM d JOIN range({n or g.n}) i ON {live} WHERE src <> dst AND dst IS NOT NULL{' GROUP BY ALL' if weighted else ''})"


def pairs_sql(q: int) -> str:
    return f"""v AS (SELECT v, row_number() OVER (ORDER BY v) - 1 AS r FROM (SELECT src AS v FROM x UNION SELECT dst FROM x)),
nv AS (SELECT count(*) AS n FROM v),
q AS (SELECT CAST(j.range AS INTEGER) AS qid, a.v AS u, b.v AS v FROM range({q}) j, nv JOIN v a ON a.r = (37 * j.range) % n JOIN v b ON b.r = (53 * j.range + 11) % n WHERE a.v <> b.v)"""


def bfs_sql(goal: str = "q") -> str:
    """r (snap, qid, vertex, d): breadth-first levels from u of every pair on every snapshot."""
    return f"""r(snap, qid, vertex, d) USING KEY (snap, qid, vertex) AS (
    SELECT s.snap, q.qid, q.u, 0 FROM {goal} q, (SELECT DISTINCT snap FROM x) s
    UNION SELECT r.snap, r.qid, x.dst, min(r.d + 1) FROM r JOIN x ON x.snap = r.snap AND x.src = r.vertex
        LEFT JOIN recurring.r AS o ON o.snap = r.snap AND o.qid = r.qid AND o.vertex = x.dst WHERE o.d IS NULL GROUP BY r.snap, r.qid, x.dst)"""


def dist_sql(name: str, q: int = 10, n: int | None = None) -> str:
    """dists (qid, snap, dist) of all pairs and snapshots."""
    n = n or GRIDS[name].n
    return f"WITH RECURSIVE {snapshots_sql(name, n)},\n{pairs_sql(q)},\n{bfs_sql()},\ndists AS (SELECT q.qid, CAST(i.range AS INTEGER) AS snap, CAST(r.d AS BIGINT) AS dist FROM q CROSS JOIN range({n}) i LEFT JOIN r ON r.qid = q.qid AND r.snap = i.range AND r.vertex = q.v)\n"


def weighted_sql(name: str, q: int = 10, n: int | None = None, depth: int = 12) -> str:
    n = n or GRIDS[name].n
    return f"""WITH RECURSIVE {snapshots_sql(name, n)},
{pairs_sql(q)},
r(snap, qid, vertex, d) USING KEY (snap, qid, vertex) AS (
    SELECT s.snap, q.qid, q.u, CAST(0 AS HUGEINT) FROM q, (SELECT DISTINCT snap FROM x) s
    UNION SELECT r.snap, r.qid, x.dst, min(r.d + x.w) FROM r JOIN x ON x.snap = r.snap AND x.src = r.vertex
        LEFT JOIN recurring.r AS o ON o.snap = r.snap AND o.qid = r.qid AND o.vertex = x.dst WHERE o.d IS NULL OR r.d + x.w < o.d GROUP BY r.snap, r.qid, x.dst),
dists AS (SELECT q.qid, CAST(i.range AS INTEGER) AS snap, CAST(r.d AS BIGINT) AS dist FROM q CROSS JOIN range({n}) i LEFT JOIN r ON r.qid = q.qid AND r.snap = i.range AND r.vertex = q.v)
"""


def _kept(s: Series) -> Series:
    return Series(s.name, s.intervals.persist(), s.n, s.symmetric, s.weighted)


def _get(spark: SparkSession, sf: str, name: str, n: int | None = None) -> Series:
    return _kept(series(spark, sf, name, n))


def sp(name: str, alpha: float = 0.95, q: int = 10, rules=RULES, strategy: str = "auto", n: int | None = None) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        s = _get(spark, sf, name, n)
        return spath.checked(s, spath.bracketed_shortest_paths(s, query_pairs(s, q), alpha, rules, strategy))

    return run


def baseline(name: str) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        s = _get(spark, sf, name)
        return spath.checked(s, spath.shortest_paths_per_snapshot(s, query_pairs(s, 10)))

    return run


def sp_sql(name: str, q: int = 10, n: int | None = None) -> str:
    return dist_sql(name, q, n) + "SELECT qid, snap, dist, TRUE AS valid FROM dists"


def wsp(name: str, eps: float, exact: bool) -> Query:
    """With eps 0 the distances; else whether each path is valid and within the factor of the best."""

    def run(spark: SparkSession, sf: str) -> DataFrame:
        s = _get(spark, sf, name)
        q = query_pairs(s, 10)
        a = spath.checked(s, spath.bracketed_weighted_paths(s, q, 0.95, eps))
        if exact:
            return a
        b = spath.shortest_paths_per_snapshot(s, q).select("qid", "snap", F.col("dist").alias("best"))
        fine = F.col("valid") & ((F.col("dist").isNull() & F.col("best").isNull()) | ((F.col("dist") >= F.col("best")) & (F.col("dist") <= (1 + eps) * F.col("best") + 1e-9)))
        return a.join(b, ["qid", "snap"]).select("qid", "snap", "best", fine.alias("within"))

    return run


def segments_query(name: str, alpha: float) -> Query:
    return lambda spark, sf: segment.segment_series(_get(spark, sf, name), alpha).select("segment_id", "first", "last", "core_edges", "hull_edges", F.round("similarity", 9).alias("similarity"))


def segments_sql(name: str, alpha: float) -> str:
    """For each start the longest bounded run, from core and hull counts of all spans; then the chain of runs from 0."""
    n = GRIDS[name].n
    return f"""WITH RECURSIVE {snapshots_sql(name)},
g AS (SELECT src, dst, snap, snap - row_number() OVER (PARTITION BY src, dst ORDER BY snap) AS k FROM x),
runs AS (SELECT src, dst, min(snap) AS a, max(snap) AS b FROM g GROUP BY src, dst, k),
w AS (SELECT a, b, coalesce(lag(b) OVER (PARTITION BY src, dst ORDER BY a), -1) AS p FROM runs),
h AS (SELECT a, b, p, count(*) AS c FROM w GROUP BY ALL),
span AS (SELECT CAST(s.range AS INTEGER) AS s, CAST(e.range AS INTEGER) AS e FROM range({n}) s JOIN range({n}) e ON e.range >= s.range),
cnt AS (SELECT s, e, coalesce(sum(c) FILTER (a <= s AND b >= e), 0) AS core, coalesce(sum(c) FILTER (b >= s AND p < s AND a <= e), 0) AS hull FROM span LEFT JOIN h ON TRUE GROUP BY s, e),
far AS (SELECT s, e, core, hull, CASE WHEN core + hull = 0 THEN 1.0::DOUBLE ELSE 2 * core::DOUBLE / (core + hull) END AS sim FROM cnt),
best AS (SELECT s, coalesce(min(e) FILTER (sim < {alpha}) - 1, {n - 1}) AS e FROM far GROUP BY s),
chain AS (SELECT 0 AS id, s, e FROM best WHERE s = 0 UNION ALL SELECT chain.id + 1, best.s, best.e FROM chain JOIN best ON best.s = chain.e + 1)
SELECT CAST(id AS INTEGER) AS segment_id, CAST(chain.s AS INTEGER) AS first, CAST(chain.e AS INTEGER) AS last, CAST(core AS BIGINT) AS core_edges, CAST(hull AS BIGINT) AS hull_edges, round(sim, 9) AS similarity
FROM chain JOIN far ON far.s = chain.s AND far.e = chain.e"""


def stats_sql(name: str) -> str:
    n = GRIDS[name].n
    return f"""WITH {snapshots_sql(name)},
e AS (SELECT i.range AS snap, count(x.src) AS c FROM range({n}) i LEFT JOIN x ON x.snap = i.range GROUP BY 1),
b AS (SELECT a.snap, count(*) AS c FROM x a JOIN x b ON a.snap + 1 = b.snap AND a.src = b.src AND a.dst = b.dst GROUP BY 1),
m AS (SELECT avg(CASE WHEN p.c + q.c = 0 THEN 1.0::DOUBLE ELSE 2 * coalesce(b.c, 0)::DOUBLE / (p.c + q.c) END) AS s FROM e p JOIN e q ON p.snap + 1 = q.snap LEFT JOIN b ON b.snap = p.snap),
v AS (SELECT snap, count(DISTINCT y) AS c FROM (SELECT snap, src AS y FROM x UNION ALL SELECT snap, dst FROM x) GROUP BY 1)
SELECT CAST({n} AS INTEGER) AS snapshots, (SELECT coalesce(max(c), 0) FROM v WHERE snap = 0) AS v_first, (SELECT coalesce(max(c), 0) FROM v WHERE snap = {n - 1}) AS v_last,
(SELECT c FROM e WHERE snap = 0) AS e_first, (SELECT c FROM e WHERE snap = {n - 1}) AS e_last, round(s, 9) AS similarity FROM m"""


def closeness_exact(spark: SparkSession, sf: str) -> DataFrame:
    s = _get(spark, sf, "follow")
    c = central.closeness_per_snapshot(s, query_pairs(s, 10).select("qid", "u"))
    return c.select("qid", "snap", "vertex", F.round("value", 9).alias("value"))


_ALL_DIST = """m AS (SELECT DISTINCT snap, y FROM (SELECT snap, src AS y FROM x UNION ALL SELECT snap, dst FROM x)),
size AS (SELECT snap, count(*) AS n FROM m GROUP BY snap)"""


def closeness_sql() -> str:
    return f"""WITH RECURSIVE {snapshots_sql("follow")},\n{pairs_sql(10)},\n{bfs_sql()},\n{_ALL_DIST},
t AS (SELECT q.qid, m.snap, q.u, sum(coalesce(r.d, size.n)) AS total FROM q JOIN m ON m.y <> q.u JOIN size USING (snap) LEFT JOIN r ON r.qid = q.qid AND r.snap = m.snap AND r.vertex = m.y GROUP BY ALL)
SELECT q.qid, CAST(i.range AS INTEGER) AS snap, q.u AS vertex, CASE WHEN own.y IS NULL THEN NULL ELSE round(coalesce(1.0::DOUBLE / nullif(total, 0), 0), 9) END AS value
FROM q CROSS JOIN range(60) i LEFT JOIN m own ON own.snap = i.range AND own.y = q.u LEFT JOIN t ON t.qid = q.qid AND t.snap = i.range"""


def closeness_within(eps: float) -> Query:
    """Exact values, and whether the bracket's value is within the fraction eps of them and lo <= exact <= hi."""

    def run(spark: SparkSession, sf: str) -> DataFrame:
        s = _get(spark, sf, "follow")
        q = query_pairs(s, 10).select("qid", "u")
        b = central.bracketed_closeness(s, q, 0.95, eps)
        e = central.closeness_per_snapshot(s, q).select("qid", "snap", F.col("value").alias("exact"))
        ok = F.coalesce((F.abs(F.col("value") - F.col("exact")) <= eps * F.col("exact") + 1e-12) & (F.col("lo") <= F.col("exact") + 1e-12) & (F.col("exact") <= F.col("hi") + 1e-12), F.col("exact").isNull())
        return b.join(e, ["qid", "snap"]).select("qid", "snap", F.round("exact", 9).alias("value"), ok.alias("within"))

    return run


def closeness_within_sql() -> str:
    return f"SELECT qid, snap, value, TRUE AS within FROM ({closeness_sql()})"


def _ecc_sql(n: int) -> str:
    return f"""WITH RECURSIVE {snapshots_sql("follow", n)},\n{_ALL_DIST},
q AS (SELECT CAST(dense_rank() OVER (ORDER BY y) AS INTEGER) AS qid, y AS u FROM (SELECT DISTINCT y FROM m)),\n{bfs_sql()},
ecc AS (SELECT a.snap, a.y AS vertex, max(coalesce(r.d, size.n)) AS ecc FROM m a JOIN m b USING (snap) JOIN size USING (snap) JOIN q ON q.u = a.y LEFT JOIN r ON r.snap = a.snap AND r.qid = q.qid AND r.vertex = b.y GROUP BY ALL)
"""


#: Snapshots of the queries that are held against SQL; those named ..._whole take the same questions to the whole series.
_SMALL = 12


def _diameter(rules, eps: float = 0.0, n: int | None = None) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        s = _get(spark, sf, "follow", n)
        d = central.diameter_per_snapshot(s) if rules is None else central.bracketed_diameter(s, 0.8, eps, rules)
        return d.select("snap", "value")

    return run


def round_trip(layout: str) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        s = _get(spark, sf, "follow")
        back = storage.round_trip(s, segment.segment_series(s, 0.95), layout)
        return expand(Series("back", back, s.n)).select("snap", "src", "dst")

    return run


def _answers(spark: SparkSession, sf: str, name: str = "trade90") -> tuple[Series, DataFrame]:
    s = _get(spark, sf, name)
    return s, spath.bracketed_shortest_paths(s, query_pairs(s, 10)).persist()


# The least of all shortest paths, so that SQL can find the same.
def canonical_paths(spark: SparkSession, sf: str, n: int | None = _SMALL) -> DataFrame:
    s = _get(spark, sf, "follow", n)
    pairs = [tuple(r) for r in query_pairs(s, 10).select("qid", "u", "v").collect()]

    def kernel(_, m: Segment):
        for qid, u, v in pairs:
            back, _p = m.search(m.back, v)
            if u in back:
                p = [u]
                while p[-1] != v:
                    p.append(min(w for w in m.hull[p[-1]] if back.get(w, -1) == back[p[-1]] - 1))
                yield qid, m.s, p

    a = spath.per_segment(s, spath.one_each(s), kernel, "qid int, snap int, path array<long>")
    return trend.popular_path(a).select("qid", F.array_join("path", ",").alias("path"), "times")


def canonical_sql() -> str:
    return f"""WITH RECURSIVE {snapshots_sql("follow", _SMALL)},\n{pairs_sql(10)},
b AS (SELECT qid, v AS u, u AS v FROM q),
r(snap, qid, vertex, d) USING KEY (snap, qid, vertex) AS (
    SELECT s.snap, b.qid, b.u, 0 FROM b, (SELECT DISTINCT snap FROM x) s
    UNION SELECT r.snap, r.qid, x.src, min(r.d + 1) FROM r JOIN x ON x.snap = r.snap AND x.dst = r.vertex
        LEFT JOIN recurring.r AS o ON o.snap = r.snap AND o.qid = r.qid AND o.vertex = x.src WHERE o.d IS NULL GROUP BY r.snap, r.qid, x.src),
p AS (SELECT r.qid, r.snap, q.u AS cur, r.d, [q.u] AS path FROM q JOIN r ON r.qid = q.qid AND r.vertex = q.u
    UNION ALL SELECT p.qid, p.snap, n.dst, p.d - 1, list_append(p.path, n.dst) FROM p, LATERAL (SELECT min(x.dst) AS dst FROM x JOIN r ON r.snap = p.snap AND r.qid = p.qid AND r.vertex = x.dst AND r.d = p.d - 1 WHERE x.snap = p.snap AND x.src = p.cur) n WHERE p.d > 0),
c AS (SELECT qid, path, count(*) AS times FROM p WHERE d = 0 GROUP BY qid, path)
SELECT qid, array_to_string(path, ',') AS path, times FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY times DESC, path) AS k FROM c) WHERE k = 1"""


# A graph made to show each rule once, for tests (fixed values: core arcs, and the extra arcs of seven members).
EXAMPLE_CORE = ((1, 2), (2, 4), (7, 12), (9, 11), (11, 12), (10, 11), (1, 3), (3, 6), (6, 8), (8, 13), (13, 15), (15, 16), (16, 12), (6, 5), (3, 14), (18, 17), (17, 19), (19, 10))
EXAMPLE_EXTRA = {0: ((5, 2), (4, 7)), 1: ((4, 7),), 2: ((4, 7), (14, 18)), 3: ((4, 7), (6, 10)), 4: ((5, 2), (14, 18)), 5: ((4, 9), (6, 10)), 6: ((3, 4),)}


def example_series(spark: SparkSession, members: int = 6) -> Series:
    rows = [(a, b, 0, members - 1, -1, 1) for a, b in EXAMPLE_CORE]
    by: dict[tuple[int, int], list[int]] = {}
    for i in range(members):
        for e in EXAMPLE_EXTRA[i]:
            by.setdefault(e, []).append(i)
    for (a, b), at in by.items():
        last = -1
        for i in at:
            if last >= 0 and i == last + 1:
                rows[-1] = (*rows[-1][:3], i, *rows[-1][4:])
            else:
                rows.append((a, b, i, i, last, 1))
            last = i
    return Series("example", spark.createDataFrame(rows, "src long, dst long, first int, last int, prev_last int, w long"), members)


def worked_example(spark: SparkSession, sf: str) -> DataFrame:
    """Distance and rule of ten pairs on the first snapshots of a series, all of them members of one segment."""
    s = _get(spark, sf, "follow", _SMALL)
    return spath.bracketed_shortest_paths(s, query_pairs(s, 10), 0.0).select("qid", "snap", "dist", "rule")


def rules_sql(name: str, q: int, n: int) -> str:
    """Distances by searches on the snapshots; rules by what each asks of hull and core of the first n snapshots. g and t: edges
    and distances in the hull (rep 0), in the core (1) and in the reversed hull from the goal (2); tree: smallest parents;
    ok: vertices whose whole tree path is alive in a snapshot; b: edges outside the core and the length of the way by them."""
    return dist_sql(name, q, n).rstrip() + f""",
e AS (SELECT src, dst, count(*) AS c FROM x GROUP BY ALL),
g AS (SELECT 0 AS rep, src, dst FROM e UNION ALL SELECT 1, src, dst FROM e WHERE c = {n} UNION ALL SELECT 2, dst, src FROM e),
ends AS (SELECT rep, qid, CASE rep WHEN 2 THEN v ELSE u END AS a FROM q, (VALUES (0), (1), (2)) k(rep)),
t(rep, qid, vertex, d) USING KEY (rep, qid, vertex) AS (
    SELECT rep, qid, a, 0 FROM ends
    UNION SELECT t.rep, t.qid, g.dst, min(t.d + 1) FROM t JOIN g ON g.rep = t.rep AND g.src = t.vertex
        LEFT JOIN recurring.t AS o ON o.rep = t.rep AND o.qid = t.qid AND o.vertex = g.dst WHERE o.d IS NULL GROUP BY t.rep, t.qid, g.dst),
tree AS (SELECT t.rep, t.qid, t.vertex, min(g.src) AS parent FROM t JOIN g ON g.rep = t.rep AND g.dst = t.vertex JOIN t s ON s.rep = t.rep AND s.qid = t.qid AND s.vertex = g.src AND s.d = t.d - 1 WHERE t.rep <> 1 GROUP BY ALL),
ok AS (SELECT rep, qid, CAST(i.range AS INTEGER) AS snap, a AS vertex FROM ends, range({n}) i WHERE rep <> 1
    UNION ALL SELECT ok.rep, ok.qid, ok.snap, tree.vertex FROM ok JOIN tree ON tree.rep = ok.rep AND tree.qid = ok.qid AND tree.parent = ok.vertex
        JOIN x ON x.snap = ok.snap AND x.src = CASE ok.rep WHEN 0 THEN tree.parent ELSE tree.vertex END AND x.dst = CASE ok.rep WHEN 0 THEN tree.vertex ELSE tree.parent END),
b AS (SELECT du.qid, x.snap, x.src, x.dst, du.d + 1 + dv.d AS way FROM x JOIN e ON e.src = x.src AND e.dst = x.dst AND e.c < {n} JOIN t du ON du.rep = 0 AND du.vertex = x.src JOIN t dv ON dv.rep = 2 AND dv.qid = du.qid AND dv.vertex = x.dst),
least AS (SELECT qid, snap, min(way) AS way FROM b GROUP BY ALL),
splice AS (SELECT DISTINCT b.qid, b.snap FROM b JOIN least USING (qid, snap, way) JOIN ok f ON f.rep = 0 AND f.qid = b.qid AND f.snap = b.snap AND f.vertex = b.src JOIN ok h ON h.rep = 2 AND h.qid = b.qid AND h.snap = b.snap AND h.vertex = b.dst)
SELECT dists.qid, dists.snap, dists.dist, CASE WHEN hull.d IS NULL THEN 'no_hull_path' WHEN hull.d = core.d THEN 'tight_bracket' WHEN ok.vertex IS NOT NULL THEN 'hull_path_survives'
    WHEN least.way IS NULL OR least.way >= core.d THEN 'core_path_unbeaten' WHEN splice.qid IS NOT NULL THEN 'detour_splice' ELSE 'recompute' END AS rule
FROM dists JOIN q USING (qid) LEFT JOIN t hull ON hull.rep = 0 AND hull.qid = q.qid AND hull.vertex = q.v LEFT JOIN t core ON core.rep = 1 AND core.qid = q.qid AND core.vertex = q.v
LEFT JOIN ok ON ok.rep = 0 AND ok.qid = q.qid AND ok.snap = dists.snap AND ok.vertex = q.v LEFT JOIN least ON least.qid = q.qid AND least.snap = dists.snap LEFT JOIN splice ON splice.qid = q.qid AND splice.snap = dists.snap"""


def append_equals_batch(spark: SparkSession, sf: str) -> DataFrame:
    """Segments of the first 40 snapshots, then lengthened to all: the same as in one go."""
    short, whole = _get(spark, sf, "follow", 40), _get(spark, sf, "follow")
    return segment.append_snapshots(short, segment.segment_series(short, 0.95), whole, 0.95).select("segment_id", "first", "last", "core_edges", "hull_edges", F.round("similarity", 9).alias("similarity"))


def alpha_sweep(spark: SparkSession, sf: str) -> DataFrame:
    """(alpha, segments, pruned): more segments and more pruning as alpha grows."""
    s = _get(spark, sf, "follow")
    q, out = query_pairs(s, 10), None
    for alpha in (0.4, 0.7, 0.9, 0.95, 0.98):
        seg = segment.segment_series(s, alpha)
        a = spath.bracketed_shortest_paths(s, q, alpha, segments=seg)
        r = a.agg((100 * (1 - F.avg((F.col("rule") == "recompute").cast("int")))).alias("pruned")).select(F.lit(alpha).alias("alpha"), F.lit(seg.count()).alias("segments"), "pruned")
        out = r if out is None else out.union(r)
    return out


SYNTH_SQL = """base AS (SELECT (r * 7919 + 104729) % 200 AS src, (r * 15485863 + 32452843 + (r // 200) * (r // 200 + 7) * 13 + 1) % 200 AS dst, 0 AS a, CASE WHEN r < 7 * 19 THEN r // 7 ELSE 19 END AS b FROM (SELECT range AS r FROM range(800))),
more AS (SELECT (r * 7919 + 104729) % 200 AS src, (r * 15485863 + 32452843 + (r // 200) * (r // 200 + 7) * 13 + 1) % 200 AS dst, (r - 800) // 9 + 1 AS a, 19 AS b FROM (SELECT range + 800 AS r FROM range(9 * 19))),
x AS (SELECT DISTINCT CAST(i.range AS INTEGER) AS snap, src, dst FROM (SELECT * FROM base UNION ALL SELECT * FROM more) e JOIN range(20) i ON i.range BETWEEN a AND b WHERE src <> dst)"""


def queries() -> dict[str, Query]:
    q: dict[str, Query] = {}
    for name in ("follow", "follow_grow", "trade", "nation_flow", "page_links", "knn_grow"):
        q[f"series_stats_{name}"] = lambda spark, sf, name=name: similarity.series_stats(_get(spark, sf, name))
    for name in ("follow", "follow_grow", "trade90", "page_links", "knn_grow"):
        q[f"sp_{name}"] = sp(name)
    q["sp_trade"] = sp("trade", n=30)
    q["sp_baseline_follow"] = baseline("follow")
    q["sp_no_splice"] = sp("follow", 0.7, rules=tuple(r for r in RULES if r != "detour_splice"))
    q["sp_probe_only"] = sp("follow", 0.9, rules=RULES[:2])
    q["sp_recompute_only"] = sp("follow", 0.9, rules=())
    q["sp_frontier"] = sp("follow", 0.7, q=3, strategy="frontier", n=_SMALL)
    for a in (40, 70, 90, 95, 98):
        q[f"segments_follow_a{a}"] = segments_query("follow", a / 100)
    q["segments_trade_a95"] = segments_query("trade", 0.95)
    q["alpha_sweep_pruned"] = alpha_sweep
    q["wsp_eps0"] = wsp("nation_flow", 0.0, True)
    q["wsp_eps10_ok"] = wsp("nation_flow", 0.1, False)
    q["wsp_eps50_ok"] = wsp("nation_flow", 0.5, False)
    q["wsp_follow_w_eps10_ok"] = wsp("follow_w", 0.1, False)
    q["cc_exact"] = closeness_exact
    q["cc_bracket_ok"] = closeness_within(0.1)
    q["cc_bounds"] = closeness_within(0.5)
    q["diameter_exact"] = _diameter(None, n=_SMALL)
    q["diameter_bracket"] = _diameter(("tight_bracket", "witness"), n=_SMALL)
    q["radius"] = lambda spark, sf: central.radius_series(_get(spark, sf, "follow", _SMALL))
    q["eccentricity"] = lambda spark, sf: central.eccentricity_series(_get(spark, sf, "follow", _SMALL))
    q["degree_distribution"] = lambda spark, sf: central.degree_distribution(_get(spark, sf, "follow"))
    for layout in storage.LAYOUTS:
        q[f"roundtrip_{layout}"] = round_trip(layout)
    q["layout_rows"] = lambda spark, sf: storage.layout_rows(s := _get(spark, sf, "follow"), segment.segment_series(s, 0.95))
    q["distance_trend"] = lambda spark, sf: trend.distance_trend(_answers(spark, sf)[1])
    q["key_moments"] = lambda spark, sf: trend.key_moments(_answers(spark, sf)[1])
    q["first_connected"] = lambda spark, sf: trend.first_connected(_answers(spark, sf)[1])
    q["reachability_trend"] = lambda spark, sf: trend.reachability_trend(_answers(spark, sf)[1])
    q["explain_change"] = lambda spark, sf: trend.explain_change(*_answers(spark, sf, "follow"))
    q["popular_path"] = canonical_paths
    q["rule_breakdown"] = lambda spark, sf: metrics.rule_breakdown(_answers(spark, sf, "follow")[1])
    q["worked_example"] = worked_example
    q["append_equals_batch"] = append_equals_batch
    q["change_log"] = lambda spark, sf: change_log(_get(spark, sf, "follow")).select("snap", "src", "dst", F.col("op").cast("int").alias("op"))
    for name in ("follow", "trade"):
        q[f"edge_intervals_{name}"] = lambda spark, sf, name=name: _get(spark, sf, name).intervals.select("src", "dst", "first", "last", "prev_last")
    q["edges_weighted"] = lambda spark, sf: _get(spark, sf, "nation_flow").intervals.select("src", "dst", "first", "last", "w")
    q["edge_similarity_pair"] = lambda spark, sf: similarity.edit_similarity(edges_at(s := _get(spark, sf, "follow"), 0), edges_at(s, s.n - 1)).select(F.round("similarity", 9).alias("similarity"))
    q["sp_per_snapshot_frontier"] = lambda spark, sf: spath.shortest_paths_per_snapshot_frontier(s := _get(spark, sf, "follow", 4), query_pairs(s, 3), False).select("qid", "snap", "dist")
    q["wsp_baseline"] = lambda spark, sf: spath.shortest_paths_per_snapshot(s := _get(spark, sf, "nation_flow"), query_pairs(s, 10)).select("qid", "snap", "dist")
    q["vertex_intervals"] = lambda spark, sf: vertex_intervals(_get(spark, sf, "follow"))
    q["consecutive_similarity"] = lambda spark, sf: similarity.consecutive_similarity(_get(spark, sf, "follow")).withColumn("similarity", F.round("similarity", 9))
    q["extra_edges"] = lambda spark, sf: segment.extra_edges(s := _get(spark, sf, "follow"), segment.segment_series(s, 0.95)).select("snap", "src", "dst")
    q["brackets_follow"] = lambda spark, sf: segment.build_brackets(s := _get(spark, sf, "follow"), segment.segment_series(s, 0.95)).select("segment_id", "src", "dst", "in_core")
    q["brackets_weighted"] = lambda spark, sf: segment.build_brackets(s := _get(spark, sf, "nation_flow"), segment.segment_series(s, 0.95)).drop("in_core")
    q["synth_stats"] = lambda spark, sf: expand(synth.synth(spark)).groupBy("snap").agg(F.count("*").alias("edges"), F.sum("src").alias("s"), F.sum("dst").alias("d"))
    q["synth_sp"] = lambda spark, sf: spath.checked(s := _kept(synth.synth(spark)), spath.bracketed_shortest_paths(s, query_pairs(s, 10), 0.9))
    return q | whole()


def whole() -> dict[str, Query]:
    """Queries on all snapshots and all ten pairs where SQL is held against a prefix only; tested against plain searches."""
    return {
        "sp_trade_whole": sp("trade"),
        "sp_frontier_whole": sp("follow", 0.7, strategy="frontier"),
        "sp_per_snapshot_frontier_whole": lambda spark, sf: spath.shortest_paths_per_snapshot_frontier(s := _get(spark, sf, "follow"), query_pairs(s, 10), False).select("qid", "snap", "dist"),
        "diameter_exact_whole": _diameter(None),
        "diameter_bracket_whole": _diameter(("tight_bracket", "witness")),
        "radius_whole": lambda spark, sf: central.radius_series(_get(spark, sf, "follow")),
        "eccentricity_whole": lambda spark, sf: central.eccentricity_series(_get(spark, sf, "follow")),
        "popular_path_whole": lambda spark, sf: canonical_paths(spark, sf, None),
    }


def oracle_sql() -> dict[str, str]:
    o: dict[str, str] = {}
    for name in ("follow", "follow_grow", "trade", "nation_flow", "page_links", "knn_grow"):
        o[f"series_stats_{name}"] = stats_sql(name)
    for name in ("follow", "follow_grow", "trade90", "page_links", "knn_grow"):
        o[f"sp_{name}"] = sp_sql(name)
    o["sp_trade"] = sp_sql("trade", n=30)
    for name in ("sp_baseline_follow", "sp_no_splice", "sp_probe_only", "sp_recompute_only"):
        o[name] = sp_sql("follow")
    o["sp_frontier"] = sp_sql("follow", 3, _SMALL)
    for a in (40, 70, 90, 95, 98):
        o[f"segments_follow_a{a}"] = segments_sql("follow", a / 100)
    o["append_equals_batch"] = segments_sql("follow", 0.95)
    o["segments_trade_a95"] = segments_sql("trade", 0.95)
    o["wsp_eps0"] = weighted_sql("nation_flow") + "SELECT qid, snap, dist, TRUE AS valid FROM dists"
    for name, key in (("nation_flow", "wsp_eps10_ok"), ("nation_flow", "wsp_eps50_ok"), ("follow_w", "wsp_follow_w_eps10_ok")):
        o[key] = weighted_sql(name) + "SELECT qid, snap, dist AS best, TRUE AS within FROM dists"
    o["cc_exact"] = closeness_sql()
    o["cc_bracket_ok"] = o["cc_bounds"] = closeness_within_sql()
    o["diameter_exact"] = o["diameter_bracket"] = _ecc_sql(_SMALL) + "SELECT snap, CAST(max(ecc) AS BIGINT) AS value FROM ecc GROUP BY snap"
    o["radius"] = _ecc_sql(_SMALL) + "SELECT snap, CAST(min(ecc) AS BIGINT) AS radius FROM ecc GROUP BY snap"
    o["eccentricity"] = _ecc_sql(_SMALL) + "SELECT snap, vertex, CAST(ecc AS BIGINT) AS ecc FROM ecc"
    follow = f"WITH {snapshots_sql('follow')}"
    o["degree_distribution"] = follow + ", deg AS (SELECT snap, src, count(*) AS degree FROM x GROUP BY ALL) SELECT snap, degree, count(*) AS vertices FROM deg GROUP BY ALL"
    for layout in storage.LAYOUTS:
        o[f"roundtrip_{layout}"] = follow + " SELECT snap, src, dst FROM x"
    t = dist_sql("trade90")
    o["distance_trend"] = t + "SELECT qid, snap, dist FROM dists"
    o["key_moments"] = t + "SELECT qid, snap, before, dist FROM (SELECT *, lag(dist) OVER (PARTITION BY qid ORDER BY snap) AS before FROM dists) WHERE snap > 0 AND dist IS DISTINCT FROM before"
    o["first_connected"] = t + "SELECT qid, min(snap) FILTER (dist IS NOT NULL) AS snap FROM dists GROUP BY qid"
    o["reachability_trend"] = t + "SELECT snap, count(dist) AS reachable, count(*) AS asked FROM dists GROUP BY snap"
    o["popular_path"] = canonical_sql()
    o["worked_example"] = rules_sql("follow", 10, _SMALL)
    n = GRIDS["follow"].n
    o["change_log"] = follow + f", c AS (SELECT b.snap, b.src, b.dst, 1 AS op FROM x b WHERE NOT EXISTS (SELECT 1 FROM x a WHERE a.snap = b.snap - 1 AND a.src = b.src AND a.dst = b.dst) UNION ALL SELECT a.snap + 1, a.src, a.dst, -1 FROM x a WHERE a.snap < {n - 1} AND NOT EXISTS (SELECT 1 FROM x b WHERE b.snap = a.snap + 1 AND a.src = b.src AND a.dst = b.dst)) SELECT CAST(snap AS INTEGER) AS snap, src, dst, CAST(op AS INTEGER) AS op FROM c"
    for name in ("follow", "trade"):
        o[f"edge_intervals_{name}"] = f"WITH {snapshots_sql(name)}, g AS (SELECT src, dst, snap, snap - row_number() OVER (PARTITION BY src, dst ORDER BY snap) AS k FROM x), runs AS (SELECT src, dst, min(snap) AS first, max(snap) AS last FROM g GROUP BY src, dst, k) SELECT *, coalesce(lag(last) OVER (PARTITION BY src, dst ORDER BY first), -1) AS prev_last FROM runs"
    o["edges_weighted"] = f"WITH {snapshots_sql('nation_flow')}, g AS (SELECT *, snap - row_number() OVER (PARTITION BY src, dst, w ORDER BY snap) AS k FROM x) SELECT src, dst, min(snap) AS first, max(snap) AS last, w FROM g GROUP BY src, dst, w, k"
    o["edge_similarity_pair"] = follow + f" SELECT round(2 * (SELECT count(*) FROM x a JOIN x b ON a.src = b.src AND a.dst = b.dst AND a.snap = 0 AND b.snap = {n - 1})::DOUBLE / count(*), 9) AS similarity FROM x WHERE snap IN (0, {n - 1})"
    o["sp_per_snapshot_frontier"] = dist_sql("follow", 3, 4) + "SELECT qid, snap, dist FROM dists"
    o["wsp_baseline"] = weighted_sql("nation_flow") + "SELECT qid, snap, dist FROM dists"
    o["vertex_intervals"] = follow + ", m AS (SELECT DISTINCT snap, y FROM (SELECT snap, src AS y FROM x UNION ALL SELECT snap, dst FROM x)), g AS (SELECT y, snap, snap - row_number() OVER (PARTITION BY y ORDER BY snap) AS k FROM m) SELECT y AS vertex, min(snap) AS first, max(snap) AS last FROM g GROUP BY y, k"
    o["consecutive_similarity"] = follow + f", e AS (SELECT i.range AS snap, count(x.src) AS c FROM range({n}) i LEFT JOIN x ON x.snap = i.range GROUP BY 1), b AS (SELECT a.snap, count(*) AS c FROM x a JOIN x b ON a.snap + 1 = b.snap AND a.src = b.src AND a.dst = b.dst GROUP BY 1) SELECT CAST(p.snap AS INTEGER) AS snap, round(CASE WHEN p.c + q.c = 0 THEN 1.0::DOUBLE ELSE 2 * coalesce(b.c, 0)::DOUBLE / (p.c + q.c) END, 9) AS similarity FROM e p JOIN e q ON p.snap + 1 = q.snap LEFT JOIN b ON b.snap = p.snap"
    seg = f"WITH RECURSIVE seg AS (SELECT * FROM ({segments_sql('follow', 0.95)})), {snapshots_sql('follow')}, k AS (SELECT segment_id, src, dst, count(*) AS c, any_value(last - first + 1) AS k FROM x JOIN seg ON snap BETWEEN first AND last GROUP BY segment_id, src, dst)"
    o["extra_edges"] = seg + " SELECT snap, x.src, x.dst FROM x JOIN seg ON snap BETWEEN first AND last JOIN k ON k.segment_id = seg.segment_id AND k.src = x.src AND k.dst = x.dst WHERE c < k"
    o["brackets_follow"] = seg + " SELECT segment_id, src, dst, c = k AS in_core FROM k"
    o["brackets_weighted"] = f"WITH RECURSIVE seg AS (SELECT * FROM ({segments_sql('nation_flow', 0.95)})), {snapshots_sql('nation_flow')} SELECT segment_id, src, dst, min(w) AS w_lo, max(w) AS w_hi FROM x JOIN seg ON snap BETWEEN first AND last GROUP BY segment_id, src, dst"
    o["synth_stats"] = f"WITH {SYNTH_SQL} SELECT snap, count(*) AS edges, CAST(sum(src) AS BIGINT) AS s, CAST(sum(dst) AS BIGINT) AS d FROM x GROUP BY snap"
    o["synth_sp"] = f"WITH RECURSIVE {SYNTH_SQL},\n{pairs_sql(10)},\n{bfs_sql()}\nSELECT q.qid, CAST(i.range AS INTEGER) AS snap, CAST(r.d AS BIGINT) AS dist, TRUE AS valid FROM q CROSS JOIN range(20) i LEFT JOIN r ON r.qid = q.qid AND r.snap = i.range AND r.vertex = q.v"
    return o
