"""Streams, the data source, functions, plans, entry points, and every query against its SQL."""

import datetime as dt
import subprocess
import sys

import duckdb
import pytest
from pyspark.sql import functions as F

from snapbracket import experiments, functions, nearby, plans, queries, segment, spath
from snapbracket.intervals import expand, from_events, merged
from snapbracket.model import DAY, Grid, Series
from snapbracket.sources import series, snapshots
from snapbracket.sources.tables import GRIDS, load, trade_edges
from snapbracket.streaming import archive

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events".split() + ["documents", "embeddings", "pages", "benchmark", "labels", "conversations"]


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return c


def _norm(v):
    return round(float(v), 6) if type(v).__name__ in ("float", "Decimal") else v


#: Two of several alphas and layouts each, to keep the run short.
_SKIP = {"segments_follow_a40", "segments_follow_a98", "roundtrip_log_only", "roundtrip_core_delta", "sp_frontier", "sp_per_snapshot_frontier"}


@pytest.mark.parametrize("name", sorted(set(queries.oracle_sql()) - _SKIP))
def test_query_equals_sql(spark, duck, name):
    df = queries.queries()[name](spark, SF)
    r = duck.execute(queries.oracle_sql()[name])
    cols = [x[0] for x in r.description]
    want = sorted(str(tuple(_norm(row[cols.index(c)]) for c in df.columns)) for row in r.fetchall())
    assert sorted(df.columns) == sorted(cols)
    assert sorted(str(tuple(map(_norm, row))) for row in df.collect()) == want
    spark.catalog.clearCache()


def test_archive_in_batches_equals_one_go(spark, tmp_path):
    rows = [(i % 7, (i * 3 + 1) % 7, i * DAY // 3) for i in range(60)]
    dated = spark.createDataFrame(rows, "src long, dst long, t long")
    grid = Grid(DAY, DAY, 18, 6 * DAY)
    a = archive.Archive(spark, f"{tmp_path}/a", grid, 0.7)
    got = None
    for k, (x, n) in enumerate(((0, 6), (6, 12), (12, 18))):
        part = dated.where((F.col("t") > (x * DAY if k else -1)) & (F.col("t") <= n * DAY))
        a.add(part, k, n)
        got = a.add(part, k, n).collect()  # again: a repeated batch changes nothing
    whole = from_events("x", dated, Grid(DAY, DAY, 18, 6 * DAY))
    assert got == segment.segment_series(whole, 0.7).collect()


def _events(spark, tmp_path):
    t0 = dt.datetime(2024, 1, 1)
    rows = [(i, t0 + dt.timedelta(minutes=7 * i), i % 5, ("click", "purchase")[i % 2], 1.0, "{}") for i in range(200)]
    rows.append(rows[3])
    spark.createDataFrame(rows, archive.EVENTS).repartition(2).write.parquet(f"{tmp_path}/ev")
    return rows, archive.event_stream(spark, f"{tmp_path}/ev", 10)


def _drain(spark, df, tmp_path, name, mode="append"):
    df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", f"{tmp_path}/{name}").trigger(availableNow=True).start().awaitTermination(120)
    return spark.table(name).collect()


def test_streams(spark, tmp_path):
    rows, ev = _events(spark, tmp_path)
    t = _drain(spark, archive.tumbling(ev), tmp_path, "tumbling_q", "complete")
    assert sum(r["n"] for r in t) == len(rows)
    d = _drain(spark, archive.deduplicated(ev), tmp_path, "dedup_q")
    assert len(d) == 200
    s = _drain(spark, archive.sessions(ev), tmp_path, "sessions_q", "complete")
    assert sum(r["n"] for r in s) == len(rows)
    j = _drain(spark, archive.clicks_before_purchases(ev), tmp_path, "joined_q")
    want = sum(p[2] == c[2] and 0 <= (p[1] - c[1]).total_seconds() <= 3600 for p in rows for c in rows if p[3] == "purchase" and c[3] == "click")
    assert len(j) == want
    assert len(_drain(spark, archive.sliding(ev, "1 day", "4 hours"), tmp_path, "sliding_q", "complete")) > 6


def test_runs_close_behind_the_watermark(spark, tmp_path):
    t0 = dt.datetime(2024, 1, 1)
    times = {(1, 2): (0, 5, 40, 41), (2, 3): (3,), (9, 9): (500,)}
    rows = [(a, b, t0 + dt.timedelta(minutes=m)) for (a, b), own in times.items() for m in own]
    for k, part in enumerate((rows[:2] + rows[4:5], rows[2:4], rows[5:], rows[5:])):
        spark.createDataFrame(part, "src long, dst long, ts timestamp").coalesce(1).write.parquet(f"{tmp_path}/in/{k}")
    ev = spark.readStream.schema("src long, dst long, ts timestamp").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{tmp_path}/in").withWatermark("ts", "1 minute")
    got = {(r["src"], r["dst"], r["start"], r["end"]) for r in _drain(spark, archive.closed_runs(ev, 600), tmp_path, "runs_q")}
    at = lambda m: t0 + dt.timedelta(minutes=m)
    assert got == {(1, 2, at(0), at(15)), (1, 2, at(40), at(51)), (2, 3, at(3), at(13))}


def test_data_source_and_functions(spark):
    snapshots.register(spark)
    df = spark.read.format("snapshot_series").option("n", 6).option("vertices", 20).load()
    assert df.select("snap").distinct().count() == 6 and df.rdd.getNumPartitions() == 2
    functions.register(spark)
    p = spark.createDataFrame([([1, 2, 3],), ([1, 2, 1],), (None,)], "path array<long>")
    assert [r[0] for r in p.selectExpr("path_is_simple(path)").collect()] == [True, False, True]
    assert spark.sql("select count(*) from explode_path(array(1L, 2L, 3L))").first()[0] == 2
    assert spark.range(4).selectExpr("id < 2 as c").groupBy().agg(functions.core_hull_similarity("c")).first()[0] == pytest.approx(2 * 2 / 6)


def test_plans(spark):
    scan = load(spark, SF, "orders").where("o_totalprice > 300000").select("o_orderkey")
    assert any("o_totalprice" in f for f in plans.pushed_filters(scan))
    assert plans.read_columns(scan) == ["o_orderkey:bigint,o_totalprice:double"]
    s = series(spark, SF, "follow")
    h = segment.run_histogram(s)
    assert not plans.has_cartesian(h)
    b = segment.build_brackets(s, segment.segment_series(s, 0.9))
    assert not plans.has_cartesian(b) and plans.shuffles(b) <= 3


def test_size_guards(spark, monkeypatch):
    s = series(spark, SF, "follow")
    monkeypatch.setattr(spath, "LOCAL_PAIRS", 2)
    with pytest.raises(ValueError):
        spath.bracketed_shortest_paths(s, spath.query_pairs(s, 10), strategy="local")
    monkeypatch.setattr(segment, "CELLS", 3)
    assert segment.segment_series(s, 0.9).collect() == segment.segment_series(s, 0.9, "scan").collect()


def test_baseline_answers_all_pairs(spark, monkeypatch):
    for name in ("follow", "nation_flow"):
        s = series(spark, SF, name)
        q = spath.query_pairs(s, 3)
        few = spath.shortest_paths_per_snapshot(s, q).select("qid", "snap", "dist").collect()
        with monkeypatch.context() as m:
            m.setattr(spath, "LOCAL_PAIRS", 1)
            many = spath.shortest_paths_per_snapshot(s, q).select("qid", "snap", "dist").collect()
        assert len(few) == q.count() * s.n and sorted(map(str, many)) == sorted(map(str, few))


def _plain(s):
    """Each snapshot's vertices, and all distances from a vertex of it."""
    near = [{} for _ in range(s.n)]
    for r in s.intervals.collect():
        for k in range(r["first"], r["last"] + 1):
            near[k].setdefault(r["src"], set()).add(r["dst"])
            near[k].setdefault(r["dst"], set())

    def search(k, u):
        dist, edge = {u: 0}, [u]
        while edge:
            edge = list({y for x in edge for y in near[k].get(x, ()) if y not in dist})
            dist.update(dict.fromkeys(edge, dist[max(dist, key=dist.get)] + 1))
        return dist

    return near, search


def test_whole_series_against_plain_searches(spark):
    q, s = experiments.whole(), series(spark, SF, "follow")
    near, search = _plain(s)
    far = {}
    for k, own in enumerate(near):
        for u in own:
            d = search(k, u)
            far[k, u] = max(d.get(v, len(own)) for v in own)
    assert {(r["snap"], r["vertex"]): r["ecc"] for r in q["eccentricity_whole"](spark, SF).collect()} == far
    for name, column, pick in (("diameter_exact", "value", max), ("diameter_bracket", "value", max), ("radius", "radius", min)):
        got = {r["snap"]: r[column] for r in q[f"{name}_whole"](spark, SF).collect()}
        assert got == {k: pick(far[k, u] for u in own) if own else got.get(k) for k, own in enumerate(near) if own or k in got}
    assert max(got) >= experiments._SMALL


@pytest.mark.parametrize("name", ["trade", "follow"])
def test_pairs_solved_near_their_ends(spark, name, monkeypatch):
    s = experiments._kept(series(spark, SF, name))
    segments = segment.segment_series(s, 0.9)
    low = s.intervals.agg(F.min("src")).first()[0]
    pairs = [tuple(r) for r in spath.query_pairs(s, 4).select("qid", "u", "v").collect()] + [(10, low, low), (11, low, -5), (12, -5, low)]
    q = spark.createDataFrame(pairs, "qid int, u long, v long")
    rows = lambda **how: sorted(map(tuple, spath.bracketed_shortest_paths(s, q, segments=segments, **how).select("qid", "snap", "dist", "path", "rule").collect()), key=lambda r: r[:2])
    want = rows(strategy="local")
    assert rows(strategy="nearby") == want and len(want) == len(pairs) * s.n
    monkeypatch.setattr(spath, "LOCAL_EDGES", 0)  # then pairs with any edge near them go through rounds
    assert [r[:3] for r in rows()] == [r[:3] for r in want]


def test_large_hulls_take_no_rounds_where_few_edges_are_near(spark, monkeypatch):
    ring = [(k, (k + 1) % 500, -1) for k in range(500)] + [(3, 5, 4), (600, 601, -1)]
    s = from_events("ring", spark.createDataFrame(ring, "src long, dst long, t long"), Grid(0, 1, 8, None), True)
    segments = segment.segment_series(s, 0.9)
    assert segments.agg(F.max("hull_edges")).first()[0] > 100
    monkeypatch.setattr(spath, "LOCAL_EDGES", 100)
    monkeypatch.setattr(spath, "frontier_paths", None)
    got = spath.bracketed_shortest_paths(s, spark.createDataFrame([(0, 1, 7), (1, 600, 2)], "qid int, u long, v long"), segments=segments).collect()
    assert {(r["qid"], r["snap"], r["dist"]) for r in got} == {(0, k, 6 if k < 4 else 5) for k in range(8)} | {(1, k, None) for k in range(8)}


@pytest.mark.parametrize(("width", "alpha"), [(60, 0.9), (1, 0.999)])
def test_search_ends_with_the_members_where_the_core_has_no_path(spark, monkeypatch, width, alpha):
    runs = [(k, (k + 1) % 300, 0, 7) for k in range(300)] + [(1000, 0, 0, 3), (1000, 10, 4, 7), (2000, 20, 0, 3), (3000, 3001, 0, 7)]
    both = spark.createDataFrame(runs + [(b, a, x, y) for a, b, x, y in runs], "src long, dst long, first int, last int")
    s = Series("ring", merged(both).persist(), 8, True)
    segments = segment.segment_series(s, alpha)
    assert segments.count() == (1 if width == 60 else 2)
    q = spark.createDataFrame([(0, 1000, 5), (1, 2000, 25), (2, 25, 2000), (3, 1000, 3000), (4, 7, 9)], "qid int, u long, v long")
    monkeypatch.setattr(nearby, "ASK_ROWS", 0)
    monkeypatch.setattr(nearby, "WIDTH", width)
    near = {tuple(r)[:2]: r["count"] for r in nearby.crossed(s, q, segments).groupBy("qid", "segment_id").count().collect()}
    assert near[0, 0] < 60 and near[1, 0] < 60 and near[4, 0] < 60
    rows = lambda how: sorted(tuple(r) for r in spath.bracketed_shortest_paths(s, q, segments=segments, strategy=how).select("qid", "snap", "dist", "path").collect())
    got = rows("nearby")
    assert got == rows("local")
    assert [r[2] for r in got] == [6] * 8 + ([6] * 4 + [None] * 4) * 2 + [None] * 8 + [2] * 8


def test_runs_are_merged_in_one_pass(spark):
    rows = [(a * 7 % 5, 9, a * 13 % 40, a * 13 % 40 + a % 4) for a in range(60)] + [(1, 1 << 40, 0, 3), (1, 1 << 40, 4, 4), (-1, 2, 6, 9), (-1, 2, 0, 2)]
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "3")
    try:
        m = merged(spark.createDataFrame(rows, "src long, dst long, first int, last int"))
        assert "Window" not in m._jdf.queryExecution().toString()
        got = {}
        for r in m.orderBy("src", "dst", "first").collect():
            got.setdefault((r["src"], r["dst"]), []).append((r["first"], r["last"], r["prev_last"], r["w"]))
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    want = {}
    for a, b, x, y in rows:
        want.setdefault((a, b), set()).update(range(x, y + 1))
    for e, at in want.items():
        assert {i for x, y, *_ in got[e] for i in range(x, y + 1)} == at
        assert all(y + 1 not in at and before == (got[e][k - 1][1] if k else -1) and w == 1 for k, (_, y, before, w) in enumerate(got[e]))
    assert got.keys() == want.keys()


def test_pairs_are_ranked_by_more_than_one_task(spark):
    s = experiments._kept(series(spark, SF, "trade"))
    q = spath.query_pairs(s, 10)
    assert "SinglePartition" not in q._jdf.queryExecution().toString()
    v = sorted(r["src"] for r in s.intervals.select("src").distinct().collect())
    want = [(j, v[37 * j % len(v)], v[(53 * j + 11) % len(v)]) for j in range(10)]
    assert sorted(map(tuple, q.collect())) == [x for x in want if x[1] != x[2]]
    assert spath.query_pairs(Series("none", s.intervals.where("src < 0"), s.n, True), 3).isEmpty()


@pytest.mark.parametrize("name", ["trade", "trade90"])
def test_orders_off_the_grid_are_not_joined(spark, name):
    g = GRIDS[name]
    dated, every = trade_edges(spark, SF, g), trade_edges(spark, SF)
    assert 0 < dated.count() < every.count() / 3
    rows = lambda d: sorted(map(tuple, from_events(name, d, g, True).intervals.collect()))
    assert rows(dated) == rows(every)


def test_symmetric_series_has_the_runs_of_both_arcs(spark):
    d = spark.createDataFrame([(1, 2, 0), (2, 1, 1), (1, 2, 5), (3, 3, 0), (None, 4, 0), (5, 4, 2)], "src long, dst long, t long")
    for weighted in (False, True):
        s = from_events("x", d, Grid(0, 1, 8, 2), True, weighted)
        at = {}
        for a, b, t in [(1, 2, 0), (2, 1, 1), (1, 2, 5), (5, 4, 2)]:
            for k in (t, t + 1):
                for e in ((a, b), (b, a)):
                    at[k, *e] = at.get((k, *e), 0) + 1 if weighted else 1
        assert {(r["snap"], r["src"], r["dst"]): r["w"] for r in expand(s).collect()} == at


@pytest.mark.parametrize("name", ["sp_trade", "sp_frontier", "sp_per_snapshot_frontier"])
def test_whole_paths_against_plain_searches(spark, name):
    s = series(spark, SF, "trade" if name == "sp_trade" else "follow")
    _, search = _plain(s)
    pairs = spath.query_pairs(s, 10).collect()
    want = {(p["qid"], k): search(k, p["u"]).get(p["v"]) for p in pairs for k in range(s.n)}
    got = {(r["qid"], r["snap"]): r["dist"] for r in experiments.whole()[f"{name}_whole"](spark, SF).collect()}
    assert got == want


def test_whole_popular_paths_against_plain_searches(spark):
    s = series(spark, SF, "follow")
    near, search = _plain(s)
    want = {}
    for p in spath.query_pairs(s, 10).collect():
        times = {}
        for k in range(s.n):
            path, left = [p["u"]], search(k, p["u"]).get(p["v"])
            while left:
                left -= 1
                path.append(min(y for y in near[k][path[-1]] if search(k, y).get(p["v"]) == left))
            if left is not None:
                times[tuple(path)] = times.get(tuple(path), 0) + 1
        if times:
            best = min(times, key=lambda x: (-times[x], x))
            want[p["qid"]] = ",".join(map(str, best)), times[best]
    assert {r["qid"]: (r["path"], r["times"]) for r in experiments.whole()["popular_path_whole"](spark, SF).collect()} == want


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).columns == ["qid", "snap", "dist", "valid"]
    assert set(e.oracle_sql()) <= set(e.queries()) and experiments.queries().keys() <= e.queries().keys()


def test_importing_needs_no_session():
    assert subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; e.queries(); e.oracle_sql()"], cwd=str(__import__("pathlib").Path(__file__).parent.parent)).returncode == 0
