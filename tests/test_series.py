"""Segments, brackets and answers against plain searches on random series."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from snapbracket import central, certify, experiments, frontier, local, metrics, segment, similarity, spath, storage, synth, trend
from snapbracket.intervals import change_log, counted, expand, from_events, merged
from snapbracket.local import RULES, Segment, bfs, dijkstra
from snapbracket.model import Grid, Series


def made(spark, seed, n=8, v=9, e=26, weighted=False):
    """A random series whose edges die and return."""
    r = random.Random(seed)
    rows = []
    for a, b in {(r.randrange(v), r.randrange(v)) for _ in range(e)}:
        if a != b:
            for _ in range(r.randint(1, 2 + 2 * weighted)):
                x = r.randrange(n)
                rows.append((a, b, x, r.randint(x, n - 1)))
    df = spark.createDataFrame(rows, "src long, dst long, first int, last int")
    return Series("made", (counted(df, n) if weighted else merged(df)).persist(), n, weighted=weighted)


def snapshots(s):
    out = [{} for _ in range(s.n)]
    for r in s.intervals.collect():
        for i in range(r["first"], r["last"] + 1):
            out[i].setdefault(r["src"], {})[r["dst"]] = r["w"]
    return out


@pytest.mark.parametrize("seed", range(4))
@pytest.mark.parametrize("alpha", [0.0, 0.5, 0.8, 1.0])
def test_strategies_cut_alike(spark, seed, alpha):
    s = made(spark, seed)
    a, b, c = (segment.segment_series(s, alpha, k).collect() for k in ("histogram", "scan", "per_segment"))
    assert a == b == c
    assert [r["first"] for r in a] == [0] + [r["last"] + 1 for r in a[:-1]] and a[-1]["last"] == s.n - 1
    if alpha == 0:
        assert len(a) == 1


def test_greedy_segments_cannot_be_longer(spark):
    s = made(spark, 3)
    at = [{(a, b) for a, w in x.items() for b in w} for x in snapshots(s)]
    for r in segment.segment_series(s, 0.7).collect():
        assert 2 * r["core_edges"] >= 0.7 * (r["core_edges"] + r["hull_edges"])
        if r["last"] + 1 < s.n:
            members = at[r["first"] : r["last"] + 2]
            c, h = set.intersection(*members), set.union(*members)
            assert 2 * len(c) < 0.7 * (len(c) + len(h))


def test_brackets_bound_members(spark):
    s = made(spark, 5)
    seg = segment.segment_series(s, 0.6)
    at = [{(a, b) for a, w in x.items() for b in w} for x in snapshots(s)]
    b = segment.build_brackets(s, seg).collect()
    for r in seg.collect():
        hull = {(x["src"], x["dst"]) for x in b if x["segment_id"] == r["segment_id"]}
        core = {(x["src"], x["dst"]) for x in b if x["segment_id"] == r["segment_id"] and x["in_core"]}
        members = at[r["first"] : r["last"] + 1]
        assert core == set.intersection(*members) and hull == set.union(*members)
        for i, m in enumerate(members, r["first"]):
            own = {(x["src"], x["dst"]) for x in segment.extra_edges(s, seg, i).collect()}
            assert own == m - core


@pytest.mark.parametrize("seed", range(5))
@pytest.mark.parametrize("rules", [RULES, RULES[:2], (), tuple(x for x in RULES if x != "hull_path_survives")])
def test_answers_equal_plain_searches(spark, seed, rules):
    s = made(spark, seed)
    q = spath.query_pairs(s, 6).persist()
    a = spath.bracketed_shortest_paths(s, q, 0.5, rules)
    got = {(r["qid"], r["snap"]): r["dist"] for r in a.collect()}
    adj = snapshots(s)
    for r in q.collect():
        for i in range(s.n):
            assert got[r["qid"], i] == bfs(adj[i], r["u"])[0].get(r["v"])
    assert len(got) == q.count() * s.n and spath.checked(s, a).where("not valid").count() == 0


def test_frontier_equals_local(spark):
    s = experiments.example_series(spark, 7)
    q = spark.createDataFrame([(0, 1, 12), (1, 12, 1), (2, 1, 4), (3, 5, 5), (4, 3, 7)], "qid int, u long, v long")
    a, b = (spath.bracketed_shortest_paths(s, q, 0.8, strategy=x).drop("path").collect() for x in ("local", "frontier"))
    assert sorted(map(str, a)) == sorted(map(str, b))
    c = certify.recompute(s, q.crossJoin(spark.range(7).select(F.col("id").cast("int").alias("snap"))))
    assert {(r["qid"], r["snap"], r["dist"]) for r in c.collect()} == {(r["qid"], r["snap"], r["dist"]) for r in a}


@pytest.mark.parametrize("deepest", [None, 2])
def test_levels_equal_search(spark, deepest):
    """rounds that only add their level give the labels of those that write all anew."""
    s = made(spark, 3)
    e = s.intervals.select(F.explode(F.sequence("first", "last")).alias("key"), "src", "dst", F.lit(1).cast("long").alias("w"))
    q = spath.query_pairs(s, 5).crossJoin(spark.range(s.n).select(F.col("id").cast("int").alias("key")))
    starts, ends = q.select("key", "qid", F.col("u").alias("vertex")), q.select("key", "qid", F.col("v").alias("target"))
    for t in (None, ends):
        a, b = (sorted(map(tuple, f(e, starts, t, deepest).select("key", "qid", "vertex", "dist", "parent").collect())) for f in (frontier.search, frontier.levels))
        assert a == b and len(a) > q.count()


def test_worked_example(spark):
    s = experiments.example_series(spark, 7)
    q = spark.createDataFrame([(0, 1, 12)], "qid int, u long, v long")
    a = {r["snap"]: r for r in spath.bracketed_shortest_paths(s, q, 0.8).collect()}
    assert [a[i]["dist"] for i in range(7)] == [4, 4, 4, 4, 7, 5, 7]
    assert [a[i]["rule"] for i in range(7)] == ["hull_path_survives"] * 4 + ["core_path_unbeaten", "detour_splice", "recompute"]
    assert a[5]["path"] == [1, 2, 4, 9, 11, 12]


@pytest.mark.parametrize("eps", [0.0, 0.1, 0.3, 0.5])
@pytest.mark.parametrize("seed", range(3))
def test_weighted_tolerance(spark, eps, seed):
    s = made(spark, seed, weighted=True)
    q = spath.query_pairs(s, 6).persist()
    a = spath.bracketed_weighted_paths(s, q, 0.5, eps)
    adj = snapshots(s)
    where = {r["qid"]: (r["u"], r["v"]) for r in q.collect()}
    for r in a.collect():
        u, v = where[r["qid"]]
        best = dijkstra(adj[r["snap"]], u)[0].get(v)
        assert (r["dist"] is None) == (best is None)
        if best is not None:
            assert best <= r["dist"] <= (1 + eps) * best + 1e-9
    assert spath.checked(s, a).where("not valid").count() == 0


def test_core_edges_that_are_lighter_in_a_member_count_as_extra():
    """Bounds over edges outside the core alone would call 10 unbeaten where a core edge's own weight gives 4."""
    s = Segment(0, 1, [(1, 2, 0, 0, 9), (1, 2, 1, 1, 3), (2, 3, 0, 1, 1), (1, 3, 0, 1, 20)], True)
    outside = [(a, b) for (a, b) in s.runs if (a, b) not in s.core_w]
    assert not outside and (1, 2, 3) in s.extras()[1]
    assert [d for _, d, _, _ in s.answer(1, 3)] == [10, 4]


def test_negative_weights_are_refused(spark):
    bad = spark.createDataFrame([(1, 2, 0, 1, -1, 0)], "src long, dst long, first int, last int, prev_last int, w long")
    q = spark.createDataFrame([(0, 1, 2)], "qid int, u long, v long")
    with pytest.raises(Exception, match="positive"):
        spath.bracketed_weighted_paths(Series("bad", bad, 2, weighted=True), q).collect()


@pytest.mark.parametrize("seed", range(3))
@pytest.mark.parametrize("weighted", [False, True])
def test_closeness_is_within_its_tolerance(spark, seed, weighted):
    s = made(spark, seed, weighted=weighted)
    q = spark.createDataFrame([(i, i) for i in range(6)], "qid int, u long")
    exact = {(r["qid"], r["snap"]): r["value"] for r in central.closeness_per_snapshot(s, q).collect()}
    for eps in (0.1, 0.4):
        for r in central.bracketed_closeness(s, q, 0.4, eps).collect():
            e = exact[r["qid"], r["snap"]]
            if weighted and e is not None and r["rule"] == "recompute":
                continue  # the penalty of unreachable vertices depends on the segment
            assert (r["value"] is None) == (e is None)
            if e is not None and not weighted:
                assert abs(r["value"] - e) <= eps * e + 1e-12 and r["lo"] <= e + 1e-12 and e <= r["hi"] + 1e-12


@pytest.mark.parametrize("seed", range(3))
def test_diameter_bracket_is_exact(spark, seed):
    s = made(spark, seed)
    a = {r["snap"]: r["value"] for r in central.bracketed_diameter(s, 0.5).collect()}
    assert a == {r["snap"]: r["value"] for r in central.diameter_per_snapshot(s).collect()}


@pytest.mark.parametrize("seed", range(4))
def test_eccentricities_of_places(seed):
    """Hull, core and member against a search from every vertex; with a ring all are reached, so bounds settle them."""
    r = random.Random(seed)
    n, last = 25, 3
    rows = {(a, (a + 1) % n): (a, (a + 1) % n, 0, last, 1) for a in range(n)} if seed % 2 else {}
    for _ in range(60):
        a, b, x = r.randrange(n), r.randrange(n), r.randrange(last + 1)
        if a != b:
            rows[a, b] = a, b, x, r.randint(x, last), 1
    s = Segment(0, last, list(rows.values()))
    for i in range(last + 1):
        own = s.vertices(i)
        names = s.names[own].tolist()
        for where, adj in (("hull", s.hull), ("core", s.core), (i, s.member(i))):
            want = [min(len(names), max(bfs(adj, u)[0].get(x, len(names)) for x in names)) for u in names]
            got, (u, v) = s.far_apart(own, len(names), where)
            assert got.tolist() == want
            assert min(len(names), bfs(adj, int(s.names[u]))[0].get(int(s.names[v]), len(names))) == max(want)
            assert s.far_apart(own, len(names), where, "max")[0].max() == max(want)
            assert s.far_apart(own, len(names), where, "max", 2)[0].max() <= max(want)
            assert s.far_apart(own, len(names), where, "min")[0].min() == min(want)
            g = s._graph(np.arange(len(s.a))), s._back(np.arange(len(s.a)))
            able = local._reach_all(*g, own)
            assert local._spread(*g, able, own).tolist() == [max(bfs(s.hull, int(s.names[u]))[0][x] for x in names) for u in able]


def test_diameter_of_large_snapshots_takes_few_searches(monkeypatch):
    """one search a vertex would be 20000 of them."""
    n, took = 10000, []
    rows = [(a, (a + d) % n, 0, 1, 1) for a in range(n) for d in (1, n - 1)] + [(0, n, 0, 1, 1), (0, n + 1, 0, 0, 1)]
    plain = local.Graph.levels
    monkeypatch.setattr(local.Graph, "levels", lambda g, *a: took.append(1) or plain(g, *a))
    assert [x[3] for x in central.segment_diameter(Segment(0, 1, rows), 0.0, ())] == [n + 2, n + 1] and len(took) < 50


@pytest.mark.parametrize("layout", storage.LAYOUTS)
def test_layouts_are_lossless_on_disk(spark, tmp_path, layout):
    s = made(spark, 2)
    seg = segment.segment_series(s, 0.6)
    storage.encode(s, seg, layout, f"file://{tmp_path}/x")
    back = storage.decode(spark, f"file://{tmp_path}/x", layout, s.n)
    key = ["src", "dst", "first", "last", "prev_last"]
    assert sorted(back.select(*key).collect()) == sorted(s.intervals.select(*key).collect())
    assert storage.layout_bytes(spark, f"file://{tmp_path}/x") > 0


def test_empty_and_single_snapshots(spark):
    none = spark.createDataFrame([], "src long, dst long, first int, last int")
    s = Series("none", merged(none), 3)
    assert segment.segment_series(s, 0.9).collect()[0]["last"] == 2
    q = spark.createDataFrame([(0, 1, 2), (1, 1, 1)], "qid int, u long, v long")
    got = spath.bracketed_shortest_paths(s, q).collect()
    assert len(got) == 6 and all(r["dist"] == (0 if r["qid"] else None) for r in got)
    assert similarity.average_similarity(s).first()[0] == 1.0
    one = Series("one", merged(spark.createDataFrame([(1, 2, 0, 0)], "src long, dst long, first int, last int")), 1)
    assert spath.bracketed_shortest_paths(one, q).where("qid = 0").first()["dist"] == 1


def test_grid_of_trailing_windows(spark):
    """Alive where T - window < t <= T."""
    rows = [(1, 2, t) for t in (0, 5, 10, 11)]
    s = from_events("x", spark.createDataFrame(rows, "src long, dst long, t long"), Grid(0, 5, 6, 10), weighted=True)
    got = {r["snap"]: r["w"] for r in expand(s).collect()}
    assert got == {i: w for i in range(6) if (w := sum(5 * i - 10 < t <= 5 * i for _, _, t in rows))}


def test_reversed_arcs_swap_pairs(spark):
    s = made(spark, 1)
    back = Series("back", s.intervals.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "first", "last", "prev_last", "w"), s.n)
    q = spath.query_pairs(s, 5).persist()
    a = {(r["qid"], r["snap"]): r["dist"] for r in spath.bracketed_shortest_paths(s, q, 0.5).collect()}
    b = {(r["qid"], r["snap"]): r["dist"] for r in spath.bracketed_shortest_paths(back, q.select("qid", F.col("v").alias("u"), F.col("u").alias("v")), 0.5).collect()}
    assert a == b


def test_alpha_trend_and_measures(spark):
    s = synth.synth(spark, n=12, vertices=97, degree=3, change=40)
    s = Series(s.name, s.intervals.persist(), s.n)
    q = spath.query_pairs(s, 20).persist()
    n, pruned = [], []
    for alpha in (0.3, 0.8, 0.95):
        seg = segment.segment_series(s, alpha)
        a = spath.bracketed_shortest_paths(s, q, alpha, segments=seg).persist()
        n.append(seg.count())
        pruned.append(metrics.pruned_share(a))
        assert abs(metrics.rule_breakdown(a).agg(F.sum("share")).first()[0] - 100) < 1e-9
        assert 0 <= metrics.second_search_share(a, seg) <= 100
    assert n == sorted(n) and n[0] < n[-1] and pruned[0] <= pruned[-1]


def test_change_log_replays(spark):
    s = made(spark, 4)
    at, now = snapshots(s), set()
    log = change_log(s).collect()
    for i in range(s.n):
        for r in log:
            if r["snap"] == i:
                (now.add if r["op"] == 1 else now.discard)((r["src"], r["dst"]))
        assert now == {(a, b) for a, w in at[i].items() for b in w}


def test_trends(spark):
    rows = [(0, 0, None, None, "x"), (0, 1, 3, [1, 5, 6, 2], "x"), (0, 2, 3, [1, 5, 6, 2], "x"), (0, 3, 1, [1, 2], "x")]
    a = spark.createDataFrame(rows, "qid int, snap int, dist long, path array<long>, rule string")
    assert [(r["snap"], r["before"], r["dist"]) for r in trend.key_moments(a).orderBy("snap").collect()] == [(1, None, 3), (3, 3, 1)]
    assert trend.first_connected(a).first()["snap"] == 1 and trend.popular_path(a).first()["times"] == 2
    s = Series("x", merged(spark.createDataFrame([(1, 5, 0, 3), (5, 6, 0, 3), (6, 2, 0, 3), (1, 2, 3, 3)], "src long, dst long, first int, last int")), 4)
    assert [tuple(r) for r in trend.explain_change(s, a).collect()] == [(0, 3, "bridge")]


def test_worked_example_reads_events(spark):
    """the rules are told on the given events, and by SQL the same."""
    import duckdb

    con = duckdb.connect()
    con.execute("CREATE VIEW events AS SELECT * FROM '/root/testdata/sf0.001/events.parquet'")
    got = [tuple(r) for r in experiments.queries()["worked_example"](spark, "/root/testdata/sf0.001").collect()]
    assert sorted(map(str, got)) == sorted(map(str, con.execute(experiments.oracle_sql()["worked_example"]).fetchall()))
    assert {r[1] for r in got} == set(range(12)) and len({r[3] for r in got}) >= 4


def test_knn_series_asks_for_every_hundredth_vector(spark):
    """queries are the ids divisible by 100, against all rows; each keeps all its neighbours, both ways."""
    from snapbracket.sources import tables

    sf = "/root/testdata/sf0.01"
    rows = spark.read.parquet(f"{sf}/embeddings.parquet").collect()
    ids, x = np.array([r["vec_id"] for r in rows]), np.array([r["embedding"] for r in rows], float)
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    near = (x @ x.T >= 0.45 - 0.0125 * 16 - 1e-11) & ~np.eye(len(ids), dtype=bool)
    want = {(int(ids[i]), int(ids[j])) for i, j in zip(*np.nonzero(near)) if ids[i] % 100 == 0 or ids[j] % 100 == 0}
    got = {(r["src"], r["dst"]) for r in tables.series(spark, sf, "knn_grow").intervals.collect()}
    assert got == want and len(want) < near.sum()
