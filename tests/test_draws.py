"""Worked examples, oracles and laws of the draw methods."""

import duckdb
import pytest
from pyspark.sql import functions as F

from rangedraw import queries as q
from rangedraw.functions.entropy import u60
from rangedraw.operators import draws as D
from rangedraw.operators import dynamic as Y
from rangedraw.operators import wor as W
from rangedraw.operators.store import build_ranked, range_count
from rangedraw.plans import geometry as G

SF = "/root/testdata/sf0.001"


def windows(spark, rows):
    return q.by_ranks(spark, rows)


def test_golden_hashes(spark):
    rows = [("q1", 1, 410447374071496032), ("q1", 2, 27420719908418063), ("q2", 1, 815066143428087606)]
    df = spark.createDataFrame(rows, "q string, i long, want long")
    assert df.filter(u60(7, F.col("q"), "wr", F.col("i")) != F.col("want")).count() == 0


def test_geometry():
    assert G.balanced_levels(40) == [(0, 2, 20), (1, 16, 2), (2, 128, 1)]
    assert [(w, c) for _, w, c in G.balanced_levels(60000)][:5] == [(2, 30000), (16, 3750), (128, 468), (1024, 58), (8192, 7)]
    assert G.em_chunks(60000, 64) == (192, 312)
    assert G.iterlog_children(60000, 64) == [631, 211, 110]
    assert [len(x) for x in G.chained(60000, [631, 211, 110])] == [1, 95, 191, 380]
    assert [len(x) for x in G.chained(312, G.two_level_children(312))] == [1, 39, 78, 312]
    assert G.even_chunks(60000)[0] == 4000 and G.log_star(10**12) == 4


@pytest.mark.parametrize("a,b,want", [(1, 3, [(1, 16)]), (1, 20, [(1, 40)]), (5, 6, [(5, 6)]), (14, 19, [(1, 16), (17, 40)]), (16, 17, [(15, 16), (17, 18)]), (15, 18, [(15, 16), (17, 18)]), (3, 38, [(1, 16), (17, 40)]), (12, 30, [(1, 16), (17, 40)]), (40, 40, [(39, 40)])])
def test_covers_of_the_small_set(spark, a, b, want):
    got = D.cover_nodes(windows(spark, [("x", a, b, 1)]), 40).orderBy("part").collect()
    assert [(r.lo, r.hi) for r in got] == want


def test_golden_draws_of_the_small_set(spark):
    req = windows(spark, [("a", 5, 12, 8), ("b", 5, 12, 8)])
    got = D.draw_by_rank(req, 1).orderBy("query_id", "draw_no").collect()
    assert [10 * r.rank for r in got if r.query_id == "a"] == [60, 100, 90, 50, 80, 110, 100, 80]
    assert [10 * r.rank for r in got if r.query_id == "b"] == [110, 120, 70, 60, 60, 120, 110, 70]
    four = W.wor_continue(windows(spark, [("a", 5, 12, 4)]), 1).collect()
    assert {10 * r.rank for r in four} == {60, 100, 90, 50}
    two = D.draw_two_node(windows(spark, [("a", 14, 19, 5)]), 40, 1).orderBy("draw_no").collect()
    assert [(r.attempt, 10 * r.rank) for r in two] == [(2, 160), (13, 150), (15, 140), (19, 180), (29, 140)]


def test_rounds_do_not_change_answers(spark, monkeypatch):
    req = windows(spark, [("a", 14, 19, 40)])
    first = sorted(D.draw_two_node(req, 40, 3).collect())
    monkeypatch.setattr(D, "EXTRA", 1)
    monkeypatch.setattr(D.until_full, "__defaults__", (0.05,))
    assert sorted(D.draw_two_node(req, 40, 3).collect()) == first


def test_edges(spark):
    df = spark.createDataFrame([(float(x) if x is not None else None, i) for i, x in enumerate([5, 5, 5, 1, None, float("nan"), 9])], "key double, id long")
    s = build_ranked(df, "key", ("id",))
    assert s.n == 5
    got = {r.query_id: (r.rank_lo, r.k) for r in range_count(s, D.requests(spark, [("t", 5.0, 5.0, 3), ("e", 6.0, 7.0, 2), ("all", None, None, 4), ("x", 9.0, 1.0, 1)])).collect()}
    assert got["t"] == (2, 3) and got["e"][1] == 0 and got["all"] == (1, 5) and got["x"][1] == 0


def test_uniform_and_linear_agree_in_law(spark):
    n, t = 200, 4000
    req = windows(spark, [("u", 21, 180, t)])
    for draws in (D.draw_by_rank(req, 5), D.draw_two_node(req, n, 5), D.draw_linear(req, n, 5), D.draw_range_tree(req, n, 5)):
        counts = {r["b"]: r["count"] for r in draws.groupBy(F.floor((F.col("rank") - 21) / 20).alias("b")).count().collect()}
        assert set(counts) == set(range(8)) and sum(counts.values()) == t
        chi = sum((c - t / 8) ** 2 / (t / 8) for c in counts.values())
        assert chi < 30  # 7 degrees of freedom: p is about 1e-4


def test_swap_delete(spark):
    arrays = spark.createDataFrame([(0, i + 1, i) for i in range(6)], "node long, pos long, event_id long")
    got = Y.swap_delete(arrays, spark.createDataFrame([(1,), (4,)], "event_id long")).orderBy("pos").collect()
    assert [(r.pos, r.event_id) for r in got] == [(1, 0), (2, 5), (3, 2), (4, 3)]


@pytest.mark.parametrize("name", ["range_count_batch", "wr_by_rank_batch", "report_then_sample", "rank_descent", "wr_one_sided", "wor_from_wr", "bag_replenish"])
def test_against_sql(spark, name):
    con = duckdb.connect()
    for t in ("orders", "lineitem", "events", "customer", "part", "documents"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    df = q.QUERIES[name](spark, SF)
    want = con.execute(f"SELECT {', '.join(df.columns)} FROM ({q.ORACLES[name]})").fetchall()
    assert sorted(map(tuple, df.collect())) == sorted(want)
