"""Stored samples: none is used twice, all methods draw evenly, and requests are never short in silence."""

import duckdb
import pytest
from pyspark.sql import functions as F

from rangedraw import bag_queries  # noqa: F401  (adds to q.QUERIES)
from rangedraw import more_queries
from rangedraw import queries as q
from rangedraw.api import RangeDraw
from rangedraw.operators import bags as B
from rangedraw.operators import draws as D
from rangedraw.operators import store as S
from rangedraw.operators import wor as W
from rangedraw.plans import geometry as G

SF = "/root/testdata/sf0.001"


def test_no_sample_is_handed_out_twice(spark):
    samples, n = B.Samples(spark, 3, 16), 6000
    used = []
    for batch in range(3):
        req = q.by_ranks(spark, [(f"b{batch}q1", 1, 700, 60), (f"b{batch}q2", 1, 650, 90)])
        used += [(r.id, r.generation, r.pos) for r in B.draw_prefix_bags(samples, req, n).collect()]
    assert len(used) == len(set(used)) == 450
    # What bags took from their parts' pools is dirty there: cursors and what is held agree.
    taken = samples.held.filter("part <> ''").groupBy("part").agg(F.count("*").alias("n"))
    late = taken.join(samples.cursors, samples.cursors.id == taken.part).filter("n <> next")
    assert late.count() == 0
    assert samples.held.groupBy("id", "generation", "pos").count().filter("count > 1").count() == 0


def test_pool_runs_over_into_new_generations(spark):
    samples = B.Samples(spark, 3, 4)
    got = B.draw_pool(samples, spark.createDataFrame([("a", 5), ("b", 9)], "query_id string, t long"), 11, 4).orderBy("query_id", "draw_no").collect()
    assert [(r.generation, r.pos) for r in got] == [(i // 4 + 1, i % 4 + 1) for i in range(14)]
    assert all(11 <= r.rank <= 14 for r in got)


def test_a_pool_asked_directly_and_by_a_bag_gives_each_sample_once(spark):
    samples, chunks = B.Samples(spark, 5, 16), B.Chunks(6000, 16)
    req = spark.createDataFrame([("q1", 5, 5, 40), ("q2", 4, 6, 60), ("q3", 0, 3, 50)], "query_id string, chunk_lo long, chunk_hi long, t long")
    draws = B.draw_two_level(samples, req, chunks).collect()
    assert len(draws) == 150 and all(chunks.s * 5 < r.rank <= chunks.s * 6 for r in draws if r.query_id == "q1")
    taken = samples.held.filter("part <> ''").groupBy("part").agg(F.count("*").alias("n")).join(samples.cursors, F.col("part") == F.col("id"))
    direct = {f"chunk:{5 * chunks.s + 1}"}
    assert all(r.next > r.n if r.part in direct else r.next == r.n for r in taken.collect())


def test_all_methods_draw_evenly(spark):
    s = q.store(spark, SF, "lineitem")
    for name, d in more_queries.drawn_by(spark, s.n, s.points).items():
        counts = {r.bin: r.n for r in d.groupBy(F.floor((F.col("rank") - 1) / 256).alias("bin")).agg(F.count("*").alias("n")).collect()}
        assert sum(counts.values()) == 4000 and set(counts) <= set(range(16)), name
        assert sum((counts.get(b, 0) - 250) ** 2 for b in range(16)) / 250 < 15 + 5 * 30**0.5, name


def test_all_of_a_range_without_replacement(spark):
    req = q.by_ranks(spark, [("q1", 101, 160, 60), ("q2", 7, 7, 1), ("q3", 1, 40, 36)])
    for run in (W.wor_restart, W.wor_continue):
        got = run(req, 7).groupBy("query_id").agg(F.count_distinct("rank").alias("n"), F.min("rank").alias("a"), F.max("rank").alias("b"))
        assert {(r.query_id, r.n) for r in got.collect()} == {("q1", 60), ("q2", 1), ("q3", 36)}
        with pytest.raises(Exception, match="more draws than points"):
            run(q.by_ranks(spark, [("q1", 1, 5, 6)]), 7).collect()
    many = W.wor_dense(spark.range(1, 4001).select(F.col("id").alias("rank")), q.by_ranks(spark, [("q1", 1, 4000, 3000), ("q2", 50, 50, 1)]), 7)
    assert {(r.query_id, r.n, r.m) for r in many.groupBy("query_id").agg(F.count_distinct("rank").alias("n"), F.max("place").alias("m")).collect()} == {("q1", 3000, 3000), ("q2", 1, 1)}


def test_rounds_that_run_out_are_an_error(spark, monkeypatch):
    monkeypatch.setattr(D, "ROUNDS", 1)
    with pytest.raises(RuntimeError, match="short of draws"):
        D.until_full(q.by_ranks(spark, [("q1", 1, 10, 5)]), lambda r: r.filter("attempt < 3"), F.lit(1.0))


@pytest.mark.parametrize("pivots,bucket", [(1000, 1 << 20), (7, 256)])
def test_counts_on_ties_cells_and_buckets(spark, monkeypatch, pivots, bucket):
    """Ends on, between and beyond heavily tied keys, with one cell or many, one folder or many."""
    monkeypatch.setattr(S, "PIVOTS", pivots)
    monkeypatch.setattr(S, "BUCKET", bucket)
    keys = sorted([float(i % 37) for i in range(3000)] + [5.5] * 700)
    df = spark.createDataFrame([(k, i) for i, k in enumerate(keys)] + [(None, -1), (float("nan"), -2)], "x double, i long")
    s = S.build_ranked(df, "x", ("i",), 64)
    ends = [-1.0, 0.0, 0.5, 5.0, 5.5, 5.7, 6.0, 20.0, 36.0, 36.5, 99.0]
    rows = [(f"{a}:{b}", a, b, 1) for a in ends + [None] for b in ends + [None]]
    got = {r.query_id: (r.k, r.rank_lo) for r in S.range_count(s, D.requests(spark, rows)).collect()}
    for name, a, b, _ in rows:
        k = sum((a is None or x >= a) and (b is None or x <= b) for x in keys)
        assert got[name][0] == k, name
        assert not k or got[name][1] == sum(x < a for x in keys) + 1 if a is not None else True
    drawn = S.fetch(s, spark.createDataFrame([("q", 1), ("q", 3700), ("q", 3700), ("q", 500)], "query_id string, rank long")).collect()
    assert sorted((r.rank, r.key) for r in drawn) == sorted((i, keys[i - 1]) for i in (1, 3700, 3700, 500))
    report = D.report_then_sample(s, S.range_count(s, D.requests(spark, [("q", 5.0, 6.0, 50)])), 7).collect()
    direct = D.draw_by_rank(S.range_count(s, D.requests(spark, [("q", 5.0, 6.0, 50)])), 7).collect()
    assert sorted(map(tuple, report)) == sorted(map(tuple, direct))


def test_facade_keeps_its_samples(spark):
    df = spark.range(2000).select(F.col("id").cast("double").alias("x"), "id")
    rd = RangeDraw(spark, 9, block=16)
    s = rd.store(df, "x", ("id",))
    first, second = rd.pool(s, [300]).collect(), rd.pool(s, [300]).collect()
    assert len(first) == len(second) == 300 and [r.rank for r in first] != [r.rank for r in second]
    got = rd.draw(s, 100.0, 1500.0, 40, method="linear_em").collect()
    assert len(got) == 40 and all(100 <= r.key <= 1500 and r.id == r.key for r in got)


def test_pieces_of_the_iterated_log_tree(spark):
    """Random windows: every draw lies in its window, whatever nodes it needs."""
    n = 6000
    rows = [(f"q{i:02d}", i * 397 % n + 1, min(n, i * 397 % n + 1 + 2 * 7 ** (i % 5)), 4) for i in range(25)]
    got = B.draw_iterlog(B.Samples(spark, 2, 16), q.by_ranks(spark, rows), n).collect()
    assert len(got) == 100
    where = {r[0]: r for r in rows}
    assert all(where[r.query_id][1] <= r.rank <= where[r.query_id][2] for r in got)
    assert G.log_star(2) == 0


@pytest.mark.parametrize("name", ["wr_two_level", "iterlog_nodes", "cit_nodes"])
def test_against_the_plain_planner(spark, name):
    """The SQL of these is planned for the table of 60,000 points."""
    con, df = duckdb.connect(), q.QUERIES[name](spark, "/root/testdata/sf0.01")
    assert sorted(map(tuple, df.collect())) == sorted(con.execute(f"SELECT {', '.join(df.columns)} FROM ({q.ORACLES[name]})").fetchall())
