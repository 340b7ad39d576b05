"""Shapes that follow the size of the data instead of a fixed depth."""

from types import SimpleNamespace

import pytest
from pyspark.sql import functions as F

from rangedraw import bag_queries as bq
from rangedraw import queries as q
from rangedraw.functions.entropy import u60
from rangedraw.operators import dynamic as Y
from rangedraw.operators import wor as W


def test_level_sets_reach_every_request(spark, monkeypatch):
    n = 300_000
    points = spark.range(1, n + 1).select(F.col("id").alias("rank"))
    req = q.by_ranks(spark, [("q1", 1, n, 4), ("q2", 1, n, 4)])  # level 15
    monkeypatch.setattr(q, "win", lambda *_: (SimpleNamespace(points=points, n=n), req))
    want = points.filter(u60(q.SEED, F.lit("15"), "level", F.col("rank")) < 1 << 45).count()
    got = q.QUERIES["bernoulli_repeat_identical"](spark, "").first()
    assert want > 0 and (got.elements, got.returned, got.identical) == (want, 2 * want, True)
    assert [W.levels_of(x) for x in (1, 2, 3, 1024, 1025)] == [0, 1, 2, 10, 11]
    with pytest.raises(Exception, match="no such level"):
        W.draw_levels(W.bernoulli_levels(points.limit(9), 12, q.SEED), req, 12).collect()


@pytest.mark.parametrize("count,levels", [(1, 1), (2, 2), (1024, 11), (1122, 12), (5676, 14)])
def test_child_trees_reach_their_root(spark, monkeypatch, count, levels):
    n = 10 * count + 3
    monkeypatch.setattr(bq, "store", lambda *_: SimpleNamespace(n=n))
    monkeypatch.setattr(q.G, "iterlog_children", lambda *_: [10])
    got = q.QUERIES["cit_nodes"](spark, "").collect()
    tops = [r for r in got if r.children == count]
    assert max(r.cit_level for r in got) == levels - 1 and [(r.cit_level, r.n) for r in tops] == [(levels - 1, n)]
    assert len(got) == sum(-(-count // 2**i) for i in range(levels))


def test_update_paths_reach_their_root(spark):
    ops = spark.range(0, 40000).selectExpr("id as event_id", "'I' as op").union(spark.range(0, 100).selectExpr("id as event_id", "'D' as op"))
    got = Y.path_sizes(ops).collect()
    assert max(r.level for r in got) == 4 and [(r.node, r.n) for r in got if r.level == 4] == [(0, 39900)]
    assert all(sum(r.n for r in got if r.level == i) == 39900 for i in range(5))
    across = spark.createDataFrame([(-5, "I"), (700, "I")], "event_id long, op string")
    assert [(r.level, r.node, r.n) for r in Y.path_sizes(across).filter("level > 1").collect()] == [(2, 0, 2)]


def test_restart_answers_every_request(spark):
    req = q.by_ranks(spark, [("all", 11, 60, 50), ("most", 31, 130, 90), ("few", 1, 1000, 20)])
    got = W.wor_restart(req, 3).collect()
    ranks = {x: [r.rank for r in got if r.query_id == x] for x in ("all", "most", "few")}
    assert sorted(ranks["all"]) == list(range(11, 61)) and len(set(ranks["most"])) == len(ranks["most"]) == 90
    assert all(31 <= r <= 130 for r in ranks["most"]) and len(set(ranks["few"])) == 20
    assert {r.round for r in got if r.query_id == "few"} == {1} and {r.round for r in got if r.query_id == "all"} == {9}
