"""Reports, relational compositions, the facade and the stream against SQL and against each other."""

import duckdb
import pytest

from rangedraw import queries as q
from rangedraw import relational_queries, report_queries  # noqa: F401
from rangedraw.api import METHODS, RangeDraw
from rangedraw.session import table
from rangedraw.streaming.windows import daily_draw, keep_daily_draw, read_events, swap_deletes

SF = "/root/testdata/sf0.001"
TABLES = ("orders", "lineitem", "events", "customer", "nation", "region", "documents", "labels", "embeddings")
NAMES = ["io_random_access", "amortised_ios", "uniformity_report", "independence_report", "estimate_quantile", "property_test_curve", "array_swap_delete", "positions_consistent", "live_at_cuts", "structure_violations", "wr_two_node_thousand", "scan_range", "draw_residual", "string_fns", "draw_star", "draw_cube", "asof_rank", "stratified_draw", "session_count"]


@pytest.mark.parametrize("name", NAMES)
def test_against_sql(spark, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    df = q.QUERIES[name](spark, SF)
    want = con.execute(f"SELECT {', '.join(df.columns)} FROM ({q.ORACLES[name]})").fetchall()
    assert sorted(map(repr, map(tuple, df.collect()))) == sorted(map(repr, want))


def test_repeats_lower_the_failures(spark):
    rows = {r.repeats: r for r in q.QUERIES["property_test_curve"](spark, SF).collect()}
    rates = [rows[m].failures / rows[m].trials for m in (1, 2, 4, 8, 16)]
    assert rates == sorted(rates, reverse=True)


def test_facade(spark):
    engine = RangeDraw(spark)
    s = engine.store(table(spark, SF, "orders"), "o_totalprice", ("o_orderkey",))
    assert engine.count(s, 100000, 300000) == 589 and engine.count(s, -5, 0) == 0
    for method in METHODS:
        rows = engine.draw(s, 100000, 300000, 20, method=method).collect()
        assert len(rows) == 20 and all(100000 <= r.key <= 300000 for r in rows), method
    first, again = ({r.rank for r in engine.draw(s, None, None, 40, mode="wor").collect()} for _ in range(2))
    assert len(first) == len(again) == 40 and first != again
    assert engine.draw(s, -5, 0, 3).count() == 0
    with pytest.raises(ValueError):
        engine.draw(s, 0, 1, 1, method="none")


def test_stream_gives_the_draw_of_the_table(spark, tmp_path):
    events = table(spark, SF, "events")
    for i in range(3):  # the second folder's rows arrive twice
        events.filter(f"event_id % 3 = {i} or event_id % 3 = 1 and {i} = 2").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = read_events(spark, str(tmp_path / "in"))
    keep_daily_draw(stream, 3, 7, str(tmp_path / "out"), str(tmp_path / "cp")).awaitTermination()
    last = max(int(p.name) for p in (tmp_path / "out").iterdir())
    got = spark.read.parquet(str(tmp_path / "out" / str(last)))
    assert last == 2 and sorted(got.collect()) == sorted(daily_draw(events, 3, 7).collect())


def test_stream_of_swap_deletes_keeps_arrays_dense(spark, tmp_path):
    batches = [[(1, "I", 3), (2, "I", 5), (3, "I", 7), (4, "I", 12)], [(5, "D", 3), (6, "I", 9), (7, "D", 9), (8, "D", 4), (9, "I", 5)], [(10, "D", 12), (11, "D", 7), (12, "D", 5), (13, "I", 3), (14, "I", None), (15, "X", 3)]]
    schema = "seq long, op string, event_id long"
    for i, rows in enumerate(batches):
        spark.createDataFrame(rows, schema).coalesce(1).write.parquet(str(tmp_path / "in" / f"b{i}"))
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(str(tmp_path / "in"))
    out, cp = str(tmp_path / "out"), str(tmp_path / "cp")
    swap_deletes(stream, 10).writeStream.format("parquet").option("path", out).option("checkpointLocation", cp).trigger(availableNow=True).start().awaitTermination()
    got = sorted(map(tuple, spark.read.parquet(out).collect()))
    assert got == sorted([(0, "I", 3, 1), (0, "I", 5, 2), (0, "I", 7, 3), (1, "I", 12, 1), (0, "M", 7, 1), (0, "I", 9, 3), (0, "D", 9, 3), (1, "D", 12, 1), (0, "M", 5, 1), (0, "D", 5, 1), (0, "I", 3, 1)])
