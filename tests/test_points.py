"""Queries that need a table's number of points alone: counted on the table itself, at any size."""

from pathlib import Path

import duckdb
import pytest
from pyspark.sql import functions as F

from rangedraw import bag_queries  # noqa: F401
from rangedraw import more_queries, report_queries  # noqa: F401
from rangedraw import queries as q
from rangedraw.operators import pools as P
from rangedraw.plans import geometry as G


def orders(path: Path, n: int) -> str:
    duckdb.sql(f"COPY (SELECT i AS o_orderkey, i / 100.0::DOUBLE AS o_totalprice FROM range({n}) r(i)) TO '{path}/orders.parquet'")
    return str(path)


def answers(spark, name: str, sf: str) -> tuple[list, list]:
    con = duckdb.connect()
    for f in Path(sf).glob("*.parquet"):
        con.execute(f"CREATE VIEW {f.stem} AS SELECT * FROM '{f}'")
    df = q.QUERIES[name](spark, sf)
    want = con.execute(f"SELECT {', '.join(df.columns)} FROM ({q.ORACLES[name]})").fetchall()
    return sorted(map(tuple, df.collect())), sorted(want)


@pytest.mark.parametrize("n", [0, 100, 500, 4_200_000])
def test_chunks_of_any_table_are_those_of_the_sql(spark, tmp_path, n):
    assert G.em_chunks(4_200_000, 64)[0] == 256  # the operator's own width, which the SQL does not name
    got, want = answers(spark, "em_chunks", orders(tmp_path, n))
    assert got == want


@pytest.mark.parametrize("name", ["carve_requests", "chunk_ids", "cover_nodes", "cover_ratio"])
def test_a_table_that_has_grown_is_counted_again(spark, tmp_path, name):
    for n in (1600, 3000):
        got, want = answers(spark, name, orders(tmp_path, n))
        assert got == want


@pytest.mark.parametrize("name", ["bound_table", "cost_pivot", "method_choice", "iterlog_nodes"])
def test_reports_count_the_lines_that_are_there(spark, tmp_path, name):
    seen = []
    for n in (2000, 90000):
        duckdb.sql(f"COPY (SELECT i AS l_orderkey, 1 AS l_linenumber, i AS l_partkey, i AS l_suppkey, 1.0::DOUBLE AS l_quantity, i / 100.0::DOUBLE AS l_extendedprice, TIMESTAMP '2024-01-01' AS l_shipdate FROM range({n}) r(i)) TO '{tmp_path}/lineitem.parquet'")
        rows = q.QUERIES[name](spark, str(tmp_path)).collect()
        seen.append(sorted(map(tuple, rows)))
        assert name != "iterlog_nodes" or [(r.rank_lo, r.rank_hi) for r in rows if r.level == 0] == [(1, n)]
    assert seen[0] != seen[1]


def test_sequences_are_those_of_the_orders_of_each_year(spark, tmp_path):
    got, want = answers(spark, "log2_sequences", "/root/testdata/sf0.001")
    assert got == want and len(got) > 6 and q.QUERIES["log2_sequences"](spark, "/root/testdata/sf0.001").columns == ["year", "n", "t", "bits"]


def test_bags_of_the_months_of_lineitem(spark):
    got, want = answers(spark, "cit_replenish", "/root/testdata/sf0.001")
    assert got == want and len({r[0] for r in got}) > 12


def test_attempts_of_the_requests_of_customers(spark, tmp_path):
    duckdb.sql(f"COPY (SELECT i AS o_orderkey, CASE WHEN i % 10 = 0 THEN NULL WHEN i % 2 = 0 THEN 7 ELSE i // 3 END AS o_custkey FROM range(1000) r(i)) TO '{tmp_path}/orders.parquet'")
    got, want = answers(spark, "attempts_table_function", str(tmp_path))
    assert got == want and len(got) == 900 and [a for q, a, _ in got if q == "c7"] == list(range(1, 403))


@pytest.mark.parametrize("n", [0, 16, 17, 5000])
def test_prefix_bags_hold_lines_of_the_table(spark, tmp_path, n):
    duckdb.sql(f"COPY (SELECT i AS l_orderkey, 1::INTEGER AS l_linenumber, i AS l_partkey, i AS l_suppkey, 1.0::DOUBLE AS l_quantity, CASE WHEN i = {n} THEN NULL WHEN i = {n} + 1 THEN 'NaN'::DOUBLE ELSE i * 7 % {n + 1} END::DOUBLE AS l_extendedprice, TIMESTAMP '2024-01-01' AS l_shipdate FROM range({n + 2}) r(i)) TO '{tmp_path}/lineitem.parquet'")
    got, want = answers(spark, "bag_replenish", str(tmp_path))
    assert got == want and len({r[0] for r in got}) == {0: 0, 16: 0, 17: 2, 5000: 12}[n]
    assert all(0 <= r[5] < n for r in got)


def test_bags_of_months_are_refilled_from_pools_and_permuted(spark, tmp_path):
    """Months of 1, 64, 65 and 1000 lines and one without a date: a block of samples for each child, in random order."""
    months = {"2024-01": 1, "2024-02": 64, "2024-03": 65, "2024-04": 1000}
    rows = " UNION ALL ".join(f"SELECT TIMESTAMP '{m}-01' + INTERVAL (i % 28) DAY AS d FROM range({n}) r(i)" for m, n in months.items())
    duckdb.sql(f"COPY (SELECT row_number() OVER () AS l_orderkey, 1::INTEGER AS l_linenumber, 1 AS l_partkey, 1 AS l_suppkey, 1.0::DOUBLE AS l_quantity, 1.0::DOUBLE AS l_extendedprice, d AS l_shipdate FROM ({rows} UNION ALL SELECT NULL)) TO '{tmp_path}/lineitem.parquet'")
    got, want = answers(spark, "cit_replenish", str(tmp_path))
    assert got == want
    df = q.QUERIES["cit_replenish"](spark, str(tmp_path)).collect()
    before = 0
    for m, n in months.items():
        bag = sorted((r for r in df if r.bag_id == f"cit:{m}"), key=lambda r: r.pos)
        assert [r.pos for r in bag] == list(range(1, -(-n // 64) * 64 + 1))
        assert all(before + r.child * 64 < r.rank <= before + min(n, r.child * 64 + 64) and r.l_shipdate.strftime("%Y-%m") == m for r in bag)
        for c in {r.child for r in bag}:
            one = [r for r in bag if r.child == c]
            assert sorted(r.child_pos for r in one) == list(range(1, len(one) + 1)) and {(r.taken, r.next_pos) for r in one} == {(len(one), len(one))}
        assert [(r.child, r.child_pos) for r in bag] != sorted((r.child, r.child_pos) for r in bag)
        before += n


def test_refilled_bags_hold_the_samples_that_their_rows_name(spark):
    """However large a bag, a child with few ranks has its pool built again, and each place is taken once."""
    bags = spark.createDataFrame([("a", 7, 20, 9000, 3), ("b", 64, 64, 1, 1)], "bag_id string, child_width long, covered long, samples long, generation int")
    rows = P.bag_rows(bags, 5)
    asked = rows.groupBy(*bags.columns, "child").agg(F.count("*").alias("taken"))
    got = P.refill(asked, 5)
    names = ["bag_id", "child", "child_pos", "rank"]
    assert sorted(map(tuple, rows.select(*names).collect())) == sorted(map(tuple, got.select(*names).collect()))
    assert sorted((r.bag_id, r.pos) for r in got.collect()) == [("a", i) for i in range(1, 9001)] + [("b", 1)]
    halves = [r.n for r in got.filter("bag_id = 'a' and child = 0").groupBy(F.col("pos") > 4500).agg(F.count("*").alias("n")).collect()]
    assert sum(halves) > 2900 and abs(halves[0] - halves[1]) < 5 * sum(halves) ** 0.5
